"""Planning a whole log of range queries as joins, one distributed job for all of them.

``queries`` has (query_id, lb, ub), ``models`` (name, lb, ub). Each query's graph
holds its relevant models' endpoints alone, so a hot query is no larger than the
square of the models inside it. Join strategies are left to Catalyst, which
broadcasts by size.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .table_functions import register

QUERY_LOG = "query_id string, lb long, ub long"


def relevant_pairs(queries: DataFrame, models: DataFrame) -> DataFrame:
    """(query_id, name, lb, ub): the stored models inside each query."""
    q = queries.select("query_id", F.col("lb").alias("q_lb"), F.col("ub").alias("q_ub"))
    return q.join(models, (F.col("q_lb") <= F.col("lb")) & (F.col("ub") <= F.col("q_ub")) & (F.col("lb") < F.col("ub"))).select("query_id", "name", "lb", "ub")


def graph_edges(queries: DataFrame, models: DataFrame, merge: float = 1.0, make=lambda n: n) -> DataFrame:
    """(query_id, src, dst, cost, model): a stored model where one spans just that range, else ``make`` of its rows."""
    inside = relevant_pairs(queries, models)
    ends = queries.select("query_id", F.explode(F.array("lb", "ub")).alias("v")).union(inside.select("query_id", F.explode(F.array("lb", "ub")).alias("v"))).distinct()
    pairs = ends.select("query_id", F.col("v").alias("src")).join(ends.select("query_id", F.col("v").alias("dst")), "query_id").where("src < dst")
    reuse = inside.groupBy("query_id", F.col("lb").alias("src"), F.col("ub").alias("dst")).agg(F.min("name").alias("model"))
    n = (F.col("dst") - F.col("src")).cast("double")
    return pairs.join(reuse, ["query_id", "src", "dst"], "left").select("query_id", "src", "dst", F.when(F.col("model").isNotNull(), F.lit(float(merge))).otherwise(make(n)).alias("cost"), "model")


def coreset_making(size: int):
    """Cost of a coreset of at most ``size`` rows and of training on it."""

    def make(n: Column) -> Column:
        return 2 * n + F.least(n, F.lit(float(size)))

    return make


def cheapest_plans(edges: DataFrame) -> DataFrame:
    """(query_id, step, src, dst, cost, model): each query's cheapest path, by a table function in a task of its own."""
    spark = edges.sparkSession
    register(spark)
    return spark.sql("SELECT * FROM cheapest_path(TABLE({edges}) PARTITION BY query_id)", edges=edges)


def read_log(spark, path: str, form: str = "json") -> DataFrame:
    """A log of queries in JSON lines or CSV with a header; rows that can't be read are an error."""
    reader = spark.read.schema(QUERY_LOG).option("mode", "FAILFAST")
    return reader.option("header", True).csv(path) if form == "csv" else reader.json(path)
