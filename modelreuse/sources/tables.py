"""Inputs: the given tables, the wide star view, planted labels and clusters, generated blobs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its dimensions. Catalyst broadcasts the small ones by their size; orders join by key."""
    t = lambda n: table(spark, sf_dir, n)
    w = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    w = w.join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey"))
    w = w.join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return w.withColumn("order_year", F.year("o_orderdate")).withColumn("order_quarter", F.year("o_orderdate") * 10 + F.quarter("o_orderdate"))


#: Literal means and deviations, so that models of different rows share one scale.
LINE_SCALE = {"l_quantity": (25.5, 14.43), "l_extendedprice": (53000.0, 30083.0), "l_discount": (0.05, 0.02905), "l_tax": (0.04, 0.02348)}


def line_features(df: DataFrame, drift: bool = False) -> DataFrame:
    """Adds tid, x (four standardised measures) and y, a planted noisy linear label.

    With ``drift`` the rule is reversed for orders from 1999 on.
    """
    noise = F.pmod(F.col("l_orderkey") * 7919 + F.col("l_linenumber") * 104729 + F.col("l_partkey") * 31, F.lit(1000)) / 1000 - 0.5
    score = 0.06 * (F.col("l_quantity") - 25.5) + 3e-5 * (F.col("l_extendedprice") - 53000) + 8 * (F.col("l_discount") - 0.05) + 2 * noise
    if drift:
        score = F.when(F.col("order_year") >= 1999, -score).otherwise(score)
    tid = F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    x = F.array(*[(F.col(c) - m) / s for c, (m, s) in LINE_SCALE.items()])
    return df.withColumn("tid", tid).withColumn("x", x).withColumn("y", (score > 0).cast("double"))


def embedding_mix(spark: SparkSession, sf_dir: str, shift: float = 0.5) -> DataFrame:
    """(tid, x, truth): ten coordinates, shifted along the one of the row's label."""
    e = table(spark, sf_dir, "embeddings")
    x = F.transform(F.slice("embedding", 1, 10), lambda v, i: v.cast("double") + F.when(i == F.col("label"), shift).otherwise(0.0))
    return e.select(F.col("vec_id").alias("tid"), x.alias("x"), F.col("label").alias("truth"))


def blobs(spark: SparkSession, n: int, d: int = 20, k: int = 10, seed: int = 1, spread: float = 1.0) -> DataFrame:
    """(tid, x, truth) of any size: k centres in [-10, 10]^d and hash-made normal noise."""
    unit = lambda *c: (F.pmod(F.xxhash64(*c, F.lit(seed)), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)
    truth = F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(k)).cast("int")
    b = spark.range(n).select(F.col("id").alias("tid"), truth.alias("truth"))
    normal = lambda j: F.sqrt(-2 * F.log(unit("tid", F.lit(2 * j)))) * F.cos(2 * 3.141592653589793 * unit("tid", F.lit(2 * j + 1)))
    centre = lambda j: 20 * unit("truth", F.lit(1000 + j)) - 10
    return b.select("tid", F.array(*[centre(j) + spread * normal(j) for j in range(d)]).alias("x"), "truth")
