"""Queries on what surrounds the methods: plans of whole logs, predicates, relational operators, steps of learners.

They register beside those of ``queries``, each with its SQL where SQL can express it.
"""

from __future__ import annotations

import uuid
from dataclasses import replace

import numpy as np
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .engine import ReuseEngine
from .operators import learn
from .operators.assemble import average_cells
from .operators.learn import Model, prepared, reduce_cells, train_cells
from .plans import covers, logs, predicates
from .plans.ranges import linear_cost
from .queries import _ROWS, WIDE, _lines, _r, query
from .sources.scratch import folder, stored
from .sources.tables import line_features, table, wide
from .streaming.windows import moments_by_type

# --- a log of ranges taken from orders: the order keys of each priority in each year; models of eighths and quarters

_QLOG = "(SELECT o_orderpriority || '-' || year(o_orderdate) AS query_id, min(o_orderkey) // 100 * 100 AS lb, max(o_orderkey) // 100 * 100 AS ub FROM orders GROUP BY 1)"
_SPAN = "(SELECT max(o_orderkey) + 1 AS m FROM orders)"
_STORE = f"(SELECT 'e' || i AS name, m * i // 8 // 100 * 100 AS lb, m * (i + 1) // 8 // 100 * 100 AS ub FROM range(8) t(i), {_SPAN} WHERE i NOT IN (2, 5) UNION ALL SELECT 'q' || i, m * i // 4 // 100 * 100, m * (i + 1) // 4 // 100 * 100 FROM range(4) t(i), {_SPAN} WHERE i <> 1)"
_INSIDE = f"(SELECT query_id, name, s.lb, s.ub FROM {_QLOG} q JOIN {_STORE} s ON q.lb <= s.lb AND s.ub <= q.ub)"
_ENDS = f"(SELECT query_id, lb AS v FROM {_QLOG} UNION SELECT query_id, ub FROM {_QLOG} UNION SELECT query_id, lb FROM {_INSIDE} UNION SELECT query_id, ub FROM {_INSIDE})"


def _edges_sql(make: str) -> str:
    return f"""SELECT p.query_id, p.src, p.dst, CASE WHEN r.model IS NULL THEN {make} ELSE 1 END::DOUBLE AS cost, r.model
FROM (SELECT a.query_id, a.v AS src, b.v AS dst FROM {_ENDS} a JOIN {_ENDS} b ON a.query_id = b.query_id AND a.v < b.v) p
LEFT JOIN (SELECT query_id, lb, ub, min(name) AS model FROM {_INSIDE} GROUP BY 1, 2, 3) r ON r.query_id = p.query_id AND r.lb = p.src AND r.ub = p.dst"""


def _log(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    at = lambda f: (F.floor(f("o_orderkey") / 100) * 100).cast("long")
    q = o.groupBy(F.concat_ws("-", "o_orderpriority", F.year("o_orderdate")).alias("query_id")).agg(at(F.min).alias("lb"), at(F.max).alias("ub"))
    m = o.agg((F.max("o_orderkey") + 1).alias("m"))
    cut = lambda i, n: F.floor(F.floor(F.col("m") * i / n) / 100).cast("long") * 100
    tiles = [F.struct(F.lit(f"{t}{i}").alias("name"), cut(i, n).alias("lb"), cut(i + 1, n).alias("ub")) for t, n, lost in (("e", 8, (2, 5)), ("q", 4, (1,))) for i in range(n) if i not in lost]
    return q, m.select(F.inline(F.array(*tiles)))


@query(_edges_sql("p.dst - p.src"))
def log_edges_merge(spark, sf_dir):
    """The merge graphs of a whole log, as joins."""
    return logs.graph_edges(*_log(spark, sf_dir))


@query(_edges_sql("2 * (p.dst - p.src) + least(p.dst - p.src, 1500)"))
def strategy_edges_coreset(spark, sf_dir):
    """The coreset graphs of a whole log: a coreset of at most 1,500 rows costs two passes and its training."""
    return logs.graph_edges(*_log(spark, sf_dir), make=logs.coreset_making(1500))


@query(f"""WITH RECURSIVE e AS MATERIALIZED ({_edges_sql('p.dst - p.src')}), p AS (SELECT query_id, lb AS v, 0::DOUBLE AS cost FROM {_QLOG} UNION ALL SELECT p.query_id, e.dst, p.cost + e.cost FROM p JOIN e ON e.query_id = p.query_id AND e.src = p.v)
SELECT p.query_id, min(p.cost) AS cost FROM p JOIN {_QLOG} q ON q.query_id = p.query_id AND q.ub = p.v GROUP BY 1""")
def log_plans(spark, sf_dir):
    """The cheapest plan of every query of a log, in one job."""
    return logs.cheapest_plans(logs.graph_edges(*_log(spark, sf_dir))).groupBy("query_id").agg(F.sum("cost").alias("cost"))


@query(f"SELECT form, query_id, lb, ub FROM {_QLOG}, (VALUES ('csv'), ('json')) f(form)")
def query_log_files(spark, sf_dir):
    """The log written as CSV and JSON lines and read again."""
    q, out = _log(spark, sf_dir)[0], None
    for form in ("csv", "json"):
        path = f"{folder(spark)}/log-{form}-{uuid.uuid4().hex}"
        (q.write.option("header", True) if form == "csv" else q.write).format(form).save(path)
        one = logs.read_log(spark, path, form).select(F.lit(form).alias("form"), "*")
        out = one if out is None else out.union(one)
    return out


# --- predicates

_TEXT = "(n_name IN ('CHINA', 'INDIA', 'JAPAN') OR c_mktsegment = 'BUILDING') AND NOT o_orderkey BETWEEN 2000 AND 7999 AND l_quantity >= 10"


@query(f"SELECT count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM {WIDE} WHERE {_TEXT}")
def predicate_text(spark, sf_dir):
    """The text of a WHERE clause parsed to a tree and turned into a filter."""
    return wide(spark, sf_dir).where(predicates.parse(_TEXT).column()).agg(F.count("*").alias("n"), _r(F.sum("l_quantity"), 2).alias("quantity"))


@query(f"SELECT count(*) AS n FROM {WIDE} WHERE r_name <> 'ASIA' AND c_mktsegment = 'BUILDING'")
def predicate_hierarchy(spark, sf_dir):
    """A test of the region answered by the nations under it."""
    dim = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    p = predicates.resolved(predicates.parse("r_name <> 'ASIA' AND c_mktsegment = 'BUILDING'"), "r_name", "n_name", dim)
    return wide(spark, sf_dir).where(p.column()).agg(F.count("*").alias("n"))


@query("SELECT a AS lb, b AS ub, count(*) AS n FROM (VALUES (0, 1000), (3000, 5000), (9001, 12000)) t(a, b) JOIN orders ON o_orderkey >= a AND o_orderkey < b GROUP BY 1, 2")
def predicate_intervals(spark, sf_dir):
    """The ranges that a predicate on one attribute selects, and the rows in each."""
    p = predicates.parse("(o_orderkey < 1000 OR o_orderkey BETWEEN 3000 AND 4999 OR o_orderkey > 9000) AND o_orderkey < 12000 AND o_orderkey >= 0")
    q = spark.createDataFrame([(int(a), int(b)) for a, b in predicates.intervals(p, "o_orderkey")], "lb int, ub int")
    o = table(spark, sf_dir, "orders").select("o_orderkey")
    return o.join(F.broadcast(q), (F.col("o_orderkey") >= F.col("lb")) & (F.col("o_orderkey") < F.col("ub"))).groupBy("lb", "ub").agg(F.count("*").alias("n"))


@query(f"""SELECT sum((a)::INT)::BIGINT AS a, sum((b)::INT)::BIGINT AS b, sum((a AND b)::INT)::BIGINT AS both_of, sum((a OR b)::INT)::BIGINT AS either, sum((a AND NOT b)::INT)::BIGINT AS only_a
FROM (SELECT n_regionkey <= 2 AS a, year(o_orderdate) >= 1997 AS b FROM {WIDE})""")
def cell_algebra(spark, sf_dir):
    """Rows of two predicates, their union, intersection and difference, from the cells' counts alone."""
    g = covers.Grid.of(wide(spark, sf_dir), ["n_regionkey", "order_year"])
    a, b = (g.bits(lambda c, p=predicates.parse(t): p.test(c) is True) for t in ("n_regionkey <= 2", "order_year >= 1997"))
    return spark.createDataFrame([tuple(g.rows(x) for x in (a, b, a & b, a | b, a & ~b))], "a long, b long, both_of long, either long, only_a long")


@query(f"SELECT count(*)::DOUBLE AS rows FROM {WIDE}, {_SPAN} WHERE n_regionkey IN (0, 1) AND o_orderkey >= m // 10 AND o_orderkey < m * 7 // 10")
def mixed_predicate_model(spark, sf_dir):
    """A model for a range and a dimension together: from cells of regions by eighths of the key, and the rows of tiles cut in two."""
    n = table(spark, sf_dir, "orders").agg(F.max("o_orderkey")).first()[0] + 1
    e = ReuseEngine(line_features(wide(spark, sf_dir)), "logreg", range_attr="o_orderkey")
    e.materialize_cells(["n_regionkey"], edges=[n * i // 8 for i in range(9)])
    r = e.fit(f"n_regionkey IN (0, 1) AND o_orderkey >= {n // 10} AND o_orderkey < {n * 7 // 10}", weighting="rows")
    return spark.createDataFrame([(float(r.model.n),)], "rows double")


_BY_YEAR = "(SELECT year(o_orderdate) AS y, count(*) AS n FROM orders GROUP BY 1)"


@query(f"SELECT 2 + (SELECT n FROM {_BY_YEAR} WHERE y = 1999)::DOUBLE AS cost, 3.0::DOUBLE + (SELECT n FROM {_BY_YEAR} WHERE y = 1999) AS with_loss, (SELECT sum(n) FROM {_BY_YEAR} WHERE y IN (1996, 1998))::DOUBLE AS holes")
def dimension_plans(spark, sf_dir):
    """Years 1996 to 1999 from models of 1996-1997 and 1998; the same with a penalty; and a query with holes that no model fits."""
    counts = {r["y"]: r["n"] for r in table(spark, sf_dir, "orders").groupBy(F.year("o_orderdate").alias("y")).agg(F.count("*").alias("n")).collect()}
    models = {"a": {1996, 1997}, "b": {1998}}
    cost = linear_cost()
    plan = lambda q, m, c: float(covers.plan_dimension(counts, q, m, c).cost)
    whole = {1996, 1997, 1998, 1999}
    return spark.createDataFrame([(plan(whole, models, cost), plan(whole, models, replace(cost, loss=lambda n: 1.0 if n == "a" else 0.0)), plan({1996, 1998}, {"a": {1996, 1997}}, cost))], "cost double, with_loss double, holes double")


# --- one step of each learner, against SQL

_G = ((0.4, 3.0, 1.0), (0.6, 5.0, 0.5))  # prior, mean, variance
_PDF = [f"({w}::DOUBLE / sqrt(2 * pi() * {s}) * exp(-power(v - {m}, 2) / (2 * {s})))" for w, m, s in _G]


@query(f"""WITH r AS (SELECT v, {_PDF[0]} AS a, {_PDF[1]} AS b FROM (SELECT ln(1 + value) AS v FROM events)), p AS (SELECT v, a / (a + b) AS r, ln(a + b) AS l FROM r),
q AS (SELECT 0 AS k, v, r, l FROM p UNION ALL SELECT 1, v, 1 - r, 0 FROM p)
SELECT k, round(sum(r) / (SELECT count(*) FROM p), 6) AS prior, round(sum(r * v) / sum(r), 6) AS mu, round(sum(r * v * v) / sum(r) - power(sum(r * v) / sum(r), 2), 6) AS var FROM q GROUP BY k""")
def em_step(spark, sf_dir):
    """One step of expectation-maximisation from two given components."""
    m = Model("gmm", 0, weights=np.array([g[0] for g in _G]), centres=np.array([[g[1]] for g in _G]), covariances=np.array([[[g[2]]] for g in _G]))
    d = table(spark, sf_dir, "events").select(F.col("event_id").alias("tid"), F.array(F.log1p("value")).alias("x"))
    new, _ = learn.gmm_update(reduce_cells(prepared(d), learn._gmm_sums, {"all": m})["all"], 2, 1, 0.0)
    return spark.createDataFrame([(k, round(float(new.weights[k]), 6), round(float(new.centres[k, 0]), 6), round(float(new.covariances[k, 0, 0]), 6)) for k in range(2)], "k int, prior double, mu double, var double")


_F = "(0.5::DOUBLE * x0 + 0.25::DOUBLE * x1 - 0.1::DOUBLE)"
_COEF = np.array([0.5, 0.25, 0.0, 0.0, -0.1])


def _gradient(family):
    def f(spark, sf_dir):
        v = reduce_cells(prepared(_lines(spark, sf_dir)), learn._newton_sums(family), {"all": _COEF})["all"]
        n = v[-2]
        return spark.createDataFrame([tuple(round(float(a / n), 6) for a in (*v[25:30], v[-3]))], ", ".join(f"g{i} double" for i in range(5)) + ", loss double")

    f.__name__ = f"gradient_{family}"
    return f


for _name, _each, _loss in (
    ("logreg", "1 / (1 + exp(-f)) - y", "ln(1 + exp(f)) - y * f"),
    ("svm", "-2 * (2 * y - 1) * greatest(1 - (2 * y - 1) * f, 0)", "power(greatest(1 - (2 * y - 1) * f, 0), 2)"),
):
    query(f"SELECT {', '.join(f'round(avg(({_each}) * {z}), 6) AS g{i}' for i, z in enumerate(('x0', 'x1', 'x2', 'x3', '1')))}, round(avg({_loss}), 6) AS loss FROM (SELECT *, {_F} AS f FROM {_ROWS})")(_gradient(_name))


@query("SELECT l_linestatus, round(avg(b), 3) AS b, round(avg(a), 2) AS a, round(sum(n * b) / sum(n), 3) AS b_rows FROM (SELECT l_linestatus, l_returnflag, regr_slope(l_extendedprice, l_quantity) AS b, regr_intercept(l_extendedprice, l_quantity) AS a, count(*) AS n FROM lineitem GROUP BY 1, 2) GROUP BY 1")
def grouped_merge(spark, sf_dir):
    """Averages of stored models' coefficients, for all groups in one aggregation."""
    d = table(spark, sf_dir, "lineitem").select(F.concat_ws("|", "l_linestatus", "l_returnflag").alias("c"), F.array("l_quantity").alias("x"), F.col("l_extendedprice").alias("y"), F.lit(0).alias("tid"))
    m = train_cells(d, "linreg", F.col("c"), reg=0.0)
    rows = spark.createDataFrame([(c[0], float(v.n), v.coef.tolist()) for c, v in m.items()], "l_linestatus string, n double, coef array<double>")
    e, w = average_cells(rows, "l_linestatus"), average_cells(rows, "l_linestatus", "rows")
    return e.join(w.select("l_linestatus", F.col("coef").alias("by_rows")), "l_linestatus").select("l_linestatus", _r(F.col("coef")[0], 3).alias("b"), _r(F.col("coef")[1], 2).alias("a"), _r(F.col("by_rows")[0], 3).alias("b_rows"))


# --- relational operators around the methods


@query("SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT') GROUP BY 1")
def semi_join(spark, sf_dir):
    o = table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'")
    return table(spark, sf_dir, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi").groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, count(*) AS n FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT') GROUP BY 1")
def anti_join(spark, sf_dir):
    o = table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'")
    return table(spark, sf_dir, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_anti").groupBy("c_mktsegment").agg(F.count("*").alias("n"))


@query("SELECT event_type, count(DISTINCT user_id) AS users, true AS near FROM events GROUP BY 1")
def distinct_users(spark, sf_dir):
    """Exact distinct values, and whether the sketch of them (2 % relative error) is within 10 %."""
    d = table(spark, sf_dir, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.approx_count_distinct("user_id", 0.02).alias("a"))
    return d.select("event_type", "users", (F.abs(F.col("a") / F.col("users") - 1) <= 0.1).alias("near"))


@query("SELECT i::INT AS decile, true AS near FROM range(1, 10) t(i)")
def depth_cuts(spark, sf_dir):
    """Cuts of equal depth by a bounded sketch: the share of rows up to each is within half a percent."""
    d = table(spark, sf_dir, "lineitem").select("l_extendedprice")
    cuts = d.agg(F.percentile_approx("l_extendedprice", [i / 10 for i in range(1, 10)], 10000)).first()[0]
    n = d.agg(F.count("*").alias("n"), *[F.count_if(F.col("l_extendedprice") <= c).alias(f"c{i}") for i, c in enumerate(cuts)]).first()
    return spark.createDataFrame([(i + 1, abs(n[f"c{i}"] / n["n"] - (i + 1) / 10) <= 0.005) for i in range(9)], "decile int, near boolean")


@query("SELECT l_returnflag, count(*) FILTER (WHERE l_discount > 0.05) AS high, count(*) FILTER (WHERE l_quantity < 10 AND l_linestatus = 'O') AS small_open, arg_max(l_orderkey, (l_extendedprice, l_orderkey, l_linenumber)) AS dearest FROM lineitem GROUP BY 1")
def conditional_counts(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(
        F.count_if(F.col("l_discount") > 0.05).alias("high"),
        F.count_if((F.col("l_quantity") < 10) & (F.col("l_linestatus") == "O")).alias("small_open"),
        F.max_by("l_orderkey", F.struct("l_extendedprice", "l_orderkey", "l_linenumber")).alias("dearest"),
    )


@query("""SELECT o_custkey, o_orderkey, place::INT AS place, gap, run FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS place,
o_orderkey - lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS gap, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING) AS run FROM orders) WHERE place <= 2""")
def window_places(spark, sf_dir):
    """The dearest two orders of each customer, the gap before each and their running number."""
    by = Window.partitionBy("o_custkey")
    key = by.orderBy("o_orderkey")
    d = table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", F.row_number().over(by.orderBy(F.desc("o_totalprice"), "o_orderkey")).alias("place"), (F.col("o_orderkey") - F.lag("o_orderkey").over(key)).alias("gap"), F.count("*").over(key.rowsBetween(Window.unboundedPreceding, 0)).alias("run"))
    return d.where("place <= 2")


_OLD = "(SELECT DISTINCT o_custkey FROM orders WHERE year(o_orderdate) < 1997)"
_NEW = "(SELECT DISTINCT o_custkey FROM orders WHERE year(o_orderdate) >= 1997)"


@query(f"SELECT (SELECT count(*) FROM (SELECT * FROM {_OLD} INTERSECT SELECT * FROM {_NEW})) AS both_of, (SELECT count(*) FROM (SELECT * FROM {_OLD} EXCEPT SELECT * FROM {_NEW})) AS only_old, (SELECT count(*) FROM (SELECT * FROM {_OLD} UNION SELECT * FROM {_NEW})) AS either")
def set_operations(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    old, new = (o.where(t).select("o_custkey") for t in (F.year("o_orderdate") < 1997, F.year("o_orderdate") >= 1997))
    n = lambda d, name: d.agg(F.count("*").alias(name))
    return n(old.intersect(new), "both_of").crossJoin(n(old.subtract(new), "only_old")).crossJoin(n(old.union(new).distinct(), "either"))


@query(r"SELECT doc_id, len(w) AS words, len(list_distinct(w)) AS distinct_words, length(regexp_replace(coalesce(text, ''), '[^0-9]', '', 'g')) AS digits FROM (SELECT *, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents)")
def document_strings(spark, sf_dir):
    """String features of whole documents."""
    w = F.regexp_extract_all("text", F.lit(r"([^\x20\x09-\x0D]+)"), F.lit(1))
    d = table(spark, sf_dir, "documents").select("doc_id", F.coalesce("text", F.lit("")).alias("text")).select("doc_id", "text", w.alias("w"))
    return d.select("doc_id", F.size("w").cast("long").alias("words"), F.size(F.array_distinct("w")).cast("long").alias("distinct_words"), F.length(F.regexp_replace("text", "[^0-9]", "")).cast("long").alias("digits"))


@query("SELECT event_type, (props::JSON->>'k')::INT % 10 AS k, count(*) AS n FROM events GROUP BY 1, 2")
def json_features(spark, sf_dir):
    k = F.from_json("props", "k int")["k"] % 10
    return table(spark, sf_dir, "events").groupBy("event_type", k.alias("k")).agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS f, count(*) FILTER (WHERE l_linestatus = 'O') AS o, list_sort(list_distinct(list(l_linestatus)))::VARCHAR AS known FROM lineitem GROUP BY 1")
def count_maps(spark, sf_dir):
    """Counts of one dimension's values kept as a map for each value of another."""
    c = table(spark, sf_dir, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))
    m = c.groupBy("l_returnflag").agg(F.map_from_entries(F.collect_list(F.struct("l_linestatus", "n"))).alias("m"))
    at = lambda k: F.coalesce(F.try_element_at("m", F.lit(k)), F.lit(0).cast("long"))
    return m.select("l_returnflag", at("F").alias("f"), at("O").alias("o"), F.concat(F.lit("["), F.array_join(F.array_sort(F.map_keys("m")), ", "), F.lit("]")).alias("known"))


@query("SELECT event_type, count(*) AS n, round(avg(ln(1 + value)), 6) AS mu, round(var_pop(ln(1 + value)), 6) AS var FROM events GROUP BY 1")
def stream_state(spark, sf_dir):
    """Moments by type, added up over the micro-batches of a file stream: the state lives in the shared folder."""
    e = stored(table(spark, sf_dir, "events").repartitionByRange(4, "event_id"), "events")
    return moments_by_type(spark, e._scratch, files=1).select("event_type", "n", _r("mu").alias("mu"), _r("var").alias("var"))
