"""Queries by name, with DuckDB SQL where SQL can express them."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .engine import ReuseEngine
from .functions.vectors import nearest
from .operators import coreset, measure, workloads
from .operators.assemble import bhattacharyya, fuse, merge_kmeans
from .operators.learn import prepared, reduce_cells, train_cells
from .plans import covers, ranges
from .plans.table_functions import register
from .sources.scratch import stored
from .sources.tables import LINE_SCALE, blobs, embedding_mix, line_features, table, wide
from .streaming.windows import day_models, sessions

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}

WIDE = """lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey
 JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"""
SCORE = "(0.06::DOUBLE * (l_quantity - 25.5::DOUBLE) + 3e-5::DOUBLE * (l_extendedprice - 53000) + 8 * (l_discount - 0.05::DOUBLE) + 2 * (((l_orderkey * 7919 + l_linenumber * 104729 + l_partkey * 31) % 1000) / 1000.0::DOUBLE - 0.5::DOUBLE))"
Z = {c: f"(({c} - {m}::DOUBLE) / {s}::DOUBLE)" for c, (m, s) in LINE_SCALE.items()}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def _lines(spark, sf_dir):
    return line_features(table(spark, sf_dir, "lineitem"))


def _r(c, n: int = 6):
    return F.round(c, n)


# --- data and views


@query(f"SELECT r_name, n_name, count(*) AS n, round(sum(l_extendedprice), 2) AS price FROM {WIDE} GROUP BY r_name, n_name")
def wide_star_counts(spark, sf_dir):
    return wide(spark, sf_dir).groupBy("r_name", "n_name").agg(F.count("*").alias("n"), _r(F.sum("l_extendedprice"), 2).alias("price"))


@query("SELECT year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q, count(*) AS n FROM orders GROUP BY ROLLUP (year(o_orderdate), quarter(o_orderdate))")
def time_rollup(spark, sf_dir):
    o = table(spark, sf_dir, "orders").select(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"))
    return o.rollup("y", "q").agg(F.count("*").alias("n"))


@query("SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def geo_rollup(spark, sf_dir):
    t = lambda n: table(spark, sf_dir, n)
    c = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_returnflag)::INT AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def dim_cube(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping("l_returnflag").cast("int").alias("g"))


@query(f"WITH c AS (SELECT r_name, year(o_orderdate)::INT AS order_year, count(*) AS n FROM {WIDE} GROUP BY 1, 2) SELECT * FROM c WHERE n >= 0.01 * (SELECT sum(n) FROM c)")
def cuboid_cells_1pct(spark, sf_dir):
    return workloads.cuboid(wide(spark, sf_dir), ["r_name", "order_year"])


@query("WITH v AS (SELECT count(DISTINCT o_orderpriority) AS k FROM orders) SELECT k, (power(2, k) - k - 1)::BIGINT AS n_queries FROM v")
def olap_subset_queries(spark, sf_dir):
    values = [r[0] for r in workloads.cuboid(table(spark, sf_dir, "orders"), ["o_orderpriority"]).select("o_orderpriority").collect()]
    return spark.createDataFrame([(len(values), len(workloads.olap_queries(values)))], "k long, n_queries long")


@query("SELECT q.lb, q.ub, count(*) AS n FROM orders JOIN (VALUES (100::BIGINT, 900::BIGINT), (500, 1400), (0, 1500)) q(lb, ub) ON o_orderkey >= lb AND o_orderkey < ub GROUP BY q.lb, q.ub")
def range_counts(spark, sf_dir):
    q = spark.createDataFrame([(100, 900), (500, 1400), (0, 1500)], "lb long, ub long")
    o = table(spark, sf_dir, "orders").select("o_orderkey")
    return o.join(F.broadcast(q), (F.col("o_orderkey") >= F.col("lb")) & (F.col("o_orderkey") < F.col("ub"))).groupBy("lb", "ub").agg(F.count("*").alias("n"))


@query("SELECT o_orderkey // 1000 AS bucket, count(*) AS n FROM orders GROUP BY 1")
def prefix_histogram(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy(F.floor(F.col("o_orderkey") / 1000).alias("bucket")).agg(F.count("*").alias("n"))


@query(f"SELECT count(*) AS n, sum(({SCORE} > 0)::INT)::BIGINT AS ones FROM lineitem")
def planted_labels(spark, sf_dir):
    return _lines(spark, sf_dir).agg(F.count("*").alias("n"), F.sum(F.col("y").cast("long")).alias("ones"))


# --- K-Means

CENTRES = [[-1.0, -1.0, 0.0, 0.0], [1.0, -0.5, 0.5, 0.0], [0.0, 1.0, -0.5, 0.5]]
_D2 = [" + ".join(f"power({z} - ({v}::DOUBLE), 2)" for z, v in zip(Z.values(), c)) for c in CENTRES]
_ASSIGN = f"(SELECT *, CASE WHEN d0 <= d1 AND d0 <= d2 THEN 0 WHEN d1 <= d2 THEN 1 ELSE 2 END AS cluster, least(d0, d1, d2) AS d FROM (SELECT *, {_D2[0]} AS d0, {_D2[1]} AS d1, {_D2[2]} AS d2 FROM lineitem))"


@query(f"SELECT cluster, count(*) AS n, round(sum(d), 4) AS sse FROM {_ASSIGN} GROUP BY cluster")
def kmeans_assign_sse(spark, sf_dir):
    d = _lines(spark, sf_dir).select(nearest(F.col("x"), CENTRES).alias("a"))
    return d.groupBy(F.col("a.cluster").alias("cluster")).agg(F.count("*").alias("n"), _r(F.sum("a.d2"), 4).alias("sse"))


@query(f"SELECT cluster, count(*) AS n, {', '.join(f'round(avg({z}), 6) AS c{i}' for i, z in enumerate(Z.values()))} FROM {_ASSIGN} GROUP BY cluster")
def lloyd_step(spark, sf_dir):
    from .operators.learn import _kmeans_sums

    v = reduce_cells(prepared(_lines(spark, sf_dir)), _kmeans_sums, {"all": np.array(CENTRES)})["all"]
    n, s = v[:3], v[3:-1].reshape(4, 3).T
    return spark.createDataFrame([(i, int(n[i]), *[round(float(s[i, j] / n[i]), 6) for j in range(4)]) for i in range(3) if n[i]], "cluster int, n long, c0 double, c1 double, c2 double, c3 double")


@query(f"""WITH p AS (SELECT l_returnflag, l_linestatus, count(*) AS w, avg({Z['l_quantity']}) AS m FROM lineitem GROUP BY 1, 2)
SELECT sum(w)::BIGINT AS rows, round(sum(w * m) / sum(w), 6) AS mean FROM p""")
def pooled_weighted_centroids(spark, sf_dir):
    d = _lines(spark, sf_dir).groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("w"), F.avg(F.get("x", 0)).alias("m"))
    return d.agg(F.sum("w").alias("rows"), _r(F.sum(F.col("w") * F.col("m")) / F.sum("w")).alias("mean"))


# --- Gaussian mixtures

_MOM = "SELECT event_type, count(*) AS n, avg(ln(1 + value)) AS mu, var_pop(ln(1 + value)) AS s FROM events GROUP BY event_type"


@query(f"SELECT event_type, n, round(mu, 6) AS mu, round(s, 6) AS s FROM ({_MOM})")
def gaussian_moments_by_type(spark, sf_dir):
    e = table(spark, sf_dir, "events").groupBy("event_type")
    v = F.log(1 + F.col("value"))
    return e.agg(F.count("*").alias("n"), _r(F.avg(v)).alias("mu"), _r(F.var_pop(v)).alias("s"))


def _gaussians(spark, sf_dir):
    v = F.log(1 + F.col("value"))
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.avg(v).alias("mu"), F.var_pop(v).alias("s")).orderBy("event_type").collect()


@query(f"WITH m AS ({_MOM}) SELECT a.event_type AS a, b.event_type AS b, round(power(a.mu - b.mu, 2) / (4 * (a.s + b.s)) + 0.5 * ln((a.s + b.s) / 2 / sqrt(a.s * b.s)), 8) AS distance FROM m a JOIN m b ON a.event_type < b.event_type")
def bhattacharyya_pairs(spark, sf_dir):
    g = _gaussians(spark, sf_dir)
    return spark.createDataFrame([(a["event_type"], b["event_type"], round(bhattacharyya([a["mu"]], [[a["s"]]], [b["mu"]], [[b["s"]]]), 8)) for a in g for b in g if a["event_type"] < b["event_type"]], "a string, b string, distance double")


@query("SELECT count(*) AS n, round(avg(ln(1 + value)), 6) AS mu, round(var_pop(ln(1 + value)), 6) AS s FROM events")
def fused_moments(spark, sf_dir):
    """Fusing all types' Gaussians by rows gives the moments of all rows."""
    g = _gaussians(spark, sf_dir)
    c = (g[0]["n"], [g[0]["mu"]], [[g[0]["s"]]])
    for r in g[1:]:
        c = fuse(*c, r["n"], [r["mu"]], [[r["s"]]])
    return spark.createDataFrame([(int(c[0]), round(float(c[1][0]), 6), round(float(c[2][0][0]), 6))], "n long, mu double, s double")


# --- linear models

_FIT = "regr_slope(l_extendedprice, l_quantity) AS b, regr_intercept(l_extendedprice, l_quantity) AS a, count(*) AS n"


def _regressions(spark, sf_dir):
    d = table(spark, sf_dir, "lineitem").select("l_returnflag", F.array("l_quantity").alias("x"), F.col("l_extendedprice").alias("y"), F.lit(0).alias("tid"))
    return train_cells(d, "linreg", F.col("l_returnflag"), reg=0.0)


@query(f"SELECT l_returnflag, round(b, 3) AS b, round(a, 2) AS a, n FROM (SELECT l_returnflag, {_FIT} FROM lineitem GROUP BY l_returnflag)")
def linreg_exact_by_cell(spark, sf_dir):
    m = _regressions(spark, sf_dir)
    return spark.createDataFrame([(c, round(float(v.coef[0]), 3), round(float(v.coef[1]), 2), int(v.n)) for c, v in m.items()], "l_returnflag string, b double, a double, n long")


@query(f"SELECT round(avg(b), 3) AS b, round(avg(a), 2) AS a, round(sum(n * b) / sum(n), 3) AS b_rows FROM (SELECT l_returnflag, {_FIT} FROM lineitem GROUP BY l_returnflag)")
def avgm_linreg(spark, sf_dir):
    from .operators.assemble import average_parameters

    m = list(_regressions(spark, sf_dir).values())
    e, w = average_parameters(m), average_parameters(m, "rows")
    return spark.createDataFrame([(round(float(e.coef[0]), 3), round(float(e.coef[1]), 2), round(float(w.coef[0]), 3))], "b double, a double, b_rows double")


_LINE = f"({Z['l_quantity']} + {Z['l_extendedprice']} + 0.3::DOUBLE * {Z['l_discount']} > 0)"


@query(f"SELECT ({SCORE} > 0)::INT AS y, {_LINE}::INT AS pred, count(*) AS n FROM lineitem GROUP BY 1, 2")
def confusion_matrix(spark, sf_dir):
    from .operators.learn import Model

    m = Model("logreg", 0, coef=np.array([1.0, 1.0, 0.3, 0.0, 0.0]))
    return measure.predicted(_lines(spark, sf_dir), m).groupBy(F.col("y").cast("int").alias("y"), F.col("pred").cast("int").alias("pred")).agg(F.count("*").alias("n"))


# --- coresets


@query(f"""WITH m AS (SELECT count(*) AS n, {', '.join(f'avg({z}) AS m{i}' for i, z in enumerate(Z.values()))} FROM lineitem),
d AS (SELECT l_returnflag, {' + '.join(f'power({z} - m{i}, 2)' for i, z in enumerate(Z.values()))} AS d, n FROM lineitem, m)
SELECT l_returnflag, round(sum(0.5::DOUBLE / n + 0.5::DOUBLE * d / (SELECT sum(d) FROM d)), 8) AS p FROM d GROUP BY l_returnflag""")
def coreset_probability_kmeans(spark, sf_dir):
    return coreset.importance(_lines(spark, sf_dir), "kmeans").groupBy("l_returnflag").agg(_r(F.sum("p"), 8).alias("p"))


@query("SELECT l_returnflag, n, e AS eps, ceil(round(50 / (e * e), 6))::BIGINT AS plain, ceil(round((50 + ln(20)) / (e * e), 6))::BIGINT AS size, least(n, ceil(round((50 + ln(20)) / (e * e), 6))::BIGINT) AS drawn FROM (SELECT l_returnflag, count(l_extendedprice) AS n FROM lineitem GROUP BY 1), (VALUES (0.05::DOUBLE), (0.1), (0.2)) t(e)")
def coreset_size_table(spark, sf_dir):
    """Sizes by eps, and the rows that a coreset of each return flag's lines then has: no more than there are."""
    sizes = [(e, coreset.coreset_size("kmeans", 10, 5, e, include_delta=False), coreset.coreset_size("kmeans", 10, 5, e)) for e in (0.05, 0.1, 0.2)]
    n = table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count("l_extendedprice").alias("n"))
    e = F.inline(F.array(*[F.struct(F.lit(e).alias("eps"), F.lit(p).cast("long").alias("plain"), F.lit(s).cast("long").alias("size")) for e, p, s in sizes]))
    return n.select("l_returnflag", "n", e).withColumn("drawn", F.least("n", "size"))


@query()
def coreset_error_by_eps(spark, sf_dir):
    """Empirical error of the K-Means cost for random centres, by eps."""
    d, rng = _lines(spark, sf_dir), np.random.default_rng(3)
    trials = [rng.normal(size=(10, 4)) for _ in range(5)]
    out = []
    for e in (0.05, 0.1, 0.2):
        c = coreset.build_coreset(d, "kmeans", coreset.coreset_size("kmeans", 10, 4, e))
        out.append((e, c.count(), float(max(abs(b / a - 1) for a, b in coreset.coreset_error(d, c, trials)))))
    return spark.createDataFrame(out, "eps double, rows long, worst double")


_XS = ", ".join(f"{z} AS x{i}" for i, z in enumerate(Z.values()))
_ROWS = f"(SELECT l_returnflag, ({SCORE} > 0)::INT AS y, {_XS} FROM lineitem)"
_D4 = " + ".join(f"power(x{i} - m{i}, 2)" for i in range(4))


@query(f"""WITH r AS {_ROWS}, m AS (SELECT y, count(*) AS n, {', '.join(f'avg(x{i}) AS m{i}' for i in range(4))} FROM r GROUP BY y),
d AS (SELECT l_returnflag, r.y, n, sqrt({_D4}) AS d FROM r JOIN m USING (y)), t AS (SELECT y, sum(d) AS t FROM d GROUP BY y)
SELECT l_returnflag, round(sum(0.25::DOUBLE / n + 0.25::DOUBLE * d / t), 8) AS p FROM d JOIN t USING (y) GROUP BY l_returnflag""")
def coreset_surrogate_svm(spark, sf_dir):
    return coreset.importance(_lines(spark, sf_dir), "svm").groupBy("l_returnflag").agg(_r(F.sum("p"), 8).alias("p"))


def _leverage_sql() -> str:
    """Gauss-Jordan elimination of the 5 x 5 Gram matrix, unrolled as one common table a pivot."""
    n, z = 5, [*(f"x{i}" for i in range(4)), "1.0::DOUBLE"]
    first = [f"{f'(sum({z[i]} * {z[j]}))' if j < n else ('1.0::DOUBLE' if j - n == i else '0.0::DOUBLE')} AS a{i}_{j}" for i in range(n) for j in range(2 * n)]
    out = [f"WITH r AS {_ROWS}", f"e0 AS (SELECT {', '.join(first)} FROM r)"]
    for k in range(n):
        row = lambda i, j: f"a{k}_{j} / a{k}_{k}" if i == k else f"a{i}_{j} - a{i}_{k} * a{k}_{j} / a{k}_{k}"  # noqa: B023, E731
        out.append(f"e{k + 1} AS (SELECT {', '.join(f'{row(i, j)} AS a{i}_{j}' for i in range(n) for j in range(2 * n))} FROM e{k})")
    lev = " + ".join(f"{z[i]} * {z[j]} * a{i}_{j + n}" for i in range(n) for j in range(n))
    out.append(f"l AS (SELECT l_returnflag, sqrt(greatest(0.0::DOUBLE, {lev})) AS l FROM r, e{n})")
    return ", ".join(out) + " SELECT l_returnflag, round(sum(0.5::DOUBLE * l / (SELECT sum(l) FROM l) + 0.5::DOUBLE / (SELECT count(*) FROM l)), 6) AS p FROM l GROUP BY l_returnflag"


@query(_leverage_sql())
def coreset_surrogate_logreg(spark, sf_dir):
    return coreset.importance(_lines(spark, sf_dir), "logreg").groupBy("l_returnflag").agg(_r(F.sum("p"), 6).alias("p"))


@query()
def coreset_surrogate_gmm(spark, sf_dir):
    """Around seeded centres; a seeding that SQL can't repeat, so it is held against NumPy in a test."""
    return coreset.importance(_lines(spark, sf_dir), "gmm").groupBy("l_returnflag").agg(_r(F.sum("p"), 8).alias("p"))


def _draws(how):
    def f(spark, sf_dir):
        c = coreset.build_coreset(_lines(spark, sf_dir), "kmeans", 1000, how=how)
        return c.agg(F.count("*").alias("rows"), F.sum("w").alias("weight"))

    f.__name__ = f"coreset_draw_{how}"
    return f


for _h in ("poisson", "systematic", "multinomial"):
    query()(_draws(_h))

# --- planning: the worked example, with models over [0, 500K), [500K, 1M), [300K, 900K), [900K, 1M)

STORED = [ranges.Stored("M1", 0, 500_000), ranges.Stored("M2", 500_000, 1_000_000), ranges.Stored("M3", 300_000, 900_000), ranges.Stored("M4", 900_000, 1_000_000)]
#: The same example on the order keys, in twentieths of their span; costs are in orders.
_TWENTIETHS = {"M1": (0, 10), "M2": (10, 20), "M3": (6, 18), "M4": (18, 20)}
_SPAN = "(SELECT max(o_orderkey) + 1 AS m FROM orders)"
_MODELS = f"(SELECT name, m * a // 20 AS lb, m * b // 20 AS ub FROM (VALUES {', '.join(f"('{n}', {a}, {b})" for n, (a, b) in _TWENTIETHS.items())}) t(name, a, b), {_SPAN})"
_ASKED = f"(SELECT m * 5 // 20 AS qlb, m AS qub FROM {_SPAN})"
_REL = f"(SELECT name, lb, ub FROM {_MODELS}, {_ASKED} WHERE lb >= qlb AND ub <= qub AND lb < ub)"
_NODES = f"(SELECT lb AS v FROM {_REL} UNION SELECT ub FROM {_REL} UNION SELECT qlb FROM {_ASKED} UNION SELECT qub FROM {_ASKED})"
_BELOW = f"(SELECT v, (SELECT count(*) FROM orders WHERE o_orderkey < v) AS below FROM {_NODES})"
_EDGES = f"(SELECT a.v AS src, b.v AS dst, CASE WHEN m.name IS NULL THEN b.below - a.below ELSE 1 END::DOUBLE AS cost, m.name AS model FROM {_BELOW} a JOIN {_BELOW} b ON a.v < b.v LEFT JOIN {_REL} m ON m.lb = a.v AND m.ub = b.v)"
_PATHS = f"WITH RECURSIVE e AS MATERIALIZED {_EDGES}, p AS (SELECT qlb AS v, 0::DOUBLE AS cost FROM {_ASKED} UNION ALL SELECT e.dst, p.cost + e.cost FROM p JOIN e ON e.src = p.v)"


def _orders_in(spark, sf_dir, twentieths):
    """The key at each of those twentieths of the order keys' span, and rows(a, b): how many orders lie between two of those keys."""
    o = table(spark, sf_dir, "orders").select("o_orderkey")
    m = o.agg(F.max("o_orderkey") + 1).first()[0]
    keys = {t: m * t // 20 for t in twentieths}
    below = dict(zip(keys.values(), o.agg(*[F.count_if(F.col("o_orderkey") < v) for v in keys.values()]).first(), strict=True))
    return keys, lambda a, b: below[b] - below[a]


def _example(spark, sf_dir):
    """The stored models, the range asked for and the rows of ranges."""
    keys, rows = _orders_in(spark, sf_dir, sorted({5, *(v for ab in _TWENTIETHS.values() for v in ab)}))
    return [ranges.Stored(n, keys[a], keys[b]) for n, (a, b) in _TWENTIETHS.items()], keys[5], keys[20], rows


@query(f"SELECT name FROM {_REL}")
def relevant_models(spark, sf_dir):
    models, lb, ub, _ = _example(spark, sf_dir)
    return spark.createDataFrame([(m.name,) for m in ranges.relevant(models, lb, ub)], "name string")


@query(f"SELECT v::BIGINT AS v FROM {_NODES}")
def strategy_nodes(spark, sf_dir):
    models, lb, ub, _ = _example(spark, sf_dir)
    return spark.createDataFrame([(v,) for v in ranges.endpoints(models, lb, ub)], "v long")


@query(f"SELECT src::BIGINT AS src, dst::BIGINT AS dst, cost, model FROM {_EDGES}")
def strategy_edges_merge(spark, sf_dir):
    models, lb, ub, rows = _example(spark, sf_dir)
    return spark.createDataFrame([(s.lb, s.ub, float(s.cost), s.model) for s in ranges.strategy_graph(models, lb, ub, ranges.linear_cost(), rows=rows)], "src long, dst long, cost double, model string")


@query(f"{_PATHS} SELECT min(cost) AS cost FROM p, {_ASKED} WHERE v = qub")
def cheapest_path(spark, sf_dir):
    models, lb, ub, rows = _example(spark, sf_dir)
    return spark.createDataFrame([(float(ranges.plan_range(models, lb, ub, ranges.linear_cost(), rows=rows).cost),)], "cost double")


@query(f"""WITH n AS (SELECT count(*) FILTER (o_orderkey >= qlb) AS s, count(*) FILTER (o_orderkey >= qlb AND o_orderkey < m * 6 // 20) AS to_m3, count(*) FILTER (o_orderkey >= qlb AND o_orderkey < m * 10 // 20) AS to_m2 FROM orders, {_SPAN}, {_ASKED})
SELECT unnest(['S1', 'S2', 'S3']) AS strategy, unnest([s, to_m3 + 2, to_m2 + 1])::DOUBLE AS cost FROM n""")
def strategy_costs(spark, sf_dir):
    """Scratch, the optimum through M3 and M4, and the best without M3."""
    c = ranges.linear_cost()
    models, lb, ub, rows = _example(spark, sf_dir)
    plans = {"S1": ranges.plan_scratch(lb, ub, c, rows), "S2": ranges.plan_range(models, lb, ub, c, rows=rows), "S3": ranges.plan_range([m for m in models if m.name != "M3" and m.name != "M4"], lb, ub, c, rows=rows)}
    return spark.createDataFrame([(k, float(p.cost)) for k, p in plans.items()], "strategy string, cost double")


LOG = [(0, 400), (100, 600), (300, 900), (500, 1000)]
_LOG = "(VALUES (0, 400), (100, 600), (300, 900), (500, 1000)) q(lb, ub)"
#: Such a log on the order keys, in twentieths of their span; costs are in orders.
ASKED_LOG = [(0, 8), (2, 12), (6, 18), (10, 20)]
_KEY_LOG = f"(SELECT m * a // 20 AS lb, m * b // 20 AS ub FROM (VALUES {', '.join(map(str, ASKED_LOG))}) t(a, b), {_SPAN})"
_KEY_ENDS = f"(SELECT v, (SELECT count(*) FROM orders WHERE o_orderkey < v) AS below FROM (SELECT lb AS v FROM {_KEY_LOG} UNION SELECT ub FROM {_KEY_LOG}))"


def _key_log(spark, sf_dir):
    """The log on the order keys, and the rows of ranges between its ends."""
    keys, rows = _orders_in(spark, sf_dir, sorted({v for q in ASKED_LOG for v in q}))
    return [(keys[a], keys[b]) for a, b in ASKED_LOG], rows


@query(f"SELECT a.v::BIGINT AS lb, b.v::BIGINT AS ub FROM {_KEY_ENDS} a JOIN {_KEY_ENDS} b ON a.v < b.v WHERE EXISTS (SELECT 1 FROM {_KEY_LOG} q WHERE q.lb <= a.v AND b.v <= q.ub)")
def range_candidates(spark, sf_dir):
    return spark.createDataFrame(ranges.range_candidates(_key_log(spark, sf_dir)[0]), "lb long, ub long")


@query(f"SELECT sum(ub - lb)::DOUBLE AS cost FROM {_LOG}")
def workload_cost_empty(spark, sf_dir):
    return spark.createDataFrame([(float(ranges.workload_cost(LOG, [], ranges.linear_cost())),)], "cost double")


@query(f"SELECT a.v::BIGINT AS lb, b.v::BIGINT AS ub, sum(b.below - a.below - 1)::DOUBLE AS utility FROM {_KEY_ENDS} a JOIN {_KEY_ENDS} b ON a.v < b.v JOIN {_KEY_LOG} q ON q.lb <= a.v AND b.v <= q.ub GROUP BY 1, 2")
def candidate_utility(spark, sf_dir):
    c = ranges.linear_cost()
    log, rows = _key_log(spark, sf_dir)
    return spark.createDataFrame([(*x, float(ranges.utility(log, [], x, c, rows))) for x in ranges.range_candidates(log)], "lb long, ub long, utility double")


@query(f"SELECT lb, ub, (SELECT count(*) FROM orders WHERE o_orderkey >= lb AND o_orderkey < ub) AS n FROM (SELECT (i * m) // 7 AS lb, ((i + 1) * m) // 7 AS ub FROM range(7) t(i), {_SPAN})")
def equi_width_ranges(spark, sf_dir):
    """Seven equal ranges of the order keys' span, and the orders in each."""
    o = table(spark, sf_dir, "orders").select("o_orderkey")
    parts = ranges.equi_width(o.agg(F.max("o_orderkey") + 1).first()[0], 7)
    n = o.agg(*[F.count_if((F.col("o_orderkey") >= a) & (F.col("o_orderkey") < b)) for a, b in parts]).first()
    return spark.createDataFrame([(a, b, k) for (a, b), k in zip(parts, n, strict=True)], "lb long, ub long, n long")


@query("SELECT lang FROM documents GROUP BY lang ORDER BY count(*) DESC, lang LIMIT 3")
def largest_values(spark, sf_dir):
    return spark.createDataFrame([(v,) for v in covers.largest_values(table(spark, sf_dir, "documents"), "lang", 3)], "lang string")


@query()
def greedy_selection(spark, sf_dir):
    c = ranges.linear_cost()
    log, rows = _key_log(spark, sf_dir)
    return spark.createDataFrame([(n, float(ranges.workload_cost(log, ranges.select_ranges(log, n, c, rows), c, rows))) for n in range(4)], "models int, cost double")


@query()
def cover_greedy_and_exact(spark, sf_dir):
    """Region by year cells, four stored sets, one query: greedy and exhaustive cost."""
    g = covers.Grid.of(wide(spark, sf_dir), ["n_regionkey", "order_year"])
    q = g.bits(lambda c: c["n_regionkey"] <= 2 and c["order_year"] >= 1997)
    models = {"r0": g.bits(lambda c: c["n_regionkey"] == 0 and c["order_year"] >= 1997), "r1": g.bits(lambda c: c["n_regionkey"] == 1 and c["order_year"] >= 1997), "y98": g.bits(lambda c: c["n_regionkey"] <= 2 and c["order_year"] == 1998), "out": g.bits(lambda c: c["n_regionkey"] == 4)}
    c = ranges.linear_cost()
    return spark.createDataFrame([(n, ",".join(sorted(p.chosen)), float(p.cost)) for n, p in (("greedy", covers.plan_cover(g, q, models, c)), ("exact", covers.plan_cover_exact(g, q, models, c)))], "how string, chosen string, cost double")


# --- measures

_C = "(SELECT l_returnflag AS a, l_linestatus AS b, count(*)::DOUBLE AS n FROM lineitem GROUP BY 1, 2)"


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY 1, 2")
def contingency(spark, sf_dir):
    return measure.contingency(table(spark, sf_dir, "lineitem"), "l_returnflag", "l_linestatus")


@query(f"""WITH t AS (SELECT sum(n * (n - 1) / 2) AS s, sum(n) * (sum(n) - 1) / 2 AS p FROM {_C}),
x AS (SELECT sum(n * (n - 1) / 2) AS a FROM (SELECT sum(n) AS n FROM {_C} GROUP BY a)), y AS (SELECT sum(n * (n - 1) / 2) AS b FROM (SELECT sum(n) AS n FROM {_C} GROUP BY b))
SELECT round((2 * s + p - a - b) / p, 6) AS rand, round((s - a * b / p) / ((a + b) / 2 - a * b / p), 6) AS adjusted_rand FROM t, x, y""")
def rand_indexes(spark, sf_dir):
    return measure.agreement(table(spark, sf_dir, "lineitem"), "l_returnflag", "l_linestatus").select(_r(F.col("rand")).alias("rand"), _r(F.col("adjusted_rand")).alias("adjusted_rand"))


# --- end to end


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """K-Means of regions 0 to 2: stored models of the three regions merged, against one from scratch."""
    d = line_features(wide(spark, sf_dir))
    e = ReuseEngine(d, "kmeans", k=5)
    e.materialize_cells(["n_regionkey"])
    r = e.fit_cells(lambda c: c["n_regionkey"] <= 2)
    rows = d.where(F.col("n_regionkey") <= 2)
    exact = e.train(rows)
    return spark.createDataFrame([(",".join(r.plan.chosen), r.model.n, measure.sse(rows, r.model) / measure.sse(rows, exact), measure.adjusted_rand(rows, exact, r.model))], "models string, rows double, sse_ratio double, adjusted_rand double")


QUERIES["merge_kmeans_e2e"] = flagship
WHOLE = "way string, parts long, speedup double, difference double"


FOUR = ("kmeans", "gmm", "logreg", "svm")
OLAP = {"region": "r_name", "segment": "c_mktsegment", "priority": "o_orderpriority", "type": "p_type", "year": "order_year", "returnflag": "l_returnflag", "linestatus": "l_linestatus"}


def _fixture(spark, sf_dir, family):
    return _lines(spark, sf_dir) if family in ("logreg", "svm") else blobs(spark, 20000, 6, 10) if family == "gmm" else embedding_mix(spark, sf_dir, 2.0)


def _whole(family, k):
    def f(spark, sf_dir):
        out = workloads.whole_data(_fixture(spark, sf_dir, family), family, k=k)
        return spark.createDataFrame([tuple(r[c] for c in ("way", "parts", "speedup", "difference")) for r in out], WHOLE)

    f.__name__ = f"whole_data_{family}"
    return f


for _f in FOUR:
    query()(_whole(_f, 10))


def _coverage(family):
    def f(spark, sf_dir):
        out = workloads.coverage_sweep(_fixture(spark, sf_dir, family), family)
        return spark.createDataFrame([tuple(float(r[c]) for c in ("coverage", "speedup", "speedup_rows", "difference")) for r in out], "coverage double, speedup double, speedup_rows double, difference double")

    f.__name__ = f"coverage_{family}"
    return f


def _epsilon(family):
    def f(spark, sf_dir):
        out = workloads.epsilon_sweep(_fixture(spark, sf_dir, family), family)
        return spark.createDataFrame([(r["eps"], r["size"], r["rows"], float(r["speedup"]), float(r["difference"])) for r in out], "eps double, size long, rows long, speedup double, difference double")

    f.__name__ = f"epsilon_{family}"
    return f


def _olap(family, name):
    def f(spark, sf_dir):
        out = workloads.olap_workload(line_features(wide(spark, sf_dir)), family, OLAP[name])
        return spark.createDataFrame([tuple(r[c] for c in ("query", "speedup", "difference", "warnings")) for r in out], "query string, speedup double, difference double, warnings string")

    f.__name__ = f"olap_{family}_{name}"
    return f


for _f in FOUR:
    query()(_coverage(_f))
    query()(_epsilon(_f))
    for _a in OLAP:
        query()(_olap(_f, _a))


def _ranges(family):
    def f(spark, sf_dir):
        out = workloads.range_workload(_fixture(spark, sf_dir, family), family)
        return spark.createDataFrame([(r["shuffle"], r["query"], r["lb"], r["ub"], float(r["coverage"]), float(r["difference"])) for r in out], "shuffle int, query string, lb long, ub long, coverage double, difference double")

    f.__name__ = f"random_ranges_{family}"
    return f


def _rollup(family, name, cell, group):
    """Models of a level's values from those one level below."""

    def f(spark, sf_dir):
        d = line_features(wide(spark, sf_dir))
        sets: dict[str, list] = {}
        for r in d.select(F.col(group).alias("g"), F.col(cell).alias("c")).distinct().orderBy("g", "c").collect():
            sets.setdefault(str(r["g"]), []).append(r["c"])
        out = workloads.subset_workload(d, family, F.col(cell), sets)
        return spark.createDataFrame([tuple(r[c] for c in ("query", "speedup", "difference", "warnings")) for r in out], "query string, speedup double, difference double, warnings string")

    f.__name__ = f"{name}_{family}"
    return f


for _f in FOUR:
    query()(_ranges(_f))
for _f in ("logreg", "kmeans"):
    query()(_rollup(_f, "year_from_quarters", "order_quarter", "order_year"))
    query()(_rollup(_f, "region_from_nations", "n_nationkey", "r_name"))


@query()
def merge_limits(spark, sf_dir):
    w = wide(spark, sf_dir)
    out = workloads.limits(line_features(w), line_features(w, drift=True))
    return spark.createDataFrame([tuple(r[c] for c in ("case", "weighting", "difference", "warnings")) for r in out], "case string, weighting string, difference double, warnings string")


@query()
def merge_regularisation(spark, sf_dir):
    return spark.createDataFrame([(r["way"], float(r["difference"])) for r in workloads.regularisation(_lines(spark, sf_dir))], "way string, difference double")


@query()
def held_out_logreg(spark, sf_dir):
    return spark.createDataFrame([tuple(r[c] for c in ("way", "runs", "mean", "spread")) for r in workloads.held_out(_lines(spark, sf_dir))], "way string, runs int, mean double, spread double")


@query(f"""WITH u AS (SELECT (xx % 10)::INT AS part, count(*) AS n FROM (SELECT l_orderkey AS xx FROM lineitem) GROUP BY 1)
SELECT part, n, true AS rows_near, true AS weight_near FROM u""")
def part_coreset_sizes(spark, sf_dir):
    """Coresets of ten parts: each has about the rows asked for and the weight of its own part."""
    d = stored(_lines(spark, sf_dir).select("tid", "x", "y", F.pmod("l_orderkey", F.lit(10)).cast("int").alias("part")), "parts", "part")
    out = []
    for r in d.groupBy("part").agg(F.count("*").alias("n")).orderBy("part").collect():
        m = r["n"] // 4
        c = coreset.build_coreset(d.where(F.col("part") == r["part"]), "logreg", m).agg(F.count("*").alias("k"), F.sum("w").alias("w")).first()
        out.append((r["part"], r["n"], abs(c["k"] - m) <= 0.15 * m, abs(c["w"] - r["n"]) <= 0.1 * r["n"]))
    return spark.createDataFrame(out, "part int, n long, rows_near boolean, weight_near boolean")


@query()
def cover_selection(spark, sf_dir):
    """A seeded log of predicates over region, year and segment: what storing 0 to 4 chosen sets saves."""
    g = covers.Grid.of(wide(spark, sf_dir), ["n_regionkey", "order_year", "c_mktsegment"])
    rng, c = np.random.default_rng(5), ranges.linear_cost()
    pick = lambda i: set(rng.choice(sorted({x[i] for x in g.cells}), 2, replace=False).tolist())
    log = []
    for _ in range(8):
        a, b = pick(0), pick(1)
        log.append(g.bits(lambda v: v["n_regionkey"] in a and v["order_year"] in b))  # noqa: B023
    price = lambda sets: sum(covers.plan_cover(g, q, {str(i): b for i, b in enumerate(sets)}, c).cost for q in log)
    chosen = covers.select_cover(g, log, 4, c)
    return spark.createDataFrame([(n, float(price(chosen[:n]))) for n in range(len(chosen) + 1)], "models int, cost double")


@query()
def range_engine_logreg(spark, sf_dir):
    """One range on the order key by every way, with models of four equal ranges and one gap."""
    t = table(spark, sf_dir, "lineitem")
    n = t.agg(F.max("l_orderkey")).first()[0] + 1
    e = ReuseEngine(line_features(t), "logreg", range_attr="l_orderkey")
    e.materialize_ranges(ranges.equi_width(n, 5)[:4], coreset_rows=1500)
    rows = e.rows(0, n)
    exact = e.fit_range(0, n, "scratch").model
    return spark.createDataFrame([(w, float(r.plan.cost), float(measure.diff_accuracy(rows, exact, r.model))) for w in ("merge", "coreset", "auto") for r in [e.fit_range(0, n, w)]], "way string, cost double, difference double")


@query()
def blob_merge(spark, sf_dir):
    """Generated clusters: K-Means of ten parts, merged."""
    p = workloads.parts(blobs(spark, 20000, 20, 10), 10)
    m = merge_kmeans(list(train_cells(p, "kmeans", F.col("part"), k=10, iters=5).values()), 10)
    return measure.agreement(measure.predicted(p, m), "truth", "pred")


@query("SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(avg(ln(1 + value)), 6) AS mu, round(var_pop(ln(1 + value)), 6) AS var FROM events GROUP BY 1, 2")
def day_window_models(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return day_models(e).select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n", _r("mu").alias("mu"), _r("var").alias("var"))


# --- more of the plans, streams and experiments


@query(f"{_PATHS} SELECT 'q' AS query_id, min(cost) AS cost FROM p, {_ASKED} WHERE v = qub")
def cheapest_path_table_function(spark, sf_dir):
    register(spark)
    edges = strategy_edges_merge(spark, sf_dir).select(F.lit("q").alias("query_id"), "*")
    edges.createOrReplaceTempView("strategy_edges")
    return spark.sql("SELECT query_id, sum(cost) AS cost FROM cheapest_path(TABLE(strategy_edges) PARTITION BY query_id) GROUP BY query_id")


@query("SELECT 250000::BIGINT AS lb, min(lb)::BIGINT AS ub FROM (VALUES (300000, 900000), (900000, 1000000)) chosen(lb, ub)")
def uncovered_gaps(spark, sf_dir):
    return spark.createDataFrame(ranges.plan_range(STORED, 250_000, 1_000_000, ranges.linear_cost()).gaps, "lb long, ub long")


@query(f"SELECT round((count(*) FILTER (o_orderkey >= m * 6 // 20))::DOUBLE / count(*), 6) AS coverage FROM orders, {_SPAN}, {_ASKED} WHERE o_orderkey >= qlb")
def coverage_ratio(spark, sf_dir):
    """The share of the asked orders that the cheapest plan takes from stored models."""
    models, lb, ub, rows = _example(spark, sf_dir)
    gaps = ranges.plan_range(models, lb, ub, ranges.linear_cost(), rows=rows).gaps
    return spark.createDataFrame([(round(1 - sum(rows(a, b) for a, b in gaps) / rows(lb, ub), 6),)], "coverage double")


@query("SELECT o_orderstatus, part, count(*) AS n FROM (SELECT o_orderstatus, ntile(10) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey)::INT AS part FROM orders) GROUP BY 1, 2")
def ntile_partitions(spark, sf_dir):
    part = F.ntile(10).over(Window.partitionBy("o_orderstatus").orderBy("o_orderkey")).alias("part")
    return table(spark, sf_dir, "orders").select("o_orderstatus", part).groupBy("o_orderstatus", "part").agg(F.count("*").alias("n"))


@query(f"SELECT n_regionkey, p_type, c_mktsegment, count(*) AS n FROM {WIDE} GROUP BY GROUPING SETS ((n_regionkey), (p_type, c_mktsegment))")
def grouping_sets_cells(spark, sf_dir):
    d = wide(spark, sf_dir)
    return d.groupingSets([["n_regionkey"], ["p_type", "c_mktsegment"]], "n_regionkey", "p_type", "c_mktsegment").agg(F.count("*").alias("n"))


@query("SELECT count(*) AS sessions, sum(n)::BIGINT AS events FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY 1, 2)")
def session_models(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return sessions(e).agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@query("SELECT count(*) AS windows, sum(n)::BIGINT AS events FROM (SELECT date_trunc('day', ts) - to_days(i::INT) AS d, event_type, count(*) AS n FROM events, range(2) r(i) GROUP BY 1, 2)")
def sliding_window_models(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return day_models(e, width="2 days", slide="1 day").agg(F.count("*").alias("windows"), F.sum("n").alias("events"))


def _compression(family):
    def f(spark, sf_dir):
        out = workloads.compression_sweep(_fixture(spark, sf_dir, family), family)
        return spark.createDataFrame([(r["parts"], r["mode"], r["rows"], float(r["seconds"]), float(r["difference"])) for r in out], "parts int, mode string, rows long, seconds double, difference double")

    f.__name__ = f"compression_{family}"
    return f


def _error_bars(family):
    def f(spark, sf_dir):
        out = workloads.error_bars(_fixture(spark, sf_dir, family), family)
        return spark.createDataFrame([tuple(r[c] for c in ("way", "runs", "mean", "spread")) for r in out], "way string, runs int, mean double, spread double")

    f.__name__ = f"error_bars_{family}"
    return f


for _f in FOUR:
    query()(_compression(_f))
    query()(_error_bars(_f))
