import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as e
from modelreuse import queries as q
from modelreuse.engine import ReuseEngine
from modelreuse.operators import measure
from modelreuse.sources import catalog
from modelreuse.sources.tables import line_features, table
from modelreuse.streaming.windows import day_models, event_stream, run_into

TABLES = "region nation customer supplier part orders lineitem events documents".split()


@pytest.mark.parametrize("name", sorted(q.ORACLE_SQL))
def test_query_equals_its_sql(spark, sf, name):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = c.sql(q.ORACLE_SQL[name])
    columns = sorted(want.columns)
    df = q.QUERIES[name](spark, sf)
    assert sorted(df.columns) == columns
    rows = lambda found, names: sorted(repr(tuple(round(float(r[names.index(k)]), 4) if isinstance(r[names.index(k)], float) else r[names.index(k)] for k in columns)) for r in found)
    assert rows([tuple(r) for r in df.collect()], df.columns) == rows(want.fetchall(), want.columns)


def test_engine_ways_agree(spark, sf):
    d = line_features(table(spark, sf, "lineitem"))
    eng = ReuseEngine(d, "logreg", range_attr="l_orderkey")
    eng.materialize_ranges([(0, 500), (500, 1000)], coreset_rows=800)
    exact = eng.fit_range(0, 1500, "scratch")
    for way in ("merge", "coreset", "auto"):
        r = eng.fit_range(0, 1500, way)
        assert r.plan.gaps == [(1000, 1500)] and measure.diff_accuracy(eng.rows(0, 1500), exact.model, r.model) < 3
    assert eng.explain(0, 1500)["scratch"].cost == d.count()


def test_catalog_round_trip(spark, sf, tmp_path):
    d = line_features(table(spark, sf, "lineitem"))
    eng = ReuseEngine(d, "logreg", range_attr="l_orderkey")
    eng.materialize_ranges([(0, 700)])
    m = {n: x for n, (_, x) in eng.ranges.items()}
    for version in (1, 2):
        catalog.append(catalog.rows(spark, m, "line", version, {"0-700": (0, 700)}), str(tmp_path))
    back = catalog.models(catalog.newest(spark, str(tmp_path), "logreg", "line", as_of=1))
    assert back["0-700"].coef.tolist() == m["0-700"].coef.tolist() and back["0-700"].info["ub"] == 700
    assert catalog.newest(spark, str(tmp_path), "logreg", "other").count() == 0


def test_streamed_windows_equal_batch_windows(spark, sf, tmp_path):
    (tmp_path / "in").mkdir()
    (tmp_path / "in/events.parquet").write_bytes(open(f"{sf}/events.parquet", "rb").read())
    got = run_into(day_models(event_stream(spark, str(tmp_path / "in"))), "day_models", str(tmp_path / "c")).collect()
    batch = table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    want = {(r["start"], r["event_type"]): r["n"] for r in day_models(batch).collect()}
    assert got and all(want[r["start"], r["event_type"]] == r["n"] for r in got)


def test_entry(spark):
    r = e.entry(spark).first()
    assert r["sse_ratio"] < 1.5 and set(q.QUERIES) <= set(e.queries())


def test_stored_coresets_scan_no_base_rows_and_models_come_back(spark, sf, tmp_path):
    d = line_features(table(spark, sf, "lineitem"))
    e = ReuseEngine(d, "logreg", range_attr="l_orderkey")
    e.materialize_ranges([(0, 700), (700, 1500)], coreset_rows=500)
    assert all("lineitem" not in c._jdf.queryExecution().executedPlan().toString() for c in e.coresets.values())
    assert e.count_rows(0, 1 << 40) == d.count()
    assert e.count_rows(100, 300) == d.where("l_orderkey >= 100 and l_orderkey < 300").count()
    r = e.fit_range(0, 1500, "coreset")
    assert r.rows_scanned == 0
    e.save(f"file://{tmp_path}/models", "lines")
    other = ReuseEngine(d, "logreg", range_attr="l_orderkey")
    other.restore(f"file://{tmp_path}/models", "lines")
    assert (other.fit_range(0, 1500).model.coef == e.fit_range(0, 1500).model.coef).all()


#: Queries that once made their data up.
FROM_TABLES = [
    "relevant_models",
    "strategy_nodes",
    "strategy_edges_merge",
    "cheapest_path",
    "cheapest_path_table_function",
    "strategy_costs",
    "coverage_ratio",
    "equi_width_ranges",
    "coreset_size_table",
    "range_candidates",
    "candidate_utility",
    "greedy_selection",
]


@pytest.mark.parametrize("name", FROM_TABLES)
def test_query_needs_its_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        q.QUERIES[name](spark, str(tmp_path)).collect()


def test_greedy_selection_counts_orders(spark, sf):
    keys = [r[0] for r in table(spark, sf, "orders").select("o_orderkey").collect()]
    m = max(keys) + 1
    cost = [r["cost"] for r in q.greedy_selection(spark, sf).collect()]
    assert cost[0] == sum(m * a // 20 <= k < m * b // 20 for a, b in q.ASKED_LOG for k in keys) and cost == sorted(cost, reverse=True) and cost[3] < cost[0]
