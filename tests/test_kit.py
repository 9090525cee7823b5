import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from modelreuse.engine import ReuseEngine
from modelreuse.operators import measure
from modelreuse.operators.assemble import merge
from modelreuse.operators.learn import train_cells
from modelreuse.plans import covers, logs
from modelreuse.plans.predicates import And, Compare, In, Interval, Not, Or, intervals, parse
from modelreuse.plans.ranges import Stored, linear_cost, plan_range
from modelreuse.plans.table_functions import register
from modelreuse.sources import catalog
from modelreuse.sources.tables import blobs, line_features, table
from modelreuse.streaming.windows import day_models, event_stream, moments_by_type, rolling_coreset, run_into

leaf = st.one_of(st.builds(Compare, st.just("a"), st.sampled_from(["=", "<>", "<", "<=", ">", ">="]), st.integers(-3, 8)), st.builds(lambda v: In("a", tuple(v)), st.lists(st.integers(-3, 8), max_size=3)))
tree = st.recursive(leaf, lambda c: st.one_of(st.builds(lambda x: And(tuple(x)), st.lists(c, min_size=1, max_size=3)), st.builds(lambda x: Or(tuple(x)), st.lists(c, min_size=1, max_size=3)), st.builds(Not, c)), max_leaves=6)


@settings(max_examples=150, deadline=None)
@given(tree)
def test_tests_and_intervals_of_a_predicate_equal_its_rows(p):
    values = range(-6, 12)
    want = {v for v in values if p.test({"a": v})}
    spans = intervals(p, "a")
    assert {v for v in values if any(lo <= v < hi for lo, hi in spans)} == want
    for lo, hi in itertools.combinations(range(-5, 11, 3), 2):
        inside = {p.test({"a": v}) for v in range(lo, hi)}
        found = p.test({"a": Interval(lo, hi)})
        assert found is None or inside == {found}


def test_text_of_a_predicate(spark):
    text = "(a IN (1, 2) OR b = 'it''s') AND NOT a BETWEEN 4 AND 6 AND c >= -1.5"
    p = parse(text)
    rows = spark.createDataFrame([(a, b, c) for a in (1, 2, 4, 7, None) for b in ("it's", "x", None) for c in (-2.0, 0.0, None)], "a int, b string, c double")
    assert rows.where(p.column()).exceptAll(rows.where(text)).isEmpty() and rows.where(text).exceptAll(rows.where(p.sql())).isEmpty()
    assert parse(p.sql()).test({"a": 1, "b": "x", "c": 0.0}) is True and p.test({"a": None, "b": "x", "c": 0.0}) is None
    for bad in ("a = ", "a = 1 b", "a IN (1", "a # 1", ""):
        with pytest.raises(ValueError):
            parse(bad)


def test_fit_by_predicate(spark, sf):
    d = line_features(table(spark, sf, "lineitem"))
    e = ReuseEngine(d, "linreg", range_attr="l_orderkey")
    e.materialize_ranges([(0, 400), (400, 800)], coreset_rows=300)
    r = e.fit("l_orderkey < 400 OR l_orderkey BETWEEN 600 AND 799")
    assert r.model.n == d.where("l_orderkey < 400 OR l_orderkey BETWEEN 600 AND 799").count()
    assert [s.kind for s in r.plan.steps] == ["reuse", "build"]
    assert e.explain_frame(0, 800).select("way").distinct().count() == 3
    with pytest.raises(ValueError):
        e.fit("l_orderkey < 0")
    e.materialize_cells(["l_returnflag"], edges=[0, 500, 1000])
    text = "l_returnflag IN ('A', 'R') AND l_orderkey < 700"
    r = e.fit(text)
    assert r.model.n == d.where(text).count() and len(r.plan.chosen) == 2
    assert e.fit(text, way="scratch").model.n == r.model.n
    with pytest.raises(ValueError):
        e.fit("l_returnflag = 'none'")


def test_answers_that_miss_the_quality_are_trained_from_scratch(spark, sf):
    d = line_features(table(spark, sf, "lineitem"))
    e = ReuseEngine(d, "logreg", range_attr="l_orderkey")
    e.materialize_ranges([(0, 1100), (1100, 1200), (1200, 1300), (1300, 1400), (1400, 1500)], coreset_rows=100)
    text = "l_orderkey >= 0 AND l_orderkey < 1500"
    exact = e.fit(text, "scratch").model
    merged = e.fit(text)
    assert merged.warnings and not np.allclose(merged.model.coef, exact.coef)
    for r in (e.fit(text, eps=0.1), e.fit(text, "coreset", eps=0.01, coreset_rows=100)):
        assert np.allclose(r.model.coef, exact.coef, atol=1e-6) and r.warnings[0].startswith("scratch")


def test_selection_of_many_cells(spark):
    d = spark.range(300).select("id", F.when(F.col("id") % 100 > 0, F.col("id") % 100).alias("a"))
    g = covers.Grid.of(d, ["a"])
    for most in (10, 90):
        bits = g.bits(lambda c: c["a"] is None or c["a"] < most)  # noqa: B023
        assert g.selected(d, bits).count() == 3 * most == g.rows(bits)


def test_plans_of_a_log_equal_plans_one_by_one(spark):
    rng = np.random.default_rng(0)
    span = lambda n: [tuple(sorted(rng.choice(60, 2, replace=False).tolist())) for _ in range(n)]
    queries, models = span(12), [Stored(f"m{i}", a, b) for i, (a, b) in enumerate(span(15))]
    q = spark.createDataFrame([(str(i), a, b) for i, (a, b) in enumerate(queries)], logs.QUERY_LOG)
    m = spark.createDataFrame([(x.name, x.lb, x.ub) for x in models], "name string, lb long, ub long")
    got = {r["query_id"]: r["cost"] for r in logs.cheapest_plans(logs.graph_edges(q, m)).groupBy("query_id").agg(F.sum("cost").alias("cost")).collect()}
    assert got == {str(i): plan_range(models, a, b, linear_cost()).cost for i, (a, b) in enumerate(queries)}


def test_plan_of_one_dimension():
    counts = {"a": 5, "b": 7, "c": 2, "d": 9}
    p = covers.plan_dimension(counts, {"a", "b", "c"}, {"m": {"a", "b"}, "far": {"a", "c"}, "out": {"c", "d"}}, linear_cost())
    assert p.cost == 1 + 2 and p.gaps == [(2, 3)]
    assert covers.plan_dimension(counts, {"a", "c"}, {"far": {"a", "c"}}, linear_cost()).chosen == ("far",)


@pytest.mark.parametrize("family", ["kmeans", "gmm", "logreg"])
def test_merging_in_sql(spark, sf, family):
    d = line_features(table(spark, sf, "lineitem")) if family == "logreg" else blobs(spark, 1500, 3, 4)
    m = train_cells(d, family, F.pmod("tid", F.lit(4)), k=4)
    register(spark)
    rows = catalog.rows(spark, m, "s").withColumn("query_id", F.when(F.col("model_id") < "2", "p").otherwise("q")).withColumn("k", F.lit(4))
    got = {r["query_id"]: r for r in spark.sql("SELECT * FROM merge_models(TABLE({rows}) PARTITION BY query_id)", rows=rows).collect()}
    for q, names in (("p", "01"), ("q", "23")):
        want = merge([m[n] for n in names], 4)
        assert got[q]["n"] == want.n
        key = "coef" if family == "logreg" else "centres"
        assert np.allclose(got[q][key], getattr(want, key))


def _files(spark, df, path, n):
    df.repartitionByRange(n, df.columns[0]).write.parquet(str(path))


def test_state_of_a_stream_survives_a_restart(spark, sf, tmp_path):
    e = table(spark, sf, "events")
    _files(spark, e.where("event_id % 2 = 0"), tmp_path / "in", 3)
    run = lambda: {r["event_type"]: r for r in moments_by_type(spark, str(tmp_path / "in"), f"file://{tmp_path}/state", 1).collect()}
    run()
    e.where("event_id % 2 = 1").repartition(2).write.mode("append").parquet(str(tmp_path / "in"))
    got = run()
    want = e.groupBy("event_type").agg(F.count("*").alias("n"), F.avg(F.log1p("value")).alias("mu"), F.var_pop(F.log1p("value")).alias("var")).collect()
    for r in want:
        g = got[r["event_type"]]
        assert g["n"] == r["n"] and abs(g["mu"] - r["mu"]) < 1e-9 and abs(g["var"] - r["var"]) < 1e-6


def test_rolling_coreset(spark, tmp_path):
    d = blobs(spark, 6000, 4, 3)
    _files(spark, d, tmp_path / "in", 3)
    s = spark.readStream.schema(d.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    c = rolling_coreset(s, "kmeans", 600, f"file://{tmp_path}/state", k=3)
    r = c.agg(F.count("*").alias("n"), F.sum("w").alias("w"), F.count_distinct("tid").alias("ids")).first()
    assert abs(r["n"] - 600) <= 120 and r["ids"] == r["n"] and abs(r["w"] / 6000 - 1) < 0.2
    from modelreuse.operators.coreset import fit_coreset

    assert measure.sse(d, fit_coreset(c, "kmeans", 3)) < 1.1 * measure.sse(d, train_cells(d, "kmeans", k=3)["all"])


def test_late_rows_are_left_out_of_closed_windows(spark, tmp_path):
    row = lambda i, ts: (i, ts, 1, "a", 1.0, "{}")
    schema = "event_id long, ts string, user_id long, event_type string, value double, props string"
    for i, rows in enumerate([[row(1, "2024-01-01 10:00:00"), row(2, "2024-01-05 10:00:00")], [row(4, "2024-01-04 11:00:00")], [row(3, "2024-01-01 11:00:00")], [row(5, "2024-01-09 00:00:00")]]):
        spark.createDataFrame(rows, schema).withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in" / f"p{i}"))
    s = spark.readStream.schema("event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in")).withColumn("ts", F.col("ts").cast("timestamp"))
    out = {r["start"].day: r["n"] for r in run_into(day_models(s), "late_days", str(tmp_path / "state")).collect()}
    # Spark tells late rows by the watermark of the batch before: the first day closed in the second batch,
    # so its row in the third is dropped; the fourth day was still open.
    assert out[1] == 1 and out[4] == 1 and out[5] == 1
    assert event_stream(spark, str(tmp_path / "in")).isStreaming
