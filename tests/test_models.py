import numpy as np
import pytest
from pyspark.sql import functions as F

from modelreuse.operators import coreset, learn, measure
from modelreuse.operators.assemble import average_parameters, bhattacharyya, fuse, merge, merge_gmm, merge_kmeans, merge_warnings
from modelreuse.operators.learn import Model, prepared, reduce_cells, train_cells, weighted_kmeans
from modelreuse.operators.workloads import olap_queries, parts
from modelreuse.sources.tables import blobs, embedding_mix, line_features, table


def gaussians(n, d, seed):
    rng = np.random.default_rng(seed)
    s = rng.normal(size=(n, d, d))
    return Model("gmm", 100.0 * (seed + 1), weights=rng.dirichlet(np.ones(n)), centres=rng.normal(size=(n, d)), covariances=s @ s.transpose(0, 2, 1) + np.eye(d))


def moments(w, mu, s):
    m = (w[:, None] * mu).sum(0)
    return m, (w[:, None, None] * (s + (mu - m)[:, :, None] * (mu - m)[:, None, :])).sum(0)


def test_fusing_keeps_the_mixture_moments_and_distance_is_symmetric():
    a, b = gaussians(3, 2, 0), gaussians(3, 2, 1)
    for k in (5, 3, 1):
        m = merge_gmm([a, b], k)
        whole = moments(np.concatenate([a.weights, b.weights]) / 2, np.concatenate([a.centres, b.centres]), np.concatenate([a.covariances, b.covariances]))
        got = moments(m.weights, m.centres, m.covariances)
        assert len(m.weights) == k and abs(m.weights.sum() - 1) < 1e-9
        assert np.allclose(whole[0], got[0]) and np.allclose(whole[1], got[1])
    x = (a.centres[0], a.covariances[0], a.centres[1], a.covariances[1])
    assert bhattacharyya(*x) == pytest.approx(bhattacharyya(*x[2:], *x[:2])) and bhattacharyya(*x[:2], *x[:2]) == pytest.approx(0)
    w, mu, s = fuse(0.3, *x[:2], 0.7, *x[2:])
    other = 0.3 * (x[1] + np.outer(x[0] - mu, x[0] - mu)) + 0.7 * (x[3] + np.outer(x[2] - mu, x[2] - mu))
    assert np.allclose(s, other)


def test_merging_kmeans_keeps_counts_and_single_models():
    m = [Model("kmeans", 30, centres=np.array([[0.0], [10.0]]), counts=np.array([10.0, 20.0])), Model("kmeans", 30, centres=np.array([[0.4], [9.0]]), counts=np.array([15.0, 15.0]))]
    out = merge_kmeans(m, 2)
    assert out.counts.sum() == 60 and sorted(out.centres[:, 0].round(3)) == [0.24, 9.571]
    assert merge([m[0]]) is m[0]
    with pytest.raises(ValueError):
        merge([m[0], gaussians(2, 2, 0)])


def test_averaging_and_warnings():
    a, b = Model("logreg", 10, coef=np.array([1.0, 2.0]), ones=9), Model("logreg", 90, coef=np.array([3.0, 0.0]), ones=85)
    assert average_parameters([a, b]).coef.tolist() == [2.0, 1.0]
    assert average_parameters([a, b], "rows").coef.tolist() == pytest.approx([2.8, 0.2])
    assert "label skew" in merge_warnings([a, b])


def test_grouped_training_equals_training_alone(spark, sf):
    d = parts(line_features(table(spark, sf, "lineitem")), 2)
    for family in ("logreg", "svm", "linreg"):
        both = train_cells(d, family, F.col("part"))
        one = train_cells(d.where("part = 1"), family)["all"]
        assert np.allclose(both["1"].coef, one.coef, atol=1e-6)
        exact = train_cells(d, family)["all"]
        assert measure.diff_accuracy(d, exact, average_parameters(list(both.values()))) < 1 if family != "linreg" else True


def test_lloyd_never_raises_the_cost_and_finds_planted_clusters(spark, sf):
    d = embedding_mix(spark, sf, 2.0)
    costs = [train_cells(d, "kmeans", k=10, iters=i)["all"].info["sse"] for i in (1, 2, 4)]
    assert costs[0] >= costs[1] >= costs[2]
    m = train_cells(d, "kmeans", k=10)["all"]
    merged = merge_kmeans(list(train_cells(parts(d, 3), "kmeans", F.col("part"), k=10).values()), 10)
    assert measure.adjusted_rand(d, m, merged) > 0.9
    assert measure.sse(d, merged) <= 8 * (np.log(10) + 2) * measure.sse(d, m)


def test_mixtures_by_likelihood(spark):
    d = blobs(spark, 1500, 3, 3)
    m = train_cells(d, "gmm", k=3)["all"]
    merged = merge_gmm(list(train_cells(parts(d, 2), "gmm", F.col("part"), k=3).values()), 3, "rows")
    assert measure.loglik_ratio(d, m, m) == 1 and measure.loglik_ratio(d, m, merged) > 0.95


def test_coreset_sizes_and_probabilities(spark, sf):
    assert [coreset.coreset_size("kmeans", 10, 5, e, include_delta=False) for e in (0.1, 0.2)] == [5000, 1250]
    assert [coreset.coreset_size("kmeans", 10, 5, e) for e in (0.1, 0.2)] == [5300, 1325]
    d = line_features(table(spark, sf, "lineitem"))
    for family in ("kmeans", "gmm", "logreg", "svm"):
        assert coreset.importance(d, family).agg(F.sum("p")).first()[0] == pytest.approx(1)
    n = d.count()
    every = coreset.build_coreset(d, "kmeans", n + 1)
    assert every.count() == n and every.agg(F.sum("w")).first()[0] == n
    total = np.mean([coreset.build_coreset(d, "kmeans", 500, seed=s).agg(F.sum("w")).first()[0] for s in range(6)])
    assert abs(total / n - 1) < 0.05
    a = coreset.build_coreset(d, "kmeans", 300).select("tid").toPandas()["tid"]
    b = coreset.build_coreset(d.repartition(7), "kmeans", 300).select("tid").toPandas()["tid"]
    assert sorted(a) == sorted(b)
    assert coreset.build_coreset(d, "kmeans", 200, how="systematic").count() in range(195, 201)
    with pytest.raises(ValueError):
        coreset.pool([every], "gmm")


def test_coreset_bound_and_compression(spark, sf):
    d = line_features(table(spark, sf, "lineitem"))
    rng = np.random.default_rng(1)
    c = coreset.build_coreset(d, "kmeans", 2000)
    assert max(abs(b / a - 1) for a, b in coreset.coreset_error(d, c, [rng.normal(size=(5, 4)) for _ in range(4)])) < 0.15
    top = coreset.compress(c, 200, "kmeans", mode="top")
    assert top.count() == 200 and top.agg(F.sum("w")).first()[0] == pytest.approx(c.agg(F.sum("w")).first()[0])


def test_degenerate_inputs(spark):
    d = spark.createDataFrame([(i, [1.0, 1.0], 1.0) for i in range(5)], "tid long, x array<double>, y double")
    assert train_cells(d, "kmeans", k=3)["all"].counts.sum() == 5
    assert np.isfinite(train_cells(d, "logreg")["all"].coef).all()
    assert train_cells(d.where("tid < 0"), "kmeans", k=3) == {} and train_cells(d.where("tid < 0"), "svm") == {}
    nulls = d.unionByName(spark.createDataFrame([(9, [None, 1.0], 0.0)], d.schema))
    assert train_cells(nulls, "linreg")["all"].n == 5
    assert coreset.importance(d, "kmeans").agg(F.sum("p")).first()[0] == pytest.approx(1)


def test_weights_stand_for_repeats_and_agreement(spark):
    x, w = np.array([[0.0], [1.0], [5.0]]), np.array([2.0, 1.0, 3.0])
    assert weighted_kmeans(x, w, 2)[2] == pytest.approx(weighted_kmeans(np.repeat(x, w.astype(int), 0), np.ones(6), 2)[2])
    d = spark.createDataFrame([(0, 5), (0, 5), (1, 7), (1, 7)], "a int, b int")
    r = measure.agreement(d, "a", "b").first()
    assert (r["rand"], r["adjusted_rand"]) == (1, 1)
    assert len(olap_queries([1, 2, 3, 4, 5])) == 26


def test_reduction_adds_up(spark):
    d = spark.createDataFrame([(i, [float(i)], 0.0) for i in range(10)], "tid long, x array<double>, y double").repartition(3)
    assert reduce_cells(prepared(d), lambda p, x, y, w: np.array([x.sum(), w.sum()]), {"all": None})["all"].tolist() == [45.0, 10.0]


def test_compressing_keeps_size_and_weight(spark):
    d = blobs(spark, 20000, 4, 5)
    c = coreset.build_coreset(d, "kmeans", 2000, 5, 0)
    s = coreset.compress(c, 1000, "kmeans", 5, 0)
    n, w = s.agg(F.count("*"), F.sum("w")).first()
    assert 850 < n < 1150
    assert abs(w / 20000 - 1) < 0.15


def test_experiments_run_whole(spark, monkeypatch):
    from modelreuse import queries as q
    from modelreuse.operators import workloads

    d = spark.createDataFrame([(i, [float(i % 5), float(i % 3)], float(i % 2), i % 4) for i in range(64)], "tid long, x array<double>, y double, v int")
    assert len(workloads.olap_workload(d, "logreg", "v")) == 11
    for family in ("kmeans", "gmm", "logreg", "svm"):
        assert {f"{n}_{family}" for n in ("whole_data", "coverage", "epsilon", "compression", "error_bars")} <= set(q.QUERIES)
        assert {f"olap_{family}_{a}" for a in q.OLAP} <= set(q.QUERIES)
    asked = []
    for name in ("whole_data", "coverage_sweep", "epsilon_sweep", "compression_sweep", "olap_workload"):
        monkeypatch.setattr(workloads, name, lambda *a, **k: asked.append((a[1:], k)) or [])
    monkeypatch.setattr(q, "_fixture", lambda *a: None)
    monkeypatch.setattr(q, "wide", lambda *a: d)
    monkeypatch.setattr(q, "line_features", lambda x: x)
    for name in ("whole_data_kmeans", "coverage_svm", "epsilon_gmm", "compression_logreg", "olap_logreg_priority"):
        q.QUERIES[name](spark, "")
    # Nothing but the family, the attribute and K: the workloads' own defaults are the whole sweeps.
    assert asked == [(("kmeans",), {"k": 10}), (("svm",), {}), (("gmm",), {}), (("logreg",), {}), (("logreg", "o_orderpriority"), {})]


def test_incremental_clusterings_are_sequential(spark):
    d = spark.createDataFrame([(i, [float(v)]) for i, v in enumerate([0, 10, 1, 9, 2, 11, 0, 10])], "tid long, x array<double>").coalesce(1).sortWithinPartitions("tid")
    m = learn.incremental(d, "kmeans", 2)
    assert not m.exact and sorted(m.centres[:, 0]) == pytest.approx([0.75, 10.0]) and sorted(m.counts) == [4, 4]
    b = blobs(spark, 4000, 3, 3).repartition(3)
    g, start = learn.incremental(b, "gmm", 3), train_cells(b, "gmm", k=3)["all"]
    assert not g.exact and g.n == pytest.approx(4000) and g.weights.sum() == pytest.approx(1)
    assert measure.loglik_ratio(b, start, g) > 0.95
    s = learn.incremental(b, "kmeans", 3)
    assert s.counts.sum() == 4000 and not s.exact
    assert learn.incremental(d.where("tid < 0"), "kmeans", 2) is None and learn.incremental(d.where("tid < 0"), "gmm", 2) is None


def test_multinomial_draws_have_no_bound_and_add_up(spark):
    # One row has half of the probability.
    d = spark.range(2001).select(F.col("id").alias("tid"), F.lit(1.0).alias("w_in"), F.when(F.col("id") == 7, 0.5).otherwise(0.5 / 2000).alias("p"))
    for m in (1000, 5000):
        hits = {r["tid"]: r["w"] * r["p"] * m for r in coreset.draw(d, m, 3, "multinomial").collect()}
        assert sum(hits.values()) == pytest.approx(m) and all(abs(h - round(h)) < 1e-6 for h in hits.values())
        assert abs(hits[7] - m / 2) < 4 * (m / 4) ** 0.5
    again = coreset.draw(d.repartition(5), 1000, 3, "multinomial").select("tid", "w").collect()
    assert sorted(again) == sorted(coreset.draw(d, 1000, 3, "multinomial").select("tid", "w").collect())


def test_cheapest_path_in_sql(spark):
    from modelreuse.plans.table_functions import register

    register(spark)
    rows = [("a", 0, 5, 5.0, None), ("a", 0, 9, 4.0, "m"), ("a", 5, 9, 1.0, "n"), ("b", 2, 3, 1.0, None)]
    spark.createDataFrame(rows, "query_id string, src long, dst long, cost double, model string").createOrReplaceTempView("some_edges")
    got = spark.sql("SELECT * FROM cheapest_path(TABLE(some_edges) PARTITION BY query_id)").collect()
    assert sorted((r.query_id, r.src, r.dst, r.cost) for r in got) == [("a", 0, 9, 4.0), ("b", 2, 3, 1.0)]


def test_hashes_of_purposes_are_independent(spark):
    """Parts, seeds and draws are decided by numbers of their own: no part is drawn whole or lost."""
    from modelreuse.operators import workloads

    d = workloads.parts(blobs(spark, 50_000, 4, 5), 10)
    models = train_cells(d, "kmeans", F.col("part"), k=5, iters=2)
    assert sorted(models) == [str(i) for i in range(10)] and all(4500 < m.n < 5500 and len(m.centres) == 5 for m in models.values())
    for i in range(10):
        one = d.where(F.col("part") == i)
        c = coreset.build_coreset(one, "kmeans", 500).agg(F.count("*").alias("n"), F.sum("w").alias("w")).first()
        assert abs(c["n"] - 500) < 5 * 500**0.5 and abs(c["w"] - one.count()) < 0.1 * one.count()


def test_poisson_weights_are_calibrated(spark):
    """Drawn rows weigh what they stand for; rows taken for certain keep their own weight; estimates have no visible bias."""
    # Ten heavy rows are certain at m = 100, the other thousand are drawn.
    d = spark.range(1010).select(F.col("id").alias("tid"), F.when(F.col("id") < 10, 300.0).otherwise(1.0).alias("w_in"))
    d = d.withColumn("p", F.when(F.col("tid") < 10, 0.05).otherwise(0.0005)).cache()
    tids = 0.0
    for seed in range(20):
        got = coreset.draw(d, 100, seed).toPandas()
        assert (got.w[got.tid < 10] == 300).all() and (got.tid < 10).sum() == 10
        assert got.w.sum() == pytest.approx(4000)
        rest = got[got.tid >= 10]
        assert 0 < len(rest) < 100
        tids += (rest.w * rest.tid).sum() / 20
    # Sum of ids 10..1009; the mean of 20 draws of about 50 rows has a spread of some 1.8 % here.
    assert tids == pytest.approx(509_500, rel=0.09)
    assert coreset.draw(d.where("tid < 0"), 100).count() == 0
    assert coreset.draw(d.where("tid < 10"), 1000).agg(F.sum("w")).first()[0] == 3000


def test_sets_of_cells_are_trained_together(spark):
    """Overlapping sets of cells in one training equal models of their rows trained alone."""
    d = blobs(spark, 3000, 3, 3).withColumn("y", (F.get("x", 0) > 0).cast("double")).withColumn("c", F.pmod("tid", F.lit(4)))
    sets = {"a": [0, 1], "b": [1, 2, 3], "all": [0, 1, 2, 3]}
    got = train_cells(d, "logreg", F.col("c"), queries=sets)
    for q, cells in sets.items():
        alone = train_cells(d.where(F.col("c").isin(cells)), "logreg")["all"]
        assert got[q].n == alone.n and np.allclose(got[q].coef, alone.coef, atol=1e-6)
    p = learn.prepared(d, F.col("c"))
    members = {str(c): [q for q, of in sets.items() if c in of] for c in range(4)}
    far = measure.differences(p, {q: (got[q], got["all"]) for q in sets}, members)
    for q, cells in sets.items():
        assert far[q] == pytest.approx(measure.diff_accuracy(d.where(F.col("c").isin(cells)), got[q], got["all"]))
    for family in ("kmeans", "gmm"):
        m = train_cells(d, family, F.col("c"), k=3, queries=sets)
        far = measure.differences(p, {q: (m[q], m["all"]) for q in sets}, members)
        for q, cells in sets.items():
            assert far[q] == pytest.approx(measure.dissimilarity(d.where(F.col("c").isin(cells)), m[q], m["all"]), abs=1e-9)


def test_gmm_surrogate_by_hand(spark):
    from modelreuse.operators.learn import plus_plus, seed_rows

    d = blobs(spark, 400, 2, 3)
    rows = d.collect()
    x = np.array([r["x"] for r in rows])
    sample, w = seed_rows(learn.prepared(d), 0, 3)["all"]
    c = plus_plus(sample, w, 3, np.random.default_rng(0))
    d2 = ((x[:, None] - c[None]) ** 2).sum(2)
    at, near = d2.argmin(1), d2.min(1)
    n, cost = np.bincount(at, minlength=3), np.bincount(at, near, minlength=3)
    mean, alpha = cost.sum() / len(x), 16 * (np.log(3) + 2)
    s = alpha * near / mean + 2 * alpha * cost[at] / (n[at] * mean) + 4 * len(x) / n[at]
    got = {r["tid"]: r["p"] for r in coreset.importance(d, "gmm", 3).collect()}
    assert np.allclose([got[r["tid"]] for r in rows], s / s.sum())


def test_stacked_kernels_and_blocks_equal_one_set_at_a_time(spark, monkeypatch):
    """Sets with unlike numbers of centres, blocks that split a cell, a cell of one row; against NumPy on all rows."""
    rng = np.random.default_rng(4)
    x, cells = rng.normal(size=(700, 3)) * [1, 30, 0.1] + [0, 1e4, 5], ["a"] * 400 + ["b"] * 299 + ["c"]
    w = rng.uniform(0.5, 2, 700)
    d = spark.createDataFrame([(c, v.tolist(), 0.0, float(u), i) for i, (c, v, u) in enumerate(zip(cells, x, w, strict=True))], "cell string, x array<double>, y double, w double, tid long")
    monkeypatch.setattr(learn, "BLOCK_ROWS", 50)
    packed = learn.blocks(d)
    assert {r["cell"]: r["n"] for r in packed.groupBy("cell").agg(F.sum("n").alias("n")).collect()} == {"a": 400, "b": 299, "c": 1}
    members = {"a": ["ab", "ac"], "b": ["ab"], "c": ["ac"]}
    inside = {"ab": np.isin(cells, ["a", "b"]), "ac": np.isin(cells, ["a", "c"])}
    mix = lambda k: Model("gmm", 0, centres=x[:k], weights=np.full(k, 1 / k), covariances=np.stack([np.diag([1.0, 900.0, 0.01]) * (i + 1) for i in range(k)]))
    models, centres = {"ab": mix(4), "ac": mix(2)}, {"ab": x[:5], "ac": x[10:12]}
    for rows in (d, packed):
        sums = reduce_cells(rows, learn._kmeans_sums, centres, members)
        for q, c in centres.items():
            xs, ws = x[inside[q]], w[inside[q]]
            far = ((xs[:, None] - c[None]) ** 2).sum(2)
            want = [np.bincount(far.argmin(1), v, len(c)) for v in (ws, *(ws[:, None] * xs).T)]
            assert np.allclose(sums[q], np.concatenate([*want, [ws @ far.min(1)]]), rtol=1e-6)
        sums = reduce_cells(rows, learn._gmm_sums, models, members)
        for q, m in models.items():
            xs, ws, k = x[inside[q]], w[inside[q]], len(m.centres)
            ld = learn.log_density(m, xs)
            p = np.exp(ld - ld.max(1, keepdims=True))
            r = p / p.sum(1, keepdims=True) * ws[:, None]
            second = np.einsum("nk,ni,nj->kij", r, xs, xs)
            assert np.allclose(sums[q], np.concatenate([r.sum(0), (r.T @ xs).ravel(), second.ravel(), [ws @ (ld.max(1) + np.log(p.sum(1)))]]), rtol=1e-7)
        far = measure.differences(rows, {q: (models[q], mix(3)) for q in models}, members)
        for q, m in models.items():
            a, b = (abs(w[inside[q]] @ np.log(np.exp(learn.log_density(v, x[inside[q]])).sum(1))) for v in (m, mix(3)))
            assert far[q] == pytest.approx(1 - min(a, b) / max(a, b), abs=1e-9)


def test_mixture_tiles_are_small_and_hold_rows_far_from_all_components():
    """Tiles fit a core's cache for any number of sets; rows whose densities no double holds still count."""
    rng = np.random.default_rng(5)
    x, w = rng.normal(size=(700, 3)), rng.uniform(0.5, 2, 700)
    x[[3, 300, 699]] += 1e3
    models = []
    for n in range(65):
        k = 3 + n % 8
        models.append(Model("gmm", 0, centres=rng.normal(size=(k, 3)), weights=np.full(k, 1 / k), covariances=np.stack([np.diag(rng.uniform(0.2, 2, 3)) for _ in range(k)])))
    models[7].covariances = models[7].covariances * 1e-220  # densities over what a double holds at its centre
    x[5] = models[7].centres[0]
    tiles = list(learn.densities_of(models)(x))
    assert max(t[3].size for t in tiles) <= learn.TILE
    assert sum((t[0].stop - t[0].start) * t[4].shape[1] for t in tiles) >= 65 * 700
    for n, (m, got) in enumerate(zip(models, learn._gmm_sums.stacked(models)(x, None, w), strict=True)):
        if n == 7:
            assert np.isfinite(got).all()
            continue
        ld = learn.log_density(m, x)
        top = ld.max(1)
        p = np.exp(ld - top[:, None])
        r = p / p.sum(1, keepdims=True) * w[:, None]
        want = np.concatenate([r.sum(0), (r.T @ x).ravel(), np.einsum("nk,ni,nj->kij", r, x, x).ravel(), [w @ (top + np.log(p.sum(1)))]])
        assert np.allclose(got, want, rtol=1e-7, atol=1e-7)


def test_starts_of_many_sets_are_made_in_tasks(spark, monkeypatch, tmp_path):
    import os

    d = blobs(spark, 900, 3, 3).withColumn("c", F.pmod("tid", F.lit(4)))
    p = learn.prepared(d, F.col("c")).cache()
    members = {str(c): [q for q in ("0", "1", "2", "3", "01", "02", "123", "0123") if str(c) in q] for c in range(4)}
    samples = learn._pooled(learn.seed_rows(p, 0, 3), members)
    want = {q: weighted_kmeans(x, w, 3, 0, 3) for q, (x, w) in samples.items()}
    log, real = str(tmp_path / "pids"), weighted_kmeans

    def spy(*a):
        with open(log, "a") as f:
            f.write(f"{os.getpid()}\n")
        return real(*a)

    monkeypatch.setattr(learn, "weighted_kmeans", spy)
    models = learn.gmm_cells(p, 3, iters=1, members=members)
    pids = open(log).read().split()
    assert len(pids) == len(models) == 8 and str(os.getpid()) not in pids
    got = learn.clustered(p, 3, 0, members)
    for q, (c, n, sse) in want.items():
        assert got[q][0] == pytest.approx(samples[q][1].sum()) and np.allclose(got[q][1], c) and np.allclose(got[q][2], n) and got[q][3] == pytest.approx(sse)
    p.unpersist()
