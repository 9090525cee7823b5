"""The experiments, re-expressed on the given tables. Each returns plain rows, one for each setting."""

from __future__ import annotations

import time
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..engine import ReuseEngine
from ..functions.vectors import unit_hash
from ..plans.ranges import Stored, equi_width, linear_cost, plan_range
from ..sources.scratch import dropped, stored
from . import coreset, measure
from .assemble import gmm_kmeans_strawman, gmm_means_strawman, merge, merge_warnings
from .learn import blocks, incremental, prepared, train_cells, train_prepared


def cuboid(df: DataFrame, dims: list[str], least: float = 0.01) -> DataFrame:
    """Cells with at least that share of the rows."""
    n = df.groupBy(*dims).agg(F.count("*").alias("n"))
    total = n.agg(F.sum("n").alias("total"))
    return n.join(F.broadcast(total), F.lit(True)).where(F.col("n") >= least * F.col("total")).drop("total")  # total is one row


def olap_queries(values: list, least: int = 2) -> list[tuple]:
    """Every subset of the values of one attribute with at least two of them."""
    return [s for size in range(least, len(values) + 1) for s in combinations(values, size)]


def random_ranges(n: int, count: int, seed: int = 0, least: float = 0.05) -> list[tuple[int, int]]:
    rng, out = np.random.default_rng(seed), []
    while len(out) < count:
        a, b = sorted(rng.integers(0, n + 1, 2).tolist())
        if b - a >= least * n:
            out.append((a, b))
    return out


def parts(df: DataFrame, count: int, seed: int = 0) -> DataFrame:
    """Random, nearly equal partitions by a hash of the id."""
    return df.withColumn("part", F.floor(unit_hash(F.col("tid"), seed, "parts") * count).cast("int"))


def quality(df: DataFrame, exact, other) -> float:
    return measure.diff_accuracy(df, exact, other) if exact.family in ("logreg", "svm") else measure.dissimilarity(df, exact, other)


def _timed(f):
    t = time.monotonic()
    out = f()
    return out, time.monotonic() - t


def whole_data(df: DataFrame, family: str, counts=(2, 5, 10), k: int = 10, eps: float = 0.1, seed: int = 0, compress_to: int | None = None, safety: float = 4.0) -> list[dict]:
    """Whole data split into parts with a stored model and coreset each: merging, coresets and the incremental learner against scratch."""
    exact, scratch_s = _timed(lambda: train_cells(df, family, None, **_k(family, k, seed))["all"])
    d = len(df.select("x").first()["x"])
    out = []
    for count in counts:
        p = stored(parts(_rows(df), count, seed), "parts", "part")
        models = list(train_cells(p, family, F.col("part"), **_k(family, k, seed)).values())
        merged, s = _timed(lambda: merge(models, k, seed))
        out.append({"way": "merge", "parts": count, "speedup": scratch_s / max(s, 1e-6), "difference": quality(df, exact, merged)})
        m = coreset.coreset_size(family, k, d, eps, safety=safety)
        sets = [coreset.stored_coreset(p.where(F.col("part") == i), family, m, k, seed) for i in range(count)]
        frame = coreset.pool(sets, family)
        if compress_to:
            frame = stored(coreset.compress(frame, compress_to, family, k, seed), "coreset")
        fitted, s = _timed(lambda: coreset.fit_coreset(frame, family, k, seed))
        out.append({"way": "coreset", "parts": count, "speedup": scratch_s / max(s, 1e-6), "difference": quality(df, exact, fitted)})
        dropped(p, *sets)
    one, s = _timed(lambda: incremental(df, family, k, seed))
    out.append({"way": "incremental", "parts": 1, "speedup": scratch_s / max(s, 1e-6), "difference": quality(df, exact, one)})
    if family == "gmm":
        out += [{"way": n, "parts": counts[-1], "speedup": 0.0, "difference": quality(df, exact, f(models, k))} for n, f in (("means_strawman", gmm_means_strawman), ("kmeans_strawman", gmm_kmeans_strawman))]
    return out


def _rows(df: DataFrame) -> DataFrame:
    """What learners read, with the names that they expect."""
    return df.select("tid", "x", *[c for c in ("y", "truth") if c in df.columns])


def _k(family: str, k: int, seed: int) -> dict:
    return {"k": k, "seed": seed} if family in ("kmeans", "gmm") else {}


def coverage_sweep(df: DataFrame, family: str, k: int = 10, steps=range(11), seed: int = 0) -> list[dict]:
    """Ten parts of which some have stored models; one exact model for the rest.

    ``speedup`` is by the clock, ``speedup_rows`` by the rows that training reads.
    """
    p = stored(parts(_rows(df), 10, seed), "parts", "part")
    models = train_cells(p, family, F.col("part"), **_k(family, k, seed))
    exact, scratch_s = _timed(lambda: train_cells(p, family, None, **_k(family, k, seed))["all"])
    order = np.random.default_rng(seed).permutation(10)
    out = []
    for covered in steps:
        have = [models[str(i)] for i in order[:covered]]

        def answer(have=have, covered=covered):
            rest = [int(i) for i in order[covered:]]
            more = [train_cells(p.where(F.col("part").isin(rest)), family, None, **_k(family, k, seed))["all"]] if rest else []
            return merge(have + more, k, seed, "rows")

        m, s = _timed(answer)
        read = exact.n - sum(x.n for x in have)
        out.append({"coverage": covered / 10, "speedup": scratch_s / max(s, 1e-6), "speedup_rows": exact.n / max(read, 1.0), "difference": quality(p, exact, m)})
    dropped(p)
    return out


def epsilon_sweep(df: DataFrame, family: str, k: int = 10, eps=(0.05, 0.1, 0.2), seed: int = 0, safety: float = 4.0) -> list[dict]:
    """Coresets of the whole data by eps: size, rows, the clock of training on it against scratch, difference."""
    rows = stored(_rows(df), "rows")
    exact, scratch_s = _timed(lambda: train_cells(rows, family, None, **_k(family, k, seed))["all"])
    d = len(rows.select("x").first()["x"])
    out = []
    for e in eps:
        m = coreset.coreset_size(family, k, d, e, safety=safety)
        c = coreset.stored_coreset(rows, family, m, k, seed)
        fitted, s = _timed(lambda c=c: coreset.fit_coreset(c, family, k, seed))
        out.append({"eps": e, "size": m, "rows": c.count(), "speedup": scratch_s / max(s, 1e-6), "difference": quality(rows, exact, fitted)})
        dropped(c)
    dropped(rows)
    return out


def subset_workload(df: DataFrame, family: str, cell, queries: dict[str, list], k: int = 10, seed: int = 0) -> list[dict]:
    """Queries that are sets of cells, each answered by merging the cells' stored models, against exact models of the sets.

    All models, the cells' too, come from one grouped training and all differences
    from one scan, however many queries there are; ``speedup`` is a model's share
    of that training against the query's merge.
    """
    p = prepared(df, cell)
    p = p if hasattr(df, "_scratch") else stored(p, "rows")
    packed = stored(blocks(p), "blocks")
    have = {r["cell"] for r in packed.select("cell").distinct().collect()}
    known = {q: [str(c) for c in cells if str(c) in have] for q, cells in queries.items()}
    known = {q: cells for q, cells in known.items() if cells}
    members: dict[str, list[str]] = {}
    for q, cells in known.items():
        for c in cells:
            members.setdefault(c, []).append(q)
    # Cells' and queries' models are trained together, in the same scans; the prefix keeps their names apart.
    sets = {c: [f"cell {c}", *(f"query {q}" for q in qs)] for c, qs in members.items()}
    found, s = _timed(lambda: train_prepared(p, packed, family, members=sets, **_k(family, k, seed)))
    exact = {q: found[f"query {q}"] for q in known}
    merged, clock, warned = {}, {}, {}
    for q, cells in known.items():
        models = [found[f"cell {c}"] for c in cells]
        merged[q], clock[q] = _timed(lambda models=models: merge(models, k, seed))
        warned[q] = merge_warnings(models)
    far = measure.differences(packed, {q: (exact[q], merged[q]) for q in known}, members)
    dropped(p, packed)
    return [{"query": q, "speedup": s / len(found) / max(clock[q], 1e-6), "difference": far[q], "warnings": ";".join(warned[q])} for q in known]


def olap_workload(df: DataFrame, family: str, dim: str, k: int = 10, seed: int = 0) -> list[dict]:
    """Every subset of at least two of one attribute's values, answered from a stored model for each value."""
    rows = stored(df.select("tid", "x", "y", dim), "rows")
    try:
        values = sorted(r[dim] for r in cuboid(rows, [dim]).select(dim).collect())
        return subset_workload(rows, family, F.col(dim), {",".join(map(str, q)): list(q) for q in olap_queries(values)}, k, seed)
    finally:
        dropped(rows)


def range_workload(df: DataFrame, family: str, shuffles: int = 5, count: int = 8, models: int = 10, k: int = 10, seed: int = 0, size: int = 1_000_000) -> list[dict]:
    """Random ranges over rows in random order, for some orders, answered by plans over stored models of equal ranges.

    A row's place is a hash of its id. All endpoints of an order cut the places
    into segments; stored models, gaps and exact models are sets of segments, so
    one grouped training makes them all.
    """
    out = []
    kept = equi_width(size, models)
    base = [Stored(f"m{i}", a, b) for i, (a, b) in enumerate(kept)]
    for run in range(seed, seed + shuffles):
        asked = random_ranges(size, count, run)
        cuts = sorted({v for r in (*kept, *asked) for v in r})
        place = F.floor(unit_hash(F.col("tid"), run, "order") * size)
        segment = F.size(F.filter(F.array(*[F.lit(c) for c in cuts]), lambda c: c <= place))
        inside = lambda a, b: [i + 1 for i, c in enumerate(cuts) if a <= c < b]  # noqa: B023, E731
        plans = {f"q{i}": plan_range(base, a, b, linear_cost()) for i, (a, b) in enumerate(asked)}
        sets = {m.name: inside(m.lb, m.ub) for m in base} | {f"q{i}": inside(a, b) for i, (a, b) in enumerate(asked)}
        sets |= {f"g{a}-{b}": inside(a, b) for p in plans.values() for a, b in p.gaps}
        p = stored(prepared(df, segment), "rows")
        found = train_cells(p.withColumnRenamed("cell", "__cell"), family, F.col("__cell"), weight="w", queries=sets, **_k(family, k, seed))
        pairs = {}
        for q, plan in plans.items():
            used = [s.model or f"g{s.lb}-{s.ub}" for s in plan.steps]
            pairs[q] = (found[q], merge([found[u] for u in used if u in found], k, seed, "rows"))
        members: dict[str, list[str]] = {}
        for q in pairs:
            for c in sets[q]:
                members.setdefault(str(c), []).append(q)
        far = measure.differences(p, pairs, members)
        dropped(p)
        out += [{"shuffle": run, "query": q, "lb": asked[i][0], "ub": asked[i][1], "coverage": plans[q].coverage, "difference": far[q]} for i, q in enumerate(plans)]
    return out


def limits(df: DataFrame, drifting: DataFrame, family: str = "logreg", seed: int = 0) -> list[dict]:
    """Where merging is doubtful: parts of very different sizes, parts by label, parts between which the rule changed."""
    u = unit_hash(F.col("tid"), seed, "parts")
    cases = {
        "even": (df, F.floor(u * 3)),
        "size skew": (df, F.when(u < 0.9, 0).when(u < 0.95, 1).otherwise(2)),
        "label skew": (df, F.floor(u * 2) + F.when(F.col("y") > 0, 0).otherwise(2) * F.when(unit_hash(F.col("tid"), seed, "mix") < 0.95, 1).otherwise(0)),
        "drift": (drifting, F.col("order_year")),
    }
    out = []
    for case, (d, cell) in cases.items():
        p = stored(prepared(d, cell), "rows")
        rows = p.withColumnRenamed("cell", "__cell")
        parts_ = train_cells(rows, family, F.col("__cell"), weight="w")
        exact = train_cells(rows, family, weight="w")["all"]
        every = p.withColumn("cell", F.lit("all"))
        for weighting in ("equal", "rows"):
            m = merge(list(parts_.values()), weighting=weighting)
            out.append({"case": case, "weighting": weighting, "difference": measure.differences(every, {"all": (exact, m)})["all"], "warnings": ";".join(merge_warnings(list(parts_.values())))})
        dropped(p)
    return out


def regularisation(df: DataFrame, family: str = "logreg", seed: int = 0) -> list[dict]:
    """Parts trained under one regularisation, or each under its own, merged and held against the exact model."""
    p = stored(parts(_rows(df), 3, seed), "parts", "part")
    exact = train_cells(p, family, None)["all"]
    own = {reg: train_cells(p, family, F.col("part"), reg=reg) for reg in (0.01, 1.0, 100.0, 10_000.0)}
    ways = {f"shared {reg}": list(m.values()) for reg, m in own.items()} | {"own": [own[r][str(i)] for i, r in enumerate((0.01, 100.0, 10_000.0))]}
    every = prepared(p)
    out = [{"way": w, "difference": measure.differences(every, {"all": (exact, merge(m))})["all"]} for w, m in ways.items()]
    dropped(p)
    return out


def held_out(df: DataFrame, family: str = "logreg", models: int = 5, folds: int = 5, seeds=range(5)) -> list[dict]:
    """Accuracy on the held-out fold of exact models and of merged ones, over folds and seeds: mean and spread.

    Cells are (fold, part); one grouped training a seed makes every model of every fold.
    """
    got: dict[str, list[float]] = {"exact": [], "merge": []}
    for seed in seeds:
        cell = F.floor(unit_hash(F.col("tid"), seed, "folds") * folds) * models + F.floor(unit_hash(F.col("tid"), seed, "parts") * models)
        p = stored(prepared(df, cell), "rows")
        other = lambda f, of: [g * models + i for g in range(folds) if g != f for i in of]
        sets = {f"x{f}": other(f, range(models)) for f in range(folds)} | {f"{f}p{i}": other(f, [i]) for f in range(folds) for i in range(models)}
        found = train_cells(p.withColumnRenamed("cell", "__cell"), family, F.col("__cell"), weight="w", queries=sets)
        two = {str(f): (found[f"x{f}"], merge([found[f"{f}p{i}"] for i in range(models)])) for f in range(folds)}
        members = {str(f * models + i): [str(f)] for f in range(folds) for i in range(models)}
        hits = measure.right(p, two, members)
        got["exact"].append(float(np.mean([v[0] for v in hits.values()])))
        got["merge"].append(float(np.mean([v[1] for v in hits.values()])))
        dropped(p)
    return [{"way": w, "runs": len(v), "mean": float(np.mean(v)), "spread": float(np.std(v, ddof=1))} for w, v in got.items()]


def compression_sweep(df: DataFrame, family: str, counts=(2, 5, 10), rows: int = 1000, k: int = 10, seed: int = 0) -> list[dict]:
    """Pooled coresets of some parts, whole, drawn down to ``rows`` and cut to the most important ``rows``."""
    exact = train_cells(df, family, None, **_k(family, k, seed))["all"]
    out = []
    for count in counts:
        p = stored(parts(_rows(df), count, seed), "parts", "part")
        sets = [coreset.stored_coreset(p.where(F.col("part") == i), family, rows, k, seed) for i in range(count)]
        pooled = coreset.pool(sets, family)
        for mode in ("none", "sample", "top"):
            c = pooled if mode == "none" else stored(coreset.compress(pooled, rows, family, k, seed, mode), "coreset")
            fitted, s = _timed(lambda c=c: coreset.fit_coreset(c, family, k, seed))
            out.append({"parts": count, "mode": mode, "rows": c.count(), "seconds": s, "difference": quality(df, exact, fitted)})
        dropped(p, *sets)
    return out


def error_bars(df: DataFrame, family: str, rows: int = 1000, seeds=range(5), k: int = 10) -> list[dict]:
    """Mean and spread of a coreset's and a uniform sample's difference over seeds."""
    df = stored(_rows(df), "rows")
    exact = train_cells(df, family, None, **_k(family, k, 0))["all"]
    ways = {"coreset": lambda s: coreset.build_coreset(df, family, rows, k, s), "uniform": lambda s: coreset.uniform_sample(df, rows, s)}
    out = []
    for way, f in ways.items():
        d = []
        for s in seeds:
            d.append(quality(df, exact, coreset.fit_coreset(f(s), family, k, s)))
        out.append({"way": way, "runs": len(d), "mean": float(np.mean(d)), "spread": float(np.std(d, ddof=1))})
    return out
