"""Accuracy, clustering agreement, likelihood and cost measures, all as aggregations."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vectors import dot, literal, nearest, unit_hash
from .learn import Model, chunks, densities_of, log_density, nearest_of, prepared, reduce_cells


def predicted(df: DataFrame, m: Model, name: str = "pred") -> DataFrame:
    """Cluster, most likely component or label of each row, as expressions (components: by Arrow batches)."""
    if m.family == "kmeans":
        return df.withColumn(name, nearest(F.col("x"), m.centres)["cluster"])
    if m.family == "gmm":
        @F.pandas_udf("int")
        def component(x):
            return __import__("pandas").Series(log_density(m, np.stack(x.to_numpy())).argmax(1).astype("int32")) if len(x) else x.astype("int32")

        return df.withColumn(name, component("x"))
    f = dot(F.col("x"), literal(m.coef[:-1])) + float(m.coef[-1])
    return df.withColumn(name, f if m.family == "linreg" else (f > 0).cast("double"))


def accuracy(df: DataFrame, m: Model) -> float:
    return predicted(df, m).agg(F.avg((F.col("pred") == F.col("y")).cast("double")).alias("a")).first()["a"]


def diff_accuracy(df: DataFrame, a: Model, b: Model) -> float:
    """Difference of the accuracies in points of percent."""
    return 100 * abs(accuracy(df, a) - accuracy(df, b))


def contingency(df: DataFrame, a: str, b: str) -> DataFrame:
    return df.groupBy(a, b).agg(F.count("*").alias("n"))


def pair_counts(df: DataFrame, a: str, b: str) -> DataFrame:
    """One row of pair counts from the contingency table: same-same, same in a, same in b, all."""
    c = contingency(df, a, b)
    two = lambda n: F.sum(n * (n - 1) / 2)
    n = F.col("n").cast("double")
    s = c.agg(two(n).alias("s"), F.sum(n).alias("rows"))
    x = c.groupBy(a).agg(F.sum(n).alias("n")).agg(two(F.col("n")).alias("a"))
    y = c.groupBy(b).agg(F.sum(n).alias("n")).agg(two(F.col("n")).alias("b"))
    # Three tables of one row each.
    return s.join(x, F.lit(True)).join(y, F.lit(True))


def agreement(df: DataFrame, a: str, b: str) -> DataFrame:
    """rand and adjusted_rand; 1 where the denominator is 0."""
    p = pair_counts(df, a, b).withColumn("pairs", F.col("rows") * (F.col("rows") - 1) / 2)
    chance = F.col("a") * F.col("b") / F.col("pairs")
    low = (F.col("a") + F.col("b")) / 2 - chance
    rand = (2 * F.col("s") + F.col("pairs") - F.col("a") - F.col("b")) / F.col("pairs")
    return p.select(F.when(F.col("pairs") == 0, 1.0).otherwise(rand).alias("rand"), F.when((F.col("pairs") == 0) | (low == 0), 1.0).otherwise((F.col("s") - chance) / low).alias("adjusted_rand"))


def adjusted_rand(df: DataFrame, m1: Model, m2: Model) -> float:
    return agreement(predicted(predicted(df, m1, "__a"), m2, "__b"), "__a", "__b").first()["adjusted_rand"]


def sse(df: DataFrame, m: Model) -> float:
    return df.agg(F.sum(nearest(F.col("x"), m.centres)["d2"]).alias("s")).first()["s"] or 0.0


def loglik(df: DataFrame, m: Model) -> float:
    def kernel(model, x, y, w):
        ld = log_density(model, x)
        top = ld.max(1)
        return np.array([(w * (top + np.log(np.exp(ld - top[:, None]).sum(1)))).sum()])

    return float(reduce_cells(prepared(df), kernel, {"all": m}).get("all", np.zeros(1))[0])


def loglik_ratio(df: DataFrame, m1: Model, m2: Model) -> float:
    a, b = abs(loglik(df, m1)), abs(loglik(df, m2))
    return min(a, b) / max(a, b) if max(a, b) else 1.0


def folds(df: DataFrame, k: int = 5, seed: int = 0) -> DataFrame:
    return df.withColumn("fold", F.floor(unit_hash(F.col("tid"), seed, "folds") * k).cast("int"))


def cross_validate(df: DataFrame, train, k: int = 5, seed: int = 0) -> float:
    """Mean accuracy on the held-out fold; ``train(df) -> Model``."""
    f = folds(df, k, seed)
    return float(np.mean([accuracy(f.where(F.col("fold") == i), train(f.where(F.col("fold") != i))) for i in range(k)]))


def dissimilarity(df: DataFrame, m1: Model, m2: Model) -> float:
    """1 - adjusted Rand index, or 1 - likelihood ratio for mixtures."""
    return 1 - (loglik_ratio(df, m1, m2) if m1.family == "gmm" else adjusted_rand(df, m1, m2))


def differences(p: DataFrame, pairs: dict[str, tuple[Model, Model]], members: dict[str, list[str]] | None = None) -> dict[str, float]:
    """For each cell, or set of cells, how far its second model is from its first, all in one scan of ``prepared`` rows or their blocks.

    Linear families: points of percent between the accuracies; K-Means: 1 - the
    adjusted Rand index; mixtures: 1 - the likelihood ratio.
    """
    family = next(iter(pairs.values()))[0].family

    def mixtures(twos):
        models = [m for two in twos for m in two]
        find = densities_of(models)

        def run(x, y, w):
            out = np.zeros(len(models))
            for at, rows, _, _, total, top in find(x):
                out[at] += (np.log(total) + top) @ w[rows]
            return list(out.reshape(-1, 2))

        return run

    def clusters(twos):
        a, b = (nearest_of([two[i].centres for two in twos]) for i in (0, 1))
        ka, kb = (max(len(two[i].centres) for two in twos) for i in (0, 1))

        def run(x, y, w):
            out = np.zeros(len(twos) * ka * kb)
            for rows in chunks(len(x), len(twos) * max(ka, kb)):
                xs = x[rows]
                at = (np.arange(len(twos))[:, None] * ka + a(xs)[0]) * kb + b(xs)[0]
                out += np.bincount(at.ravel(), np.broadcast_to(w[rows], at.shape).ravel(), len(out))
            return [t[: len(two[0].centres), : len(two[1].centres)].ravel() for t, two in zip(out.reshape(-1, ka, kb), twos, strict=True)]

        return run

    def kernel(two, x, y, w):
        return np.array([w.sum(), *[(w * ((x @ m.coef[:-1] + m.coef[-1] > 0) == (y > 0))).sum() for m in two]])

    if family in ("gmm", "kmeans"):
        kernel.stacked = mixtures if family == "gmm" else clusters
    out = {}
    for q, v in reduce_cells(p, kernel, pairs, members).items():
        if family == "gmm":
            a, b = np.abs(v)
            out[q] = float(1 - (min(a, b) / max(a, b) if max(a, b) else 1.0))
        elif family == "kmeans":
            t = v.reshape(len(pairs[q][0].centres), -1)
            two = lambda n: (n * (n - 1) / 2).sum()
            s, a, b, every = two(t), two(t.sum(1)), two(t.sum(0)), two(np.array([t.sum()]))
            low = (a + b) / 2 - (a * b / every if every else 0)
            out[q] = float(1 - ((s - a * b / every) / low if every and low else 1.0))
        else:
            out[q] = float(100 * abs(v[1] - v[2]) / v[0])
    return out


def right(p: DataFrame, pairs: dict[str, tuple[Model, Model]], members: dict[str, list[str]] | None = None) -> dict[str, tuple[float, float]]:
    """For each cell, or set of cells, the accuracies of two linear models, all in one scan."""
    kernel = lambda two, x, y, w: np.array([w.sum(), *[(w * ((x @ m.coef[:-1] + m.coef[-1] > 0) == (y > 0))).sum() for m in two]])
    return {q: (v[1] / v[0], v[2] / v[0]) for q, v in reduce_cells(p, kernel, pairs, members).items()}


def stored_numbers(m: Model) -> int:
    """How many numbers the store keeps for a model."""
    return sum(v.size for v in (m.centres, m.counts, m.weights, m.covariances, m.coef) if v is not None)
