"""Coresets: importance samples with weights, pooled and trained on at query time.

The score pass is one aggregation for all cells; the draw is a map over rows,
decided by a hash of the row's id, so it needs no shuffle and retries repeat it.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.vectors import dot, literal, nearest, squared_distance, unit_hash
from ..sources.scratch import stored
from . import learn

#: Buckets of ids that the driver deals multinomial draws to.
DRAW_BUCKETS = 4096


def coreset_size(family: str, k: int, d: int, eps: float, delta: float = 0.05, safety: float = 1.0, include_delta: bool = True) -> int:
    """Points for an eps-coreset with probability 1 - delta; it doesn't depend on the number of rows."""
    base = d * k if family in ("kmeans", "gmm") else d + 1
    return math.ceil(safety * round((base + (math.log(1 / delta) if include_delta else 0)) / eps**2, 6))


def _all(df: DataFrame, *aggs: Column) -> dict:
    return df.agg(*aggs).first().asDict()


def importance(df: DataFrame, family: str, k: int = 10, seed: int = 0, weight: str | None = None, surrogate: str = "light") -> DataFrame:
    """Adds ``w_in`` and ``p``, probabilities that sum to 1 over ``df(tid, x[, y])``.

    K-Means: half uniform, half squared distance to the mean. GMM (and K-Means
    with surrogate='adaptive'): own cost, cluster's mean cost and cluster size
    around seeded centres. Logistic regression: half uniform, half root leverage.
    SVM: per class, half uniform, half distance to the class mean.
    """
    w = F.col(weight).cast("double") if weight else F.lit(1.0)
    d = df.withColumn("w_in", w)
    size = d.select(F.size("x").alias("d")).first()
    if size is None:
        return d.withColumn("p", F.lit(0.0))
    dims = range(size["d"])
    at = lambda j: F.get(F.col("x"), j)
    if family == "svm":
        g = d.groupBy("y").agg(F.sum("w_in").alias("W"), *[(F.sum(F.col("w_in") * at(j)) / F.sum("w_in")).alias(f"m{j}") for j in dims]).collect()
        share = 0.5 / len(g)
        dist = F.lit(None).cast("double")
        for r in g:
            dist = F.when(F.col("y") == r["y"], F.sqrt(squared_distance(F.col("x"), literal([r[f"m{j}"] for j in dims])))).otherwise(dist)
        d = d.withColumn("__d", dist)
        sums = {r["y"]: r["s"] for r in d.groupBy("y").agg(F.sum(F.col("w_in") * F.col("__d")).alias("s")).collect()}
        p = F.lit(0.0)
        for r in g:
            far = share * F.col("w_in") * F.col("__d") / sums[r["y"]] if sums[r["y"]] else share * F.col("w_in") / r["W"]
            p = F.when(F.col("y") == r["y"], share * F.col("w_in") / r["W"] + far).otherwise(p)
        return d.withColumn("p", p).drop("__d")
    total = _all(d, F.sum("w_in").alias("W"), *[F.sum(F.col("w_in") * at(j)).alias(f"s{j}") for j in dims])
    big = total["W"]
    if family in ("logreg", "linreg"):
        z = F.concat(F.col("x"), F.array(F.lit(1.0)))
        n = len(dims) + 1
        gram = _all(d, *[F.sum(F.col("w_in") * F.get(z, i) * F.get(z, j)).alias(f"g{i}_{j}") for i in range(n) for j in range(i + 1)])
        m = np.array([[gram[f"g{max(i, j)}_{min(i, j)}"] for j in range(n)] for i in range(n)])
        inverse = np.linalg.inv(m + 1e-9 * np.eye(n) * max(1.0, np.trace(m)))
        lev = dot(z, F.array(*[dot(z, literal(row)) for row in inverse]))
        d = d.withColumn("__l", F.sqrt(F.greatest(F.lit(0.0), F.col("w_in") * lev)))
        s = _all(d, F.sum("__l").alias("s"))["s"]
        return d.withColumn("p", 0.5 * F.col("__l") / s + 0.5 * F.col("w_in") / big).drop("__l")
    if family == "gmm" or surrogate == "adaptive":
        x, wt = next(iter(learn.seed_rows(learn.prepared(d, weight="w_in"), seed, k).values()))
        centres = learn.plus_plus(x, wt, k, np.random.default_rng(seed))
        alpha = 16 * (math.log(k) + 2)
        d = d.withColumn("__n", nearest(F.col("x"), centres)).withColumn("__d", F.col("__n.d2")).withColumn("__c", F.col("__n.cluster"))
        stats = d.groupBy("__c").agg(F.sum("w_in").alias("n"), F.sum(F.col("w_in") * F.col("__d")).alias("cost")).collect()
        mean = max(sum(r["cost"] for r in stats) / big, 1e-300)
        s = F.lit(0.0)
        for r in stats:
            s = F.when(F.col("__c") == r["__c"], alpha * F.col("__d") / mean + 2 * alpha * r["cost"] / (r["n"] * mean) + 4 * big / r["n"]).otherwise(s)
        d = d.withColumn("__s", F.col("w_in") * s)
        every = _all(d, F.sum("__s").alias("s"))["s"]
        return d.withColumn("p", F.col("__s") / every).drop("__n", "__d", "__c", "__s")
    mu = [total[f"s{j}"] / big for j in dims]
    d = d.withColumn("__d", squared_distance(F.col("x"), literal(mu)))
    q = _all(d, F.sum(F.col("w_in") * F.col("__d")).alias("q"))["q"]
    far = 0.5 * F.col("w_in") * F.col("__d") / q if q else 0.5 * F.col("w_in") / big
    return d.withColumn("p", 0.5 * F.col("w_in") / big + far).drop("__d")


def draw(scored: DataFrame, m: int, seed: int = 0, how: str = "poisson") -> DataFrame:
    """About (Poisson) or exactly (the others) m draws; adds ``w``, the weights.

    Systematic and multinomial weights are unbiased. Poisson weights are ratio
    estimates: unbiased ones, scaled so that they add up to the input's weight
    (a bias of order 1/m, for a smaller spread), so that pooled coresets have
    their parts' proportions.
    """
    if how == "poisson":
        keep = F.least(F.lit(1.0), m * F.col("p"))
        chance, hit = keep < 1, unit_hash(F.col("tid"), seed, "draw") < keep
        # The number of drawn rows is random, and with it their weight: rows drawn by chance are scaled to the weight they stand for.
        s = scored.agg(F.sum(F.when(chance, F.col("w_in"))).alias("of"), F.sum(F.when(chance & hit, F.col("w_in") / keep)).alias("drawn")).first()
        scale = s["of"] / s["drawn"] if s["drawn"] else 1.0
        return scored.where(hit).withColumn("w", F.col("w_in") / keep * F.when(chance, scale).otherwise(1.0))
    if how == "systematic":
        # Hits of (i + 1/2) / m in the cumulative probability, in two levels: buckets of ids, then rows.
        b = scored.withColumn("__b", F.pmod(F.xxhash64("tid", F.lit(seed)), F.lit(256)))
        sums = b.groupBy("__b").agg(F.sum("p").alias("__s")).withColumn("__base", F.coalesce(F.sum("__s").over(Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))).select(F.col("__b").alias("__k"), "__base")
        b = b.join(F.broadcast(sums), F.col("__b") == F.col("__k"))  # 256 rows
        to = F.col("__base") + F.sum("p").over(Window.partitionBy("__b").orderBy("tid"))
        b = b.withColumn("__to", to).withColumn("__hits", F.floor(F.col("__to") * m + 0.5) - F.floor((F.col("__to") - F.col("p")) * m + 0.5))
        return b.where("__hits > 0").withColumn("w", F.col("w_in") * F.col("__hits") / (m * F.col("p"))).drop("__b", "__s", "__base", "__k", "__to", "__hits")
    if how == "multinomial":
        # The driver deals the m draws to buckets of ids by their masses; a draw is a place in its bucket's cumulative
        # probability and hits the row there, so a row's hits have no bound and all hits add up to m.
        b = scored.where("p > 0").withColumn("__b", F.pmod(F.xxhash64("tid", F.lit(seed)), F.lit(DRAW_BUCKETS)))
        mass = sorted((r["__b"], r["s"]) for r in b.groupBy("__b").agg(F.sum("p").alias("s")).collect())
        total = math.fsum(s for _, s in mass)
        rng = np.random.default_rng(seed)
        counts = rng.multinomial(m, [s / total for _, s in mass]) if mass else []
        places = [(k, np.sort(rng.random(c) * s).tolist()) for (k, s), c in zip(mass, counts, strict=True) if c]
        at = scored.sparkSession.createDataFrame(places, "__k long, __u array<double>")
        b = b.join(F.broadcast(at), F.col("__b") == F.col("__k"))  # m places
        order = Window.partitionBy("__b").orderBy("tid", "p")
        b = b.withColumn("__to", F.sum("p").over(order.rowsBetween(Window.unboundedPreceding, 0)))
        b = b.withColumn("__from", F.coalesce(F.lag("__to").over(order), F.lit(0.0))).withColumn("__last", F.lead("__to").over(order).isNull())
        # Rounding can leave the last places above the sum: they hit the last row.
        below = lambda edge: F.size(F.filter("__u", lambda u: u < edge))
        b = b.withColumn("__hits", F.when(F.col("__last"), F.size("__u")).otherwise(below(F.col("__to"))) - below(F.col("__from")))
        return b.where("__hits > 0").withColumn("w", F.col("w_in") * F.col("__hits") / (m * F.col("p"))).drop("__b", "__k", "__u", "__to", "__from", "__last", "__hits")
    raise ValueError(how)


def build_coreset(df: DataFrame, family: str, m: int, k: int = 10, seed: int = 0, how: str = "poisson", weight: str | None = None) -> DataFrame:
    """(tid, w, x[, y], family); all rows with their own weights where m reaches their number."""
    n = df.count()
    keep = [c for c in ("y", "truth", "cell") if c in df.columns]
    drawn = df.withColumn("w", F.col(weight) if weight else F.lit(1.0)) if m >= n else draw(importance(df, family, k, seed, weight), m, seed, how)
    out = drawn.select("tid", "w", "x", *keep, F.lit(family).alias("family"))
    out._family = family
    return out


def stored_coreset(*args, **options) -> DataFrame:
    """``build_coreset`` as a table of its own: reading it again scans no row that it was drawn from."""
    made = build_coreset(*args, **options)
    out = stored(made, "coreset")
    out._family = made._family
    return out


def pool(coresets: list[DataFrame], family: str) -> DataFrame:
    """The union; a coreset made for another family is refused."""
    out = coresets[0]
    for c in coresets[1:]:
        out = out.unionByName(c)
    known = [getattr(c, "_family", None) for c in coresets]
    if any(f not in (None, family) for f in known) or (None in known and not out.where(F.col("family") != family).isEmpty()):
        raise ValueError("a coreset serves the family that it was built for")
    out._family = family
    return out


def compress(pooled: DataFrame, m: int, family: str, k: int = 10, seed: int = 0, mode: str = "sample") -> DataFrame:
    """A coreset of the pooled coreset: drawn by importance, or the m most important with the total weight kept."""
    if mode == "sample":
        # Rows of a coreset have small hashes under the seed they were drawn by; a second draw needs hashes of its own.
        return build_coreset(pooled, family, m, k, seed * 1009 + m + 1, weight="w")
    s = importance(pooled, family, k, seed, "w")
    top = s.orderBy(F.desc("p"), "tid").limit(m)
    scale = pooled.agg(F.sum("w").alias("w")).first()["w"] / top.agg(F.sum("w").alias("w")).first()["w"]
    return top.withColumn("w", F.col("w") * scale).drop("w_in", "p")


def uniform_sample(df: DataFrame, m: int, seed: int = 0) -> DataFrame:
    n = df.count()
    return df.where(unit_hash(F.col("tid"), seed, "uniform") < min(1.0, m / max(1, n))).withColumn("w", F.lit(max(1.0, n / m)))


def fit_coreset(pooled: DataFrame, family: str, k: int = 10, seed: int = 0) -> learn.Model:
    """The learner on weighted rows."""
    m = learn.train_cells(pooled, family, None, k=k, seed=seed, weight="w")["all"]
    m.exact = False
    return m


def coreset_error(df: DataFrame, coreset: DataFrame, trials: list[np.ndarray]) -> list[tuple[float, float]]:
    """Per set of centres (cost over rows, cost over the coreset): one aggregation each side for all trials."""
    cost = lambda w: [F.sum(w * nearest(F.col("x"), c)["d2"]).alias(f"t{i}") for i, c in enumerate(trials)]
    a, b = df.agg(*cost(F.lit(1.0))).first(), coreset.agg(*cost(F.col("w"))).first()
    return [(a[i], b[i]) for i in range(len(trials))]
