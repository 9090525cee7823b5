"""Assembly by merging: stored parameters alone, no rows."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .learn import Model, weighted_kmeans


def merge_kmeans(models: list[Model], k: int, seed: int = 0) -> Model:
    """Pool all centroids, weigh each by its rows, cluster them again to k."""
    x = np.concatenate([m.centres for m in models])
    w = np.concatenate([m.counts for m in models])
    x, w = x[w > 0], w[w > 0]
    c, n, sse = weighted_kmeans(x, w, k, seed)
    return Model("kmeans", float(n.sum()), centres=c, counts=n, exact=False, info={"sse_pooled": sse})


def bhattacharyya(mu1, s1, mu2, s2) -> float:
    s = (np.asarray(s1) + s2) / 2
    d = np.asarray(mu1) - mu2
    logdet = lambda a: np.linalg.slogdet(a)[1]
    return float(d @ np.linalg.solve(s, d) / 8 + 0.5 * (logdet(s) - 0.5 * (logdet(s1) + logdet(s2))))


def _far(mu1, s1, mu2, s2) -> np.ndarray:
    """``bhattacharyya`` of one Gaussian to each of several."""
    s, d = (s1 + s2) / 2, mu2 - mu1
    logdet = lambda a: np.linalg.slogdet(a)[1]
    return (d * np.linalg.solve(s, d[:, :, None])[:, :, 0]).sum(1) / 8 + 0.5 * (logdet(s) - 0.5 * (logdet(s1) + logdet(s2)))


def fuse(w1, mu1, s1, w2, mu2, s2):
    """One component with the weight, mean and covariance of two together."""
    w = w1 + w2
    a, b = w1 / w, w2 / w
    d = np.asarray(mu1) - mu2
    return w, a * np.asarray(mu1) + b * np.asarray(mu2), a * np.asarray(s1) + b * np.asarray(s2) + a * b * np.outer(d, d)


def normalised_priors(models: list[Model], weighting: str = "equal") -> list[np.ndarray]:
    """Priors that sum to 1 over all models; 'rows' gives each model the share of its rows."""
    size = [m.n if weighting == "rows" else 1.0 for m in models]
    return [m.weights * s / sum(size) for m, s in zip(models, size, strict=True)]


def merge_gmm(models: list[Model], k: int, weighting: str = "equal") -> Model:
    """Fuse the two closest components until k are left.

    Distances are kept in a matrix of which a fusion renews one row.
    """
    comps = [(w, mu, s) for m, ws in zip(models, normalised_priors(models, weighting), strict=True) for w, mu, s in zip(ws, m.centres, m.covariances, strict=True)]
    n = len(comps)
    mu, cov = np.stack([c[1] for c in comps]), np.stack([c[2] for c in comps])
    far = np.full((n, n), np.inf)
    for i in range(1, n):
        far[i, :i] = _far(mu[i], cov[i], mu[:i], cov[:i])
    alive = np.ones(n, bool)
    while alive.sum() > k:
        i, j = np.unravel_index(int(far.argmin()), far.shape)
        i, j = max(i, j), min(i, j)
        comps[j] = fuse(*comps[i], *comps[j])
        comps[i] = None
        _, mu[j], cov[j] = comps[j]
        alive[i] = False
        far[i, :] = far[:, i] = np.inf
        o = np.flatnonzero(alive & (np.arange(n) != j))
        far[np.maximum(o, j), np.minimum(o, j)] = _far(mu[j], cov[j], mu[o], cov[o])
    left = [c for c in comps if c is not None]
    total = sum(m.n for m in models)
    w = np.array([c[0] for c in left])
    return Model("gmm", total, weights=w, centres=np.stack([c[1] for c in left]), covariances=np.stack([c[2] for c in left]), counts=w * total, exact=False)


def gmm_means_strawman(models: list[Model], k: int, seed: int = 0) -> Model:
    """Baseline: cluster the components' means as if they were centroids, and fuse each group."""
    ws = np.concatenate(normalised_priors(models))
    mu, s = np.concatenate([m.centres for m in models]), np.concatenate([m.covariances for m in models])
    c, _, _ = weighted_kmeans(mu, np.maximum(ws, 1e-12), k, seed)
    return _grouped(ws, mu, s, ((mu[:, None] - c[None]) ** 2).sum(2).argmin(1), sum(m.n for m in models))


def gmm_kmeans_strawman(models: list[Model], k: int, seed: int = 0, iters: int = 10) -> Model:
    """Baseline: K-Means over Gaussians, nearest by Bhattacharyya distance, centres by fusion."""
    ws = np.concatenate(normalised_priors(models))
    mu, s = np.concatenate([m.centres for m in models]), np.concatenate([m.covariances for m in models])
    pick = np.random.default_rng(seed).choice(len(ws), min(k, len(ws)), replace=False)
    centres, total = [(mu[i], s[i]) for i in pick], sum(m.n for m in models)
    for _ in range(iters):
        at = np.array([np.argmin([bhattacharyya(mu[i], s[i], *c) for c in centres]) for i in range(len(ws))])
        m = _grouped(ws, mu, s, at, total)
        centres = list(zip(m.centres, m.covariances, strict=True))
    return m


def _grouped(ws, mu, s, at, total) -> Model:
    out = []
    for g in np.unique(at):
        i = np.flatnonzero(at == g)
        c = (ws[i[0]], mu[i[0]], s[i[0]])
        for j in i[1:]:
            c = fuse(*c, ws[j], mu[j], s[j])
        out.append(c)
    w = np.array([c[0] for c in out])
    return Model("gmm", total, weights=w, centres=np.stack([c[1] for c in out]), covariances=np.stack([c[2] for c in out]), counts=w * total, exact=False)


def average_parameters(models: list[Model], weighting: str = "equal") -> Model:
    """The mean of the models' coefficients; works for any family with one vector of parameters."""
    w = np.array([m.n if weighting == "rows" else 1.0 for m in models])
    coef = (np.stack([m.coef for m in models]) * w[:, None]).sum(0) / w.sum()
    return Model(models[0].family, sum(m.n for m in models), coef=coef, ones=sum(m.ones for m in models), exact=False)


def average_cells(models: DataFrame, by: str, weighting: str = "equal") -> DataFrame:
    """(``by``, n, coef): the mean coefficients of each group of stored models (n, coef), in one aggregation on the JVM."""
    w = F.col("n") if weighting == "rows" else F.lit(1.0)
    each = models.select(by, "n", w.alias("w"), F.posexplode("coef").alias("pos", "v"))
    mean = each.groupBy(by, "pos").agg(F.sum("n").alias("n"), (F.sum(F.col("w") * F.col("v")) / F.sum("w")).alias("v"))
    return mean.groupBy(by).agg(F.max("n").alias("n"), F.transform(F.array_sort(F.collect_list(F.struct("pos", "v"))), lambda e: e["v"]).alias("coef"))


def merge(models: list[Model], k: int = 10, seed: int = 0, weighting: str = "equal") -> Model:
    families = {m.family for m in models}
    if len(families) != 1:
        raise ValueError(f"models of one family are needed: {sorted(families)}")
    if len(models) == 1:
        return models[0]
    family = families.pop()
    if family == "kmeans":
        return merge_kmeans(models, k, seed)
    return merge_gmm(models, k, weighting) if family == "gmm" else average_parameters(models, weighting)


def merge_warnings(models: list[Model], share: float = 0.5, skew: float = 0.85) -> list[str]:
    """What makes a merge doubtful: sizes or labels that are skewed, too many models for the rows."""
    n = np.array([m.n for m in models])
    out = []
    if len(models) > 1 and n.max() / n.sum() > max(share, 2 / len(models)):
        out.append("size skew")
    if models[0].coef is not None and models[0].family != "linreg":
        p = sum(m.ones for m in models) / n.sum()
        if max(p, 1 - p) >= skew:
            out.append("label skew")
        rates = np.array([m.ones for m in models]) / n
        if rates.max() - rates.min() > 0.3:
            out.append("drift")
        if len(models) >= np.sqrt(n.sum()):
            out.append("too many models")
    return out
