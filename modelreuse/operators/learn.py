"""Exact models, many at once: one scan an iteration for all cells.

Every learner is a loop of one distributed reduction: tasks turn their rows into
sums for each (cell, position), which are partially aggregated and shuffled by
that key; only parameters and sums of model size reach the driver, and no cell's
rows meet in one task.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vectors import unit_hash
from ..sources.scratch import dropped, stored

FAMILIES = ("kmeans", "gmm", "logreg", "svm", "linreg")
#: Rows that seeding looks at: for each cell at most, and for all cells together (but 20 for each centre).
SEED_ROWS, SEED_TOTAL = 2000, 200_000
#: Rows of one cell that are stored as one block, and rows that a task holds while it makes blocks.
BLOCK_ROWS, HELD_ROWS = 8192, 262_144
#: Numbers that a stacked kernel holds at once, about 2 MB.
STACKED = 1 << 18
#: Numbers that a mixtures' kernel works on at once, which stay in a core's own cache, and rows of them at least.
TILE, TILE_ROWS = 57_344, 256


@dataclass
class Model:
    """Parameters of one model and what is known of the rows behind it."""

    family: str
    n: float
    centres: np.ndarray | None = None  # K x d
    counts: np.ndarray | None = None  # K
    weights: np.ndarray | None = None  # K priors
    covariances: np.ndarray | None = None  # K x d x d
    coef: np.ndarray | None = None  # d, intercept last
    ones: float = 0.0  # rows with label 1
    exact: bool = True
    info: dict = field(default_factory=dict)


def _parts(b: pa.RecordBatch):
    """(cell, x, y, w) of the rows, or of the blocks, of a batch."""
    if "n" in b.schema.names:
        for cell, n, *packed in zip(*(c.to_pylist() for c in b.columns), strict=True):
            x, y, w = (np.frombuffer(v) for v in packed)
            yield cell, x.reshape(n, -1), y, w
        return
    cells = b.column(0).dictionary_encode()
    x = b.column(1).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
    y, w = b.column(2).to_numpy(zero_copy_only=False), b.column(3).to_numpy(zero_copy_only=False)
    codes = cells.indices.to_numpy(zero_copy_only=False)
    for i, cell in enumerate(cells.dictionary.to_pylist()):
        rows = codes == i
        yield cell, x[rows], y[rows], w[rows]


def blocks(p: DataFrame) -> DataFrame:
    """``prepared`` rows as blocks of one cell's rows, the numbers as bytes: what a scan of every iteration reads without a cost for each row."""

    def run(batches):
        held: dict[str, list] = {}
        count: dict[str, int] = {}

        def block(cell):
            x, y, w = (np.concatenate(v) for v in zip(*held.pop(cell), strict=True))
            count.pop(cell)
            for i in range(0, len(x), BLOCK_ROWS):
                part = [np.ascontiguousarray(v[i : i + BLOCK_ROWS]) for v in (x, y, w)]
                yield pa.RecordBatch.from_arrays([pa.array([cell], pa.string()), pa.array([len(part[0])], pa.int32()), *[pa.array([v.tobytes()], pa.binary()) for v in part]], ["cell", "n", "x", "y", "w"])

        for b in batches:
            for cell, *part in _parts(b) if b.num_rows else ():
                held.setdefault(cell, []).append(part)
                count[cell] = count.get(cell, 0) + len(part[0])
                if count[cell] >= BLOCK_ROWS:
                    yield from block(cell)
            if sum(count.values()) > HELD_ROWS:
                for cell in list(held):
                    yield from block(cell)
        for cell in list(held):
            yield from block(cell)

    packed = p.select("cell", "x", "y", "w").mapInArrow(run, "cell string, n int, x binary, y binary, w binary")
    return packed.repartition(2 * p.sparkSession.sparkContext.defaultParallelism)


def reduce_cells(df: DataFrame, kernel: Callable, params: dict, members: dict[str, list[str]] | None = None) -> dict[str, np.ndarray]:
    """Per cell the sum over its rows of ``kernel(params of the cell, X, y, w)``, a vector.

    ``df`` has cell string, x array<double>, y double, w double, or the ``blocks``
    of such rows. ``members`` lists for a cell the sets of cells that it is in;
    sums are then of those sets, so any number of overlapping sets is served by
    one scan. A kernel's ``stacked`` makes, from the params of all those sets,
    one function that gives all their vectors.
    """
    stacked = getattr(kernel, "stacked", None)

    def run(batches):
        sums: dict[str, np.ndarray] = {}
        known: dict[str, tuple] = {}
        for b in batches:
            for cell, x, y, w in _parts(b) if b.num_rows else ():
                if cell not in known:
                    of = [q for q in ((cell,) if members is None else members.get(cell, ())) if q in params]
                    known[cell] = of, stacked([params[q] for q in of]) if stacked and of else None
                of, every = known[cell]
                for q, v in zip(of, every(x, y, w) if every else (kernel(params[q], x, y, w) for q in of), strict=True):
                    sums[q] = v if q not in sums else sums[q] + v
        for cell, v in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array([cell] * len(v)), pa.array(range(len(v)), pa.int32()), pa.array(v)], ["cell", "pos", "v"])

    columns = ("cell", "n", "x", "y", "w") if "n" in df.columns else ("cell", "x", "y", "w")
    got = df.select(*columns).mapInArrow(run, "cell string, pos int, v double").groupBy("cell", "pos").agg(F.sum("v").alias("v")).toArrow().to_pandas()
    out = {}
    for cell, part in got.groupby("cell"):
        v = np.zeros(int(part["pos"].max()) + 1)
        v[part["pos"].to_numpy()] = part["v"].to_numpy()
        out[cell] = v
    return out


def prepared(df: DataFrame, cell=None, weight: str | None = None) -> DataFrame:
    """The columns that learners read; rows with null or NaN features are left out (a model has no value for them)."""
    y = F.col("y").cast("double") if "y" in df.columns else F.lit(0.0)
    cell = F.lit("all") if cell is None else cell
    bad = F.exists("x", lambda v: v.isNull() | F.isnan(v))
    return df.where(~bad).select(cell.cast("string").alias("cell"), "x", y.alias("y"), (F.col(weight) if weight else F.lit(1.0)).cast("double").alias("w"), "tid")


def _d2(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.maximum((x * x).sum(1)[:, None] - 2 * x @ c.T + (c * c).sum(1)[None], 0)


def plus_plus(x: np.ndarray, w: np.ndarray, k: int, rng: np.random.Generator) -> np.ndarray:
    """Weighted distance-squared seeding."""
    first = rng.choice(len(x), p=w / w.sum())
    chosen, d = [first], _d2(x, x[[first]])[:, 0]
    while len(chosen) < min(k, len(x)):
        p = w * d
        if p.sum() <= 0:
            break
        chosen.append(rng.choice(len(x), p=p / p.sum()))
        d = np.minimum(d, _d2(x, x[[chosen[-1]]])[:, 0])
    return x[chosen]


def weighted_kmeans(x: np.ndarray, w: np.ndarray, k: int, seed: int = 0, restarts: int = 5, iters: int = 100, tol: float = 1e-7) -> tuple[np.ndarray, np.ndarray, float]:
    """Weighted K-Means++ and Lloyd on the driver, for pooled centroids and coresets: (centres, weights, sse)."""
    best = None
    for r in range(restarts):
        c = plus_plus(x, w, k, np.random.default_rng([seed, r]))
        for _ in range(iters):
            a = _d2(x, c).argmin(1)
            n = np.bincount(a, w, len(c))
            new = np.stack([np.bincount(a, w * x[:, j], len(c)) for j in range(x.shape[1])], 1)
            new = np.where(n[:, None] > 0, new / np.maximum(n, 1e-300)[:, None], c)
            moved, c = np.abs(new - c).max(), new
            if moved < tol:
                break
        d = _d2(x, c)
        a, sse = d.argmin(1), float((w * d.min(1)).sum())
        if best is None or sse < best[2]:
            best = (c, np.bincount(a, w, len(c)), sse)
    return best


def seed_rows(p: DataFrame, seed: int, k: int = 10) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """Rows of each cell for seeding alone, by a hash of the row's id: a bounded sample, every cell in it.

    Weights are scaled to the cell's rows, so that samples of cells can be pooled.
    """
    counts = {r["cell"]: r["n"] for r in p.groupBy("cell").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return {}
    most = max(min(SEED_ROWS, SEED_TOTAL // len(counts)), 20 * k)
    share = {c: min(1.0, most / n) for c, n in counts.items()}
    rate = F.create_map(*[F.lit(v) for c, x in share.items() for v in (c, x)])
    got = p.where(unit_hash(F.col("tid"), seed, "seeding") < F.element_at(rate, F.col("cell"))).select("cell", "x", "w", "tid").toPandas().sort_values(["cell", "tid"])
    out = {c: (np.stack(g["x"].to_numpy()), g["w"].to_numpy() / share[c]) for c, g in got.groupby("cell")}
    for cell in set(counts) - set(out):  # equal ids, or very few rows: the cell's first rows
        g = p.where(F.col("cell") == cell).orderBy(F.xxhash64("tid"), "x").limit(most).select("x", "w").toPandas()
        out[cell] = (np.stack(g["x"].to_numpy()), g["w"].to_numpy() * counts[cell] / len(g))
    return out


def _pooled(found: dict, members: dict[str, list[str]] | None) -> dict[str, tuple[np.ndarray, np.ndarray]]:
    """The samples of sets of cells from those of the cells."""
    if members is None:
        return found
    sets: dict[str, list] = {}
    for cell in sorted(found):
        for q in members.get(cell, ()):
            sets.setdefault(q, []).append(found[cell])
    return {q: (np.concatenate([x for x, _ in v]), np.concatenate([w for _, w in v])) for q, v in sets.items()}


def clustered(p: DataFrame, k: int, seed: int, members: dict | None, restarts: int = 3) -> dict[str, tuple[np.ndarray, np.ndarray, np.ndarray, float]]:
    """Of each cell's or set's sample for seeding: (its weights' sum, ``weighted_kmeans``), sets side by side in tasks where there are many."""
    found = seed_rows(p, seed, k)

    def one(x, w):
        return w.sum(), *weighted_kmeans(x, w, k, seed, restarts)

    names = sorted(found if members is None else {q for c in found for q in members.get(c, ())})
    if len(names) < 8:
        return {q: one(*v) for q, v in _pooled(found, members).items()}
    size = {q: 0 for q in names}
    for c, (x, _) in found.items():
        for q in (c,) if members is None else members.get(c, ()):
            size[q] += len(x)
    names.sort(key=size.get)  # each task has large sets and small ones
    tasks = min(len(names), 2 * p.sparkSession.sparkContext.defaultParallelism)

    def run(batches):
        for b in batches:
            for i in b.column(0).to_pylist():
                for q in names[i::tasks]:
                    of = {q: found[q]} if members is None else _pooled(found, {c: [q] for c in found if q in members.get(c, ())})
                    total, c, n, sse = one(*of[q])
                    yield pa.RecordBatch.from_arrays([pa.array([q]), *[pa.array([np.ascontiguousarray(v).tobytes()], pa.binary()) for v in (c, n)], pa.array([float(total)]), pa.array([float(sse)])], ["cell", "c", "n", "w", "sse"])

    got = p.sparkSession.range(tasks, numPartitions=tasks).mapInArrow(run, "cell string, c binary, n binary, w double, sse double").collect()
    return {r["cell"]: (r["w"], np.frombuffer(r["c"]).reshape(len(r["n"]) // 8, -1), np.frombuffer(r["n"]), r["sse"]) for r in got}


def nearest_of(sets: list[np.ndarray]) -> Callable:
    """For sets of centres, x -> (their nearest ones, squared distances less the rows' own squares), sets x rows each; ties go to the first."""
    k, d = max(len(c) for c in sets), sets[0].shape[1]
    c, c2 = np.zeros((k, len(sets), d)), np.full((k, len(sets)), np.inf)
    for i, s in enumerate(sets):
        c[: len(s), i], c2[: len(s), i] = s, (s * s).sum(1)

    def find(x):
        far = (-2 * c.reshape(-1, d) @ x.T).reshape(k, len(sets), -1)
        far += c2[:, :, None]
        best, at = far[0], np.zeros(far[0].shape, np.intp)
        for j in range(1, k):
            np.copyto(at, j, where=far[j] < best)
            best = np.minimum(best, far[j])
        return at, best

    return find


def chunks(n: int, width: int):
    """Slices of ``n`` rows for which arrays of that width stay near the processor."""
    step = max(128, STACKED // width)
    return (slice(i, i + step) for i in range(0, n, step))


def _kmeans_sums(c, x, y, w):
    return _kmeans_stacked([c])(x, y, w)[0]


def _kmeans_stacked(sets):
    find, q, k = nearest_of(sets), len(sets), max(len(c) for c in sets)
    base = k * np.arange(q)[:, None]

    def run(x, y, w):
        d = x.shape[1]
        sums, sse = np.zeros((1 + d, q * k)), np.zeros(q)
        for rows in chunks(len(x), q * k):
            xs, ws = x[rows], w[rows]
            at, best = find(xs)
            at = (at + base).ravel()
            for j, v in enumerate((ws, *(ws * xs[:, j] for j in range(d)))):
                sums[j] += np.bincount(at, np.broadcast_to(v, best.shape).ravel(), q * k)
            sse += np.maximum(best + (xs * xs).sum(1), 0) @ ws
        sums = sums.reshape(1 + d, q, k)
        return [np.concatenate([sums[:, i, : len(c)].ravel(), [sse[i]]]) for i, c in enumerate(sets)]

    return run


_kmeans_sums.stacked = _kmeans_stacked


def kmeans_cells(p: DataFrame, k: int, seed: int = 0, iters: int = 20, tol: float = 1e-4, init: str = "++", members: dict | None = None, packed: DataFrame | None = None) -> dict[str, Model]:
    """Lloyd for every cell; ``init`` is '++' or 'random'. ``packed`` are the rows' blocks, if there are any."""
    start = {}
    for cell, (x, w) in _pooled(seed_rows(p, seed, k), members).items():
        rng = np.random.default_rng(seed)
        start[cell] = x[rng.choice(len(x), min(k, len(x)), replace=False)] if init == "random" else weighted_kmeans(x, w, k, seed, restarts=3, iters=5)[0]
    centres, live, out = dict(start), set(start), {}
    for _ in range(iters):
        got = reduce_cells(packed or p, _kmeans_sums, {c: centres[c] for c in live}, members)
        for cell, v in got.items():
            c = centres[cell]
            n, s = v[: len(c)], v[len(c) : -1].reshape(-1, len(c)).T
            new = np.where(n[:, None] > 0, s / np.maximum(n, 1e-300)[:, None], c)
            out[cell] = Model("kmeans", float(n.sum()), centres=new, counts=n, info={"sse": float(v[-1])})
            if np.abs(new - c).max() < tol:
                live.discard(cell)
            centres[cell] = new
        live &= set(got)
        if not live:
            break
    return out


def log_density(m: Model, x: np.ndarray) -> np.ndarray:
    """log(w_k N(x | mu_k, S_k)), n x K."""
    out = []
    for w, mu, s in zip(m.weights, m.centres, m.covariances, strict=True):
        low = np.linalg.cholesky(s)
        z = np.linalg.solve(low, (x - mu).T)
        out.append(np.log(max(w, 1e-300)) - 0.5 * (z * z).sum(0) - np.log(np.diag(low)).sum() - 0.5 * x.shape[1] * np.log(2 * np.pi))
    return np.stack(out, 1)


def densities_of(models: list[Model]) -> Callable:
    """For mixtures of one dimension, x -> tiles of some models and rows: (their slices, terms, densities of components, sums of these, top).

    A component's log density is linear in the terms 1, x_i and x_i x_j (i <= j)
    of a row, taken about the mean of all centres, so one product of matrices
    gives those of a tile's models. Densities are components x models x rows and
    share their memory with the next tile's; terms are rows x terms. Densities are
    relative to exp(``top``): to 1, or, where one of the tile's sums would be near
    the ends of what a double holds, to each row's largest.
    """
    q, k, d = len(models), max(len(m.centres) for m in models), models[0].centres.shape[1]
    mu, cov, w = (np.concatenate([getattr(m, n) for m in models]) for n in ("centres", "covariances", "weights"))
    about = mu.mean(0)
    mu = mu - about
    i, j = np.triu_indices(d)
    low = np.linalg.inv(np.linalg.cholesky(cov))
    p = low.transpose(0, 2, 1) @ low
    logdet = np.log(np.diagonal(low, axis1=1, axis2=2)).sum(1)
    const = np.log(np.maximum(w, 1e-300)) + logdet - 0.5 * d * np.log(2 * np.pi) - 0.5 * ((low @ mu[:, :, None]) ** 2).sum((1, 2))
    model, place = np.repeat(np.arange(q), [len(m.centres) for m in models]), np.concatenate([np.arange(len(m.centres)) for m in models])
    coef = np.zeros((k, q, 1 + d + len(i)))
    coef[:, :, 0] = -1e300  # places without a component
    coef[place, model] = np.concatenate([const[:, None], (p @ mu[:, :, None])[:, :, 0], np.where(i == j, -0.5, -1.0) * p[:, i, j]], 1)
    some = -(-q // -(-q // max(1, TILE // (k * TILE_ROWS))))  # tiles of nearly equal numbers of models
    step = max(TILE_ROWS, TILE // max(some * k, coef.shape[2]))
    ats = [slice(n, min(n + some, q)) for n in range(0, q, some)]
    of = [np.ascontiguousarray(coef[:, at]).reshape(-1, coef.shape[2]) for at in ats]

    def find(x):
        held = np.empty(some * k * min(step, len(x)))
        for first in range(0, len(x), step):
            rows = slice(first, first + step)
            z = (x[rows] - about).T
            terms = np.concatenate([np.ones((1, z.shape[1])), z, z[i] * z[j]])
            by_row = np.ascontiguousarray(terms.T)
            for at, c in zip(ats, of, strict=True):
                e = held[: len(c) * z.shape[1]].reshape(len(c), -1)
                np.matmul(c, terms, out=e)
                each, top = e.reshape(k, -1, z.shape[1]), 0.0
                with np.errstate(over="ignore"):
                    np.exp(e, out=e)
                    total = each.sum(0)
                if not (total.min() > 1e-250 and total.max() < 1e250):
                    np.matmul(c, terms, out=e)
                    top = each.max(0)
                    each -= top
                    np.exp(e, out=e)
                    total = each.sum(0)
                yield at, rows, by_row, each, total, top

    find.about = about
    return find


def _gmm_sums(m, x, y, w):
    return _gmm_stacked([m])(x, y, w)[0]


def _gmm_stacked(models):
    find, q, k = densities_of(models), len(models), max(len(m.centres) for m in models)
    about = find.about

    def run(x, y, w):
        d = x.shape[1]
        i, j = np.triu_indices(d)
        sums, loglik = np.zeros((k, q, 1 + d + len(i))), np.zeros(q)
        for at, rows, terms, e, total, top in find(x):
            loglik[at] += (np.log(total) + top) @ w[rows]
            np.divide(w[rows], total, out=total)
            e *= total
            sums[:, at] += (e.reshape(-1, len(terms)) @ terms).reshape(k, len(total), -1)
        out = []
        for m, v, ll in zip(models, sums.transpose(1, 0, 2), loglik, strict=True):
            n, s, second = v[: len(m.centres), 0], v[: len(m.centres), 1 : 1 + d], np.zeros((len(m.centres), d, d))
            second[:, i, j] = second[:, j, i] = v[: len(m.centres), 1 + d :]
            cross = s[:, :, None] * about
            second += cross + cross.transpose(0, 2, 1) + n[:, None, None] * np.outer(about, about)
            out.append(np.concatenate([n, (s + n[:, None] * about).ravel(), second.ravel(), [ll]]))
        return out

    return run


_gmm_sums.stacked = _gmm_stacked


def gmm_update(v: np.ndarray, k: int, d: int, reg: float) -> tuple[Model, float]:
    n, s, q = v[:k], v[k : k + k * d].reshape(k, d), v[k + k * d : -1].reshape(k, d, d)
    safe = np.maximum(n, 1e-12)
    mu = s / safe[:, None]
    cov = q / safe[:, None, None] - mu[:, :, None] * mu[:, None, :] + reg * np.eye(d)
    bad = [i for i in range(k) if n[i] < 1e-9 or np.linalg.eigvalsh(cov[i])[0] <= 0]
    for i in bad:
        cov[i] = np.eye(d)
    return Model("gmm", float(n.sum()), centres=mu, weights=n / n.sum(), covariances=cov, counts=n), float(v[-1])


def gmm_cells(p: DataFrame, k: int, seed: int = 0, iters: int = 30, tol: float = 1e-4, reg: float = 1e-6, members: dict | None = None, packed: DataFrame | None = None) -> dict[str, Model]:
    """Expectation-maximisation for every cell, from K-Means."""
    params = {}
    for cell, (total, c, n, sse) in clustered(p, k, seed, members).items():
        d = c.shape[1]
        var = max(sse / (total * d), 1e-6)
        params[cell] = Model("gmm", 0, centres=c, weights=np.maximum(n, 1e-9) / n.sum(), covariances=np.stack([np.eye(d) * var] * len(c)))
    before, live, out = {}, set(params), {}
    for _ in range(iters):
        got = reduce_cells(packed or p, _gmm_sums, {c: params[c] for c in live}, members)
        for cell, v in got.items():
            kk, d = params[cell].centres.shape
            params[cell], ll = gmm_update(v, kk, d, reg)
            params[cell].info["loglik"] = ll
            out[cell] = params[cell]
            if cell in before and abs(ll - before[cell]) < tol * abs(before[cell]) / 100:
                live.discard(cell)
            before[cell] = ll
        live &= set(got)
        if not live:
            break
    return out


def _with_one(x: np.ndarray) -> np.ndarray:
    return np.hstack([x, np.ones((len(x), 1))])


def _newton_sums(family):
    def kernel(beta, x, y, w):
        z = _with_one(x)
        f = z @ beta
        if family == "linreg":
            g, h, loss = (f - y) * w, w, 0.5 * (w * (f - y) ** 2).sum()
        elif family == "logreg":
            p = 1 / (1 + np.exp(-np.clip(f, -35, 35)))
            g, h, loss = (p - y) * w, np.maximum(p * (1 - p), 1e-9) * w, (w * (np.logaddexp(0, f) - y * f)).sum()
        else:  # squared hinge
            s = 2 * y - 1
            m = np.maximum(1 - s * f, 0)
            g, h, loss = -2 * s * m * w, 2 * (m > 0) * w, (w * m * m).sum()
        return np.concatenate([(z.T @ (z * h[:, None])).ravel(), z.T @ g, [loss, w.sum(), (w * y).sum()]])

    return kernel


def linear_cells(p: DataFrame, family: str, reg: float = 1.0, iters: int = 12, tol: float = 1e-8, members: dict | None = None, packed: DataFrame | None = None) -> dict[str, Model]:
    """Newton's method on the regularised loss (logistic, squared hinge or squares) for every cell; the intercept isn't penalised."""
    first = p.select(F.size("x").alias("d")).first()
    if first is None:
        return {}
    d, cells = first["d"], [r["cell"] for r in p.select("cell").distinct().collect()]
    if members is not None:
        cells = sorted({q for c in cells for q in members.get(c, ())})
    beta, live, out = {c: np.zeros(d + 1) for c in cells}, set(cells), {}
    penal = np.append(np.full(d, reg), 1e-9)
    for _ in range(iters):
        got = reduce_cells(packed or p, _newton_sums(family), {c: beta[c] for c in live}, members)
        for cell, v in got.items():
            h, g = v[: (d + 1) ** 2].reshape(d + 1, d + 1), v[(d + 1) ** 2 : (d + 1) ** 2 + d + 1]
            step = np.linalg.solve(h + np.diag(penal), g + penal * beta[cell])
            beta[cell] = beta[cell] - step
            out[cell] = Model(family, float(v[-2]), coef=beta[cell], ones=float(v[-1]), info={"loss": float(v[-3])})
            if np.abs(step).max() < tol:
                live.discard(cell)
        if not live:
            break
    return out


def sgd_pass(p: DataFrame, family: str, epochs: int = 1, rate: float = 0.5, reg: float = 1e-6) -> dict[str, Model]:
    """The incremental learner: one ordered pass of averaged stochastic gradient steps in every task, then their mean by rows."""

    def run(batches):
        theta, mean, t = None, None, 0
        for b in batches:
            x = _with_one(b.column(1).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1))
            y = b.column(2).to_numpy(zero_copy_only=False)
            theta = np.zeros(x.shape[1]) if theta is None else theta
            mean = theta.copy() if mean is None else mean
            for _ in range(epochs):
                for z, label in zip(x, y, strict=True):
                    t += 1
                    f = z @ theta
                    if family == "logreg":
                        g = (1 / (1 + np.exp(-max(-35, min(35, f)))) - label) * z
                    elif family == "svm":
                        g = -(2 * label - 1) * z * ((2 * label - 1) * f < 1)
                    else:
                        g = (f - label) * z
                    theta = theta - rate / np.sqrt(t) * (g + reg * theta)
                    mean += (theta - mean) / t
        if theta is not None:
            yield pa.RecordBatch.from_arrays([pa.array(range(len(mean)), pa.int32()), pa.array(mean), pa.array(np.full(len(mean), float(t)))], ["pos", "v", "n"])

    got = p.select("cell", "x", "y").mapInArrow(run, "pos int, v double, n double").groupBy("pos").agg((F.sum(F.col("v") * F.col("n")) / F.sum("n")).alias("v"), F.sum("n").alias("n")).orderBy("pos").toPandas()
    return {"all": Model(family, float(got["n"].max()), coef=got["v"].to_numpy(), exact=False)} if len(got) else {}


def sequential_kmeans(p: DataFrame, k: int, seed: int = 0) -> dict[str, Model]:
    """One ordered pass in every task from common seeds: a row moves its nearest centre by 1 / (rows so far); tasks' centres are averaged by those counts."""
    start = seed_rows(p, seed, k).get("all")
    if start is None:
        return {}
    seeds = plus_plus(*start, k, np.random.default_rng(seed))

    def run(batches):
        c, n = seeds.copy(), np.zeros(len(seeds))
        for b in batches:
            x = b.column(0).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
            for z, w in zip(x, b.column(1).to_numpy(zero_copy_only=False), strict=True):
                i = ((c - z) ** 2).sum(1).argmin()
                n[i] += w
                if n[i] > 0:
                    c[i] += (z - c[i]) * (w / n[i])
        v = np.concatenate([n, (c * n[:, None]).ravel()])
        yield pa.RecordBatch.from_arrays([pa.array(range(len(v)), pa.int32()), pa.array(v)], ["pos", "v"])

    v = _summed(p.select("x", "w").mapInArrow(run, "pos int, v double"))
    n, s = v[: len(seeds)], v[len(seeds) :].reshape(seeds.shape)
    return {"all": Model("kmeans", float(n.sum()), centres=np.where(n[:, None] > 0, s / np.maximum(n, 1e-300)[:, None], seeds), counts=n, exact=False)}


def _summed(df: DataFrame) -> np.ndarray:
    """The tasks' vectors added up by position."""
    got = df.groupBy("pos").agg(F.sum("v").alias("v")).orderBy("pos").toPandas()
    return got["v"].to_numpy()


def stepwise_em(p: DataFrame, k: int, seed: int = 0, rows: int = 64, power: float = 0.7, reg: float = 1e-6) -> dict[str, Model]:
    """One ordered pass in every task from a common start: after ``rows`` rows the mean statistics move to theirs by (t + 2)^-power.

    Tasks' statistics are averaged by their rows.
    """
    start = seed_rows(p, seed, k).get("all")
    if start is None:
        return {}
    x, w = start
    c, n, sse = weighted_kmeans(x, w, k, seed, 3)
    k, d = c.shape
    first = Model("gmm", 0, centres=c, weights=np.maximum(n, 1e-9) / n.sum(), covariances=np.stack([np.eye(d) * max(sse / (w.sum() * d), 1e-6)] * k))

    def run(batches):
        m, t, seen = first, 0, 0.0
        second = first.covariances + first.centres[:, :, None] * first.centres[:, None, :]
        s = np.concatenate([m.weights, (m.weights[:, None] * m.centres).ravel(), (m.weights[:, None, None] * second).ravel(), [0.0]])
        held_x, held_w = np.zeros((0, d)), np.zeros(0)

        def step(x, w):
            nonlocal m, t, seen, s
            share = (t + 2) ** -power * len(x) / rows
            s = (1 - share) * s + share * _gmm_sums(m, x, None, w) / w.sum()
            m, t, seen = gmm_update(s, k, d, reg)[0], t + 1, seen + w.sum()

        for b in batches:
            held_x = np.concatenate([held_x, b.column(0).flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)])
            held_w = np.concatenate([held_w, b.column(1).to_numpy(zero_copy_only=False)])
            whole = len(held_x) // rows * rows
            for i in range(0, whole, rows):
                step(held_x[i : i + rows], held_w[i : i + rows])
            held_x, held_w = held_x[whole:], held_w[whole:]
        if len(held_x):
            step(held_x, held_w)
        yield pa.RecordBatch.from_arrays([pa.array(range(len(s)), pa.int32()), pa.array(s * seen)], ["pos", "v"])

    m, _ = gmm_update(_summed(p.select("x", "w").mapInArrow(run, "pos int, v double")), k, d, reg)
    m.exact = False
    return {"all": m}


def train_cells(df: DataFrame, family: str, cell=None, k: int = 10, seed: int = 0, weight: str | None = None, queries: dict | None = None, **options) -> dict[str, Model]:
    """One exact model for each cell of ``cell`` (a column; none: one model, 'all').

    With ``queries`` (name to cells) one for each of those sets of cells instead,
    all in the same scans. What learners read is written once, narrow, so joins
    and expressions behind ``df`` run once and not in each iteration. A cell or
    set with rows but without a model is an error.
    """
    members = None
    if queries is not None:
        members = {}
        for q, cells in queries.items():
            for c in cells:
                members.setdefault(str(c), []).append(str(q))
    p = stored(prepared(df, cell, weight), "rows")
    packed = stored(blocks(p), "blocks")
    try:
        return train_prepared(p, packed, family, k, seed, members, **options)
    finally:
        dropped(p, packed)


def train_prepared(p: DataFrame, packed: DataFrame, family: str, k: int = 10, seed: int = 0, members: dict[str, list[str]] | None = None, **options) -> dict[str, Model]:
    """``train_cells`` on stored rows and their stored blocks."""
    train = {"kmeans": kmeans_cells, "gmm": gmm_cells}.get(family)
    options |= {"members": members, "packed": packed}
    out = train(p, k, seed, **options) if train else linear_cells(p, family, **options)
    have = {r["cell"] for r in packed.select("cell").distinct().collect()}
    lost = (have if members is None else {q for c in have for q in members.get(c, ())}) - set(out)
    if lost:
        raise RuntimeError(f"no model for {sorted(lost)}")
    return out


def incremental(df: DataFrame, family: str, k: int = 10, seed: int = 0) -> Model | None:
    """The one-pass baseline: SGD for linear families, sequential K-Means, stepwise EM."""
    p = stored(prepared(df), "rows")
    try:
        if family == "kmeans":
            return sequential_kmeans(p, k, seed).get("all")
        return (stepwise_em(p, k, seed) if family == "gmm" else sgd_pass(p, family)).get("all")
    finally:
        dropped(p)
