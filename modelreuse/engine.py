"""One query from predicate to model: plan, train what no stored model covers, assemble."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .operators import coreset
from .operators.assemble import merge, merge_warnings
from .operators.learn import Model, train_cells
from .plans.covers import Cover, Grid, plan_cover
from .plans.predicates import Interval, Predicate, intervals, parse
from .plans.ranges import Cost, Plan, Step, Stored, linear_cost, plan_range, plan_scratch
from .sources import catalog

#: Buckets of the histogram that tells how many rows a range has.
HISTOGRAM = 1 << 14


@dataclass
class Result:
    model: Model
    plan: Plan | Cover
    seconds: float
    rows_scanned: int
    warnings: list[str] = field(default_factory=list)


class ReuseEngine:
    """Answers "train on the rows that a predicate selects" from stored models or coresets.

    ``df`` has tid, x and for linear families y, a range attribute and dimensions.
    """

    def __init__(self, df: DataFrame, family: str, k: int = 10, cost: Cost | None = None, range_attr: str = "tid", seed: int = 0):
        self.df, self.family, self.k, self.seed = df, family, k, seed
        self.cost, self.attr = cost or linear_cost(), range_attr
        self.ranges: dict[str, tuple[Stored, Model]] = {}
        self.sets: dict[str, tuple[int, Model]] = {}
        self.coresets: dict[str, DataFrame] = {}
        self.grid: Grid | None = None
        self.edges: list[int] | None = None
        self._sums: tuple[int, int, list[int]] | None = None
        self._ends: tuple[int, int] = (0, 0)

    def count_rows(self, lb: int, ub: int) -> float:
        """Rows with the range attribute in [lb, ub), from a prefix histogram: exact at its buckets' edges, by share inside one."""
        if self._sums is None:
            a = F.col(self.attr)
            low, high = self.df.agg(F.min(a), F.max(a)).first()
            low, high = (0, 0) if low is None else (low, high)
            self._ends = (low, high + 1)
            width = max(1, -(-(high - low + 1) // HISTOGRAM))
            sums = [0] * (HISTOGRAM + 1)
            for r in self.df.groupBy(F.floor((a - F.lit(low)) / width).alias("b")).agg(F.count("*").alias("n")).where("b is not null").collect():
                sums[r["b"] + 1] = r["n"]
            for i in range(HISTOGRAM):
                sums[i + 1] += sums[i]
            self._sums = (low, width, sums)
        low, width, sums = self._sums

        def below(v: int) -> float:
            at = min(max((v - low) / width, 0), HISTOGRAM)
            i = int(at)
            return sums[i] + (at - i) * (sums[min(i + 1, HISTOGRAM)] - sums[i])

        return below(ub) - below(lb)

    def save(self, path: str, spec: str, version: int = 1) -> None:
        """The range models as rows of the catalog at ``path``, under the name of their features."""
        spark = self.df.sparkSession
        known = {n: (s.lb, s.ub) for n, (s, _) in self.ranges.items()}
        catalog.append(catalog.rows(spark, {n: m for n, (_, m) in self.ranges.items()}, spec, version, known), path)

    def restore(self, path: str, spec: str, as_of: int | None = None) -> None:
        """The newest range models of this family and these features from the catalog: planning and merging need nothing else."""
        found = catalog.models(catalog.newest(self.df.sparkSession, path, self.family, spec, as_of))
        self.ranges |= {n: (Stored(n, m.info["lb"], m.info["ub"]), m) for n, m in found.items() if m.info["lb"] is not None}

    def train(self, df: DataFrame) -> Model:
        return train_cells(df, self.family, None, k=self.k, seed=self.seed)["all"] if self.family in ("kmeans", "gmm") else train_cells(df, self.family)["all"]

    def rows(self, lb: int, ub: int) -> DataFrame:
        return self.df.where((F.col(self.attr) >= lb) & (F.col(self.attr) < ub))

    def materialize_ranges(self, ranges: list[tuple[int, int]], coreset_rows: int | None = None) -> None:
        """Exact models of all ranges that don't overlap in one grouped training; others one by one."""
        tiles, alone, end = [], [], None
        for lb, ub in sorted(ranges):
            (tiles if end is None or lb >= end else alone).append((lb, ub))
            end = ub if end is None or lb >= end else end
        cell = F.lit(None).cast("string")
        for lb, ub in tiles:
            cell = F.when((F.col(self.attr) >= lb) & (F.col(self.attr) < ub), f"{lb}-{ub}").otherwise(cell)
        inside = self.df.withColumn("__cell", cell).where(F.col("__cell").isNotNull())
        options = {"k": self.k, "seed": self.seed} if self.family in ("kmeans", "gmm") else {}
        found = train_cells(inside, self.family, F.col("__cell"), **options)
        for lb, ub in alone:
            found[f"{lb}-{ub}"] = self.train(self.rows(lb, ub))
        for lb, ub in ranges:
            name = f"{lb}-{ub}"
            if name in found:
                self.ranges[name] = (Stored(name, lb, ub), found[name])
                if coreset_rows:
                    self.coresets[name] = coreset.stored_coreset(self.rows(lb, ub), self.family, coreset_rows, self.k, self.seed)

    def materialize_cells(self, dims: list[str], edges: list[int] | None = None) -> None:
        """An exact model for each cell of the dimensions, in one scan an iteration.

        ``edges`` cut the range attribute into tiles, which are one more dimension.
        """
        self.edges = edges
        if edges:
            tile = F.lit(None).cast("int")
            for i, (lo, hi) in enumerate(zip(edges, edges[1:], strict=False)):
                tile = F.when((F.col(self.attr) >= lo) & (F.col(self.attr) < hi), i).otherwise(tile)
            self.df, dims = self.df.withColumn("__tile", tile), [*dims, "__tile"]
        self.grid = Grid.of(self.df, dims)
        key = F.concat_ws("|", *[F.coalesce(F.col(d).cast("string"), F.lit("None")) for d in dims])
        options = {"k": self.k, "seed": self.seed} if self.family in ("kmeans", "gmm") else {}
        found = train_cells(self.df, self.family, key, **options)
        for i, c in enumerate(self.grid.cells):
            name = "|".join(str(v) for v in c)
            if name in found:
                self.sets[name] = (1 << i, found[name])

    def explain(self, lb: int, ub: int) -> dict[str, Plan]:
        stored = [s for s, _ in self.ranges.values()]
        return {"scratch": plan_scratch(lb, ub, self.cost, self.count_rows)} | {w: plan_range(stored, lb, ub, self.cost, (w,), rows=self.count_rows) for w in ("merge", "coreset")}

    def explain_frame(self, lb: int, ub: int) -> DataFrame:
        """The steps of each way's plan as rows, with their costs."""
        out = [(w, i, t.kind, t.lb, t.ub, t.model, float(t.cost)) for w, p in self.explain(lb, ub).items() for i, t in enumerate(p.steps)]
        return self.df.sparkSession.createDataFrame(out, "way string, step int, kind string, lb long, ub long, model string, cost double")

    def fit_range(self, lb: int, ub: int, way: str = "merge", gap_policy: str = "per_gap", coreset_rows: int = 2000, weighting: str = "equal") -> Result:
        return self.fit_ranges([(lb, ub)], way, gap_policy, coreset_rows, weighting)

    def fit_ranges(self, spans: list[tuple[int, int]], way: str = "merge", gap_policy: str = "per_gap", coreset_rows: int = 2000, weighting: str = "equal") -> Result:
        """One model of the rows in ranges that don't overlap; each is planned, and all their pieces are assembled at once."""
        began = time.monotonic()
        plans = [self.explain(lb, ub) for lb, ub in spans]
        if way == "auto":
            way = min(plans[0], key=lambda w: sum(p[w].cost for p in plans))
        plan = Plan(tuple(step for p in plans for step in p[way].steps), way)
        gaps = plan.gaps
        scanned = round(sum(self.count_rows(a, b) for a, b in gaps))
        frames = [self.rows(a, b) for a, b in gaps]
        if (gap_policy == "pooled" or way == "scratch") and len(frames) > 1:
            at = F.lit(False)
            for a, b in gaps:
                at = at | ((F.col(self.attr) >= a) & (F.col(self.attr) < b))
            frames = [self.df.where(at)]
        if way == "scratch":
            return Result(self.train(frames[0]), plan, time.monotonic() - began, scanned)
        names = [s.model for s in plan.steps if s.kind == "reuse"]
        if way == "coreset":
            parts = [self.coresets[n] for n in names] + [coreset.stored_coreset(f, self.family, coreset_rows, self.k, self.seed) for f in frames]
            m = coreset.fit_coreset(coreset.pool(parts, self.family), self.family, self.k, self.seed)
            return Result(m, plan, time.monotonic() - began, scanned)
        models = [self.ranges[n][1] for n in names] + [self.train(f) for f in frames]
        m = merge(models, self.k, self.seed, weighting)
        return Result(m, plan, time.monotonic() - began, scanned, merge_warnings(models))

    def fit(self, query: Predicate | str, way: str = "merge", eps: float | None = None, coreset_rows: int = 2000, weighting: str = "equal") -> Result:
        """One model of the rows that a predicate, or the text of a WHERE clause, selects.

        Tests of the range attribute alone use stored ranges; others stored cells,
        where those cells that are selected in part are trained on with the rest
        of the gap; without either the model is trained from scratch. With ``eps``
        an answer that can't be trusted that far (a coreset of too few rows, a
        merge with warnings) is replaced by one from scratch. An empty selection
        is a ValueError.
        """
        p = parse(query) if isinstance(query, str) else query
        began = time.monotonic()
        spans = intervals(p, self.attr)
        if spans is not None and self.ranges:
            self.count_rows(0, 0)
            low, high = self._ends
            spans = [(int(max(a, low)), int(min(b, high))) for a, b in spans if max(a, low) < min(b, high)]
            if not spans:
                raise ValueError(f"no row is selected by {p.sql()}")
            if way == "coreset" and eps is not None and coreset_rows < coreset.coreset_size(self.family, self.k, self._width(), eps):
                out = self.fit_ranges(spans, "scratch")
                out.warnings.append("scratch: the coresets are too small for eps")
                return out
            out = self.fit_ranges(spans, way, "per_gap", coreset_rows, weighting)
        elif self.grid is not None and way != "scratch":
            out = self._fit_tested(p, weighting, began)
        else:
            return self._fit_rows(p, began)
        if eps is not None and out.warnings:
            again = self._fit_rows(p, began)
            again.warnings.append("scratch: " + ", ".join(out.warnings))
            return again
        return out

    def _width(self) -> int:
        return self.df.select(F.size("x").alias("d")).first()["d"]

    def _fit_rows(self, p: Predicate, began: float) -> Result:
        rows = self.df.where(p.column())
        if rows.isEmpty():
            raise ValueError(f"no row is selected by {p.sql()}")
        m = self.train(rows)
        return Result(m, Plan((Step("build", 0, int(m.n), None, self.cost.build(int(m.n))),), "scratch"), time.monotonic() - began, int(m.n))

    def _fit_tested(self, p: Predicate, weighting: str, began: float) -> Result:
        sure = partly = 0
        for i, c in enumerate(self.grid.cells):
            cell = dict(zip(self.grid.dims, c, strict=True))
            if self.edges and cell["__tile"] is not None:
                t = cell["__tile"]
                cell[self.attr] = Interval(self.edges[t], self.edges[t + 1])
            found = p.test(cell)
            sure |= (found is True) << i
            partly |= (found is None) << i
        plan = plan_cover(self.grid, sure, {n: b for n, (b, _) in self.sets.items()}, self.cost)
        models = [self.sets[n][1] for n in plan.chosen]
        gap = plan.gap | partly
        if gap:
            rows = self.grid.selected(self.df, gap).where(p.column())
            if not models or not rows.isEmpty():
                if rows.isEmpty():
                    raise ValueError(f"no row is selected by {p.sql()}")
                models.append(self.train(rows))
        if not models:
            raise ValueError(f"no row is selected by {p.sql()}")
        return Result(merge(models, self.k, self.seed, weighting), plan, time.monotonic() - began, self.grid.rows(gap), merge_warnings(models))

    def fit_cells(self, test, weighting: str = "equal") -> Result:
        """``test`` maps a cell's values to whether the query has it."""
        began = time.monotonic()
        query = self.grid.bits(test)
        plan = plan_cover(self.grid, query, {n: b for n, (b, _) in self.sets.items()}, self.cost)
        models = [self.sets[n][1] for n in plan.chosen]
        if plan.gap:
            models.append(self.train(self.grid.selected(self.df, plan.gap)))
        return Result(merge(models, self.k, self.seed, weighting), plan, time.monotonic() - began, self.grid.rows(plan.gap), merge_warnings(models))
