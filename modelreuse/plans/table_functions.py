"""Planning as SQL table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


RETURNS = "query_id string, step int, src long, dst long, cost double, model string"


class CheapestPath:
    """The cheapest path of each query through its strategy graph.

    Takes a table (query_id, src, dst, cost, model) partitioned by query_id. A
    query's edges are as many as pairs of model endpoints, so a task holds them.
    """

    def __init__(self):
        self.edges = []

    def eval(self, row):
        self.edges.append(row)

    def terminate(self):
        if not self.edges:
            return
        start, end = min(e["src"] for e in self.edges), max(e["dst"] for e in self.edges)
        best = {start: (0.0, None)}
        # All edges lead upwards: in the order of their sources each node is final before it is left.
        for e in sorted(self.edges, key=lambda e: (e["src"], e["dst"], e["cost"])):
            if e["src"] in best:
                cost = best[e["src"]][0] + e["cost"]
                if e["dst"] not in best or cost < best[e["dst"]][0]:
                    best[e["dst"]] = (cost, e)
        path, at = [], end
        while best.get(at, (0, None))[1] is not None:
            path.append(best[at][1])
            at = path[-1]["src"]
        for i, e in enumerate(reversed(path)):
            yield e["query_id"], i, e["src"], e["dst"], e["cost"], e["model"]


MERGED = "query_id string, family string, n double, centres array<array<double>>, counts array<double>, weights array<double>, covariances array<array<array<double>>>, coef array<double>"


class MergeModels:
    """The merged model of each query's stored ones.

    Takes a table (query_id, k, and the catalog's columns) partitioned by
    query_id; a task holds the models of one query, no rows.
    """

    def __init__(self):
        self.rows = []

    def eval(self, row):
        self.rows.append(row)

    def terminate(self):
        import numpy as np

        from ..operators.assemble import merge
        from ..operators.learn import Model

        if not self.rows:
            return
        names = ("centres", "counts", "weights", "covariances", "coef")
        value = lambda v: None if v is None else np.array(v, float)
        rows = sorted(self.rows, key=lambda r: r["model_id"])
        m = merge([Model(r["family"], r["n"], ones=r["ones"] or 0.0, **{a: value(r[a]) for a in names}) for r in rows], rows[0]["k"])
        yield rows[0]["query_id"], m.family, float(m.n), *[None if getattr(m, a) is None else getattr(m, a).tolist() for a in names]


def register(spark: SparkSession) -> None:
    """``cheapest_path(TABLE(edges) PARTITION BY query_id)`` and ``merge_models(TABLE(models) PARTITION BY query_id)`` in SQL."""
    spark.udtf.register("merge_models", udtf(MergeModels, returnType=MERGED))
    spark.udtf.register("cheapest_path", udtf(CheapestPath, returnType=RETURNS))
