"""Packing into length buckets that minimise padding, then token-budget batches.

The global histogram has one row for each distinct length, exact at any length.
Its size is bounded by the corpus' words, not its documents: d distinct lengths
need d (d - 1) / 2 words, so 100 TB of text have at most some six million, which
the driver holds as two arrays of numbers. Dynamic programming
over it chooses the boundaries of ``buckets`` buckets for which the padding to
the bucket's longest text is least. Inside a bucket, a batch takes as many
documents as fit the token budget at the padded length; one that is longer than
the budget is a batch alone. No text is cut.

Defined cases: null and empty texts have length 0 and share the first bucket's
batches; ties in length share a bucket; repeated rows take a slot each; fewer
distinct lengths than buckets give a bucket each; an empty table gives an empty
table.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import load, ranked, word_count, written

ORDER_BUCKETS = 1024


def optimal_boundaries(lengths, counts, buckets: int) -> list[int]:
    """The upper lengths of at most ``buckets`` buckets with the least total padding.

    best[j][i] = min over h of best[j-1][h] + padding(h, i); the best h never
    falls as i grows, so each layer is solved by halving: O(B M log M).
    """
    order = np.argsort(lengths)
    x, c = np.asarray(lengths, np.int64)[order], np.asarray(counts, np.int64)[order]
    m = len(x)
    if m == 0:
        return []
    n, s = np.concatenate([[0], np.cumsum(c)]), np.concatenate([[0], np.cumsum(c * x)])
    pad = lambda h, i: x[i - 1] * (n[i] - n[h]) - (s[i] - s[h])
    best = np.array([0] + [pad(0, i) for i in range(1, m + 1)], np.int64)
    back = []
    for _ in range(1, min(buckets, m)):
        new, arg = best.copy(), np.zeros(m + 1, np.int64)
        todo = [(1, m, 0, m - 1)]
        while todo:
            lo, hi, a, b = todo.pop()
            if lo > hi:
                continue
            mid = (lo + hi) // 2
            h = np.arange(a, min(b, mid - 1) + 1)
            cost = best[h] + pad(h, mid)
            k = int(np.argmin(cost))
            new[mid], arg[mid] = cost[k], h[k]
            todo += [(lo, mid - 1, a, int(h[k])), (mid + 1, hi, int(h[k]), b)]
        back.append(arg)
        best = new
    cuts, i = [], m
    for arg in reversed(back):
        cuts.append(int(x[i - 1]))
        i = int(arg[i])
        if i == 0:
            break
    if i:
        cuts.append(int(x[i - 1]))
    return sorted(set(cuts))


def length_boundaries(lengths: DataFrame, buckets: int) -> list[int]:
    """From ``lengths(n_tokens)``: one row for each distinct length comes to the driver."""
    found = lengths.groupBy("n_tokens").agg(F.count("*").alias("n")).toArrow()
    return optimal_boundaries(found["n_tokens"].to_numpy(), found["n"].to_numpy(), buckets)


def packed(docs: DataFrame, buckets: int = 16, budget: int = 16384, id_col: str = "doc_id", text_col: str = "text", tokens=word_count) -> DataFrame:
    """doc_id, n_tokens, bucket, padded, batch, slot: a batch is (bucket, batch).

    ``tokens`` maps a text column to its token count; words by default.
    """
    sized = written(docs.select(F.col(id_col).alias("doc_id"), tokens(F.col(text_col)).cast("long").alias("n_tokens"), F.xxhash64(text_col).alias("__text")), "lengths")
    upper = length_boundaries(sized, buckets)
    bounds = F.array(*[F.lit(u).cast("long") for u in upper]) if upper else F.array().cast("array<long>")
    b = F.size(F.filter(bounds, lambda u: u < F.col("n_tokens")))
    sized = sized.withColumn("bucket", b).withColumn("padded", F.element_at(bounds, F.col("bucket") + 1)).withColumn("__b", F.pmod(F.xxhash64("doc_id", "__text"), F.lit(ORDER_BUCKETS)))
    at = ranked(sized, ["bucket"], "__b", ["doc_id", "__text"], "__rank")
    room = F.greatest(F.lit(1).cast("long"), F.floor(F.lit(budget) / F.greatest(F.col("padded"), F.lit(1))).cast("long"))
    return at.withColumn("__room", room).select("doc_id", "n_tokens", "bucket", "padded", F.floor(F.col("__rank") / F.col("__room")).cast("long").alias("batch"), (F.col("__rank") % F.col("__room")).cast("int").alias("slot"))


def op4_packing(spark, sf_dir: str) -> DataFrame:
    return packed(load(spark, sf_dir, "documents"))
