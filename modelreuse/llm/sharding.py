"""Contiguous sharding of ordered atomic groups with the smallest largest shard.

Atomic groups are rows with equal texts, in the order of a 60-bit prefix of the
text's sha-256. The smallest capacity that lets ``shards`` contiguous runs hold
all groups is found by binary search with a greedy check. The check needs
prefix sums only near the cuts, so the driver holds pieces, not groups: it
starts from a fixed-size histogram of the key space and splits, in rounds, just
those pieces in which a cut can fall, until the answer is exact.

Defined cases: null text has no bytes, size 8 and the crc of no bytes; groups
with the same 60-bit prefix stay together; a group larger than the even share
sets the capacity; an empty table gives an empty table; other columns are
ignored.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import load, ranked, written

KEY_BITS = 60
#: Most pieces that one round asks of the executors.
PIECES = 1 << 16
SLOT_BUCKETS = 1024


def atoms(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, key)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(
        F.col(id_col).alias("doc_id"),
        (F.octet_length(text) + 8).cast("long").alias("size"),
        F.crc32(text).alias("text_crc32"),
        F.conv(F.substring(F.sha2(text, 256), 1, KEY_BITS // 4), 16, 10).cast("long").alias("key"),
    )


def _greedy(ends: np.ndarray, capacity: int, shards: int) -> list[int] | None:
    """Piece index after each shard, or None if ``shards`` don't suffice. ends: prefix sums from 0."""
    at, cuts = 0, []
    for _ in range(shards):
        to = bisect_right(ends, ends[at] + capacity) - 1
        if to == at and at < len(ends) - 1:
            return None
        cuts.append(to)
        at = to
    return cuts if at == len(ends) - 1 else None


def smallest_capacity(sizes, shards: int) -> tuple[int, list[int]]:
    """Binary search over capacities, each checked greedily: (capacity, piece index after each shard)."""
    sizes = np.asarray(sizes, np.int64)
    ends = np.concatenate([[0], np.cumsum(sizes)])
    low, high = int(max(sizes.max(initial=0), -(-int(ends[-1]) // shards))), int(ends[-1])
    while low < high:
        mid = (low + high) // 2
        if _greedy(ends, mid, shards) is None:
            low = mid + 1
        else:
            high = mid
    return low, _greedy(ends, low, shards) or []


def balanced_cuts(sizes, capacity: int, shards: int) -> list[int]:
    """Cuts of that capacity as near to the even ones as it allows: piece index after each shard.

    A cut can't lie before what the shards on its right could still hold, nor
    beyond what its own shard holds; between these it goes to the even place.
    """
    ends = np.concatenate([[0], np.cumsum(np.asarray(sizes, np.int64))])
    n, total = len(ends) - 1, int(ends[-1])
    least = [n]
    for _ in range(shards - 1):
        least.append(bisect_left(ends, ends[least[-1]] - capacity))
    cuts, at = [], 0
    for j in range(1, shards):
        even = j * total / shards
        i = bisect_left(ends, even)
        i = i - 1 if i and even - ends[i - 1] < ends[min(i, n)] - even else i
        at = max(at, min(max(i, least[shards - j]), bisect_right(ends, ends[at] + capacity) - 1))
        cuts.append(at)
    return [*cuts, n]


def _pieces(groups: DataFrame, bits: int, parents: list[int] | None, parent_bits: int) -> list[tuple[int, int, int, int]]:
    """(prefix, bytes, largest group, groups) of the non-empty prefixes of ``bits`` bits below the parents."""
    df = groups
    if parents is not None:
        spark = groups.sparkSession
        keys = F.broadcast(spark.createDataFrame([(int(p),) for p in parents], "__p long"))  # at most PIECES rows
        df = df.join(keys, F.shiftright("key", KEY_BITS - parent_bits) == keys["__p"], "left_semi")
    out = df.groupBy(F.shiftright("key", KEY_BITS - bits).alias("p")).agg(F.sum("bytes").alias("b"), F.max("bytes").alias("m"), F.count("*").alias("n"))
    return sorted((r["p"], r["b"], r["m"], r["n"]) for r in out.toLocalIterator())


def minimax_cuts(groups: DataFrame, shards: int, first_bits: int = 16) -> tuple[int, list[int]]:
    """(capacity, the smallest key of each shard after the first) for ``groups(key, bytes)``.

    A piece is (low key, bytes, largest group, groups, bits).
    """
    pieces = [(p << (KEY_BITS - first_bits), b, m, n, first_bits) for p, b, m, n in _pieces(groups, first_bits, None, 0)]
    if not pieces:
        return 0, []
    total, largest = sum(x[1] for x in pieces), max(x[2] for x in pieces)
    low = max(largest, -(-total // shards))
    while True:
        high, _ = smallest_capacity([x[1] for x in pieces], shards)
        ends = np.concatenate([[0], np.cumsum([x[1] for x in pieces])])
        open_ = set()
        if high > low:
            # After j shards of a capacity between low and high the greedy cut lies in [a, b].
            a = b = 0
            for _ in range(shards):
                x = a + low
                i = min(bisect_right(ends, x) - 1, len(pieces))
                a = max(int(ends[i]), x - pieces[min(i, len(pieces) - 1)][2] if i < len(pieces) else 0)
                b = min(total, b + high)
                j, k = bisect_right(ends, a) - 1, bisect_left(ends, b)
                open_ |= {i for i in range(j, min(k, len(pieces))) if pieces[i][3] > 1}
        if not open_:
            cuts = balanced_cuts([x[1] for x in pieces], high, shards)
            return high, [pieces[c][0] if c < len(pieces) else 1 << KEY_BITS for c in cuts[:-1]]
        by_bits: dict[int, list[int]] = {}
        for i in open_:
            by_bits.setdefault(pieces[i][4], []).append(i)
        new = [x for i, x in enumerate(pieces) if i not in open_]
        for bits, found in by_bits.items():
            deeper = min(KEY_BITS, bits + max(1, int(np.log2(PIECES / len(found)))))
            parents = [pieces[i][0] >> (KEY_BITS - bits) for i in found]
            new += [(p << (KEY_BITS - deeper), b, m, n, deeper) for p, b, m, n in _pieces(groups, deeper, parents, bits)]
        pieces = sorted(new)


def sharded(docs: DataFrame, shards: int = 24, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard: the law here is ``bytes``."""
    base = written(atoms(docs, id_col, text_col), "atoms")
    groups = written(base.groupBy("key").agg(F.sum("size").alias("bytes")), "groups")
    _, firsts = minimax_cuts(groups, shards)
    bounds = F.array(*[F.lit(int(k)).cast("long") for k in firsts]) if firsts else F.array().cast("array<long>")
    placed = base.withColumn("shard", F.size(F.filter(bounds, lambda c: c <= F.col("key")))).withColumn("__b", F.pmod(F.xxhash64("doc_id", "key"), F.lit(SLOT_BUCKETS)))
    out = ranked(placed, ["shard"], "__b", ["key", "doc_id"], "slot")
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op3_sharding(spark, sf_dir: str) -> DataFrame:
    return sharded(load(spark, sf_dir, "documents"))
