"""Column expressions over array<double> features."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def literal(values) -> Column:
    return F.array(*[F.lit(float(v)) for v in values])


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, v: s + v)


def squared_distance(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v)


def nearest(x: Column, centres) -> Column:
    """(d2, cluster) of the nearest centre; ties go to the first."""
    return F.array_min(F.array(*[F.struct(squared_distance(x, literal(c)).alias("d2"), F.lit(i).alias("cluster")) for i, c in enumerate(centres)]))


def unit_hash(tid: Column, seed: int, purpose: str) -> Column:
    """A uniform number in (0, 1) that depends on the row's id, the seed and the purpose alone, so retries can't change a draw.

    Each purpose has numbers of its own: were a draw decided by the numbers that
    dealt the rows to parts, some parts would be drawn whole and others not at all.
    """
    return (F.pmod(F.xxhash64(tid, F.lit(purpose), F.lit(seed)), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)
