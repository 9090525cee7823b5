"""What the operators share: inputs, scratch tables, hashing and ranks.

Scratch tables go to the folder named by ``spark.checkpoint.dir``, which a
cluster shares; where that is unset, to the warehouse, or in local mode (tests)
to a temporary folder that goes when Python ends.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: A word, by the rule that every operator here shares.
WORD = r"[^\x20\x09-\x0D]+"
#: Runtime setting under which a command removes its own shuffle files at its end.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Bits of the filter of ``meeting``: bounds its broadcast, not the result.
FILTER_BITS = 1 << 24
_own_dir: list[str] = []


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/scratch"
    if not _own_dir:
        folder = tempfile.mkdtemp(prefix="modelreuse-")
        atexit.register(shutil.rmtree, folder, True)
        _own_dir.append("file://" + folder)
    return _own_dir[0]


def fresh(columns, *names: str) -> list[str]:
    """The names, with as many underscores before them as keep them apart from ``columns``."""
    taken, out = {c.lower() for c in columns}, []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        out.append(n)
    return out


def scratch_path(spark: SparkSession, tag: str) -> str:
    return f"{scratch_dir(spark).rstrip('/')}/{tag}-{uuid.uuid4().hex}"


def written(df: DataFrame, tag: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: cuts lineage, survives lost executors.

    The shuffle files behind it go with the write's end; nothing reads them again.
    """
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def dropped(*tables: DataFrame) -> None:
    """Delete scratch tables that nothing reads any more."""
    for t in tables:
        path = getattr(t, "_scratch", None)
        if path:
            spark = t.sparkSession
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def meeting(df: DataFrame, key: Column, narrow: DataFrame, narrow_key: Column, may: bool = True) -> DataFrame:
    """The rows of ``df`` whose key may be one of ``narrow``'s, or without ``may`` all others, whose key surely isn't.

    A bit for each hash of a key, in words of 64, at most FILTER_BITS / 64 rows
    however many keys there are. So wide rows that meet nothing need not move; an
    exact join of the rest has to follow. Null is a key like any other.
    """
    at = lambda c: F.pmod(F.xxhash64(c), F.lit(FILTER_BITS))
    word = lambda c: F.shiftright(at(c), 6)
    bit = lambda c: F.call_function("shiftleft", F.lit(1).cast("long"), (at(c) % 64).cast("int"))
    words = narrow.select(word(narrow_key).alias("__w"), bit(narrow_key).alias("__m")).groupBy("__w").agg(F.bit_or("__m").alias("__m"))
    hit = (word(key) == words["__w"]) & (bit(key).bitwiseAND(words["__m"]) != 0)
    return df.join(F.broadcast(words), hit, "left_semi" if may else "left_anti")


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def bucket_of(key: Column, buckets: int) -> Column:
    """A bucket from the md5 of the key's text, as SQL engines agree on it (null: 'null')."""
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("null"))), 1, 8), 16, 10).cast("long") % buckets


def ranked(df: DataFrame, group: list[str], bucket: str, order: list, name: str, weight: str | None = None) -> DataFrame:
    """Adds ``name``: the rank from 0 (or the weight before the row) in its group, by bucket and then order.

    Two levels, so that no task holds a group: inside (group, bucket) a window,
    across the buckets of a group a window over one row each.
    """
    w = F.lit(1) if weight is None else F.col(weight)
    sums = df.groupBy(*group, bucket).agg(F.sum(w).cast("long").alias("__sum"))
    over = Window.partitionBy(*group).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("__base", F.coalesce(F.sum("__sum").over(over), F.lit(0)))
    inside = Window.partitionBy(*group, bucket).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    out = df.withColumn("__in", F.coalesce(F.sum(w).over(inside), F.lit(0)).cast("long"))
    same = out[bucket] == sums[bucket]
    for c in group:
        same = same & out[c].eqNullSafe(sums[c])
    return out.join(sums, same).select(*[out[c] for c in out.columns if c != "__in"], (sums["__base"] + out["__in"]).cast("long").alias(name))

