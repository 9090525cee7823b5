"""Mixing sources to target weights along a time-varying curriculum.

A schedule gives each source a piecewise-linear weight over training time from
0 to 1. Its integral is the source's share; shares are turned into targets in
words, none above ``cap`` times what the source holds (the excess goes to the
others by weight: water filling, in closed form over the sorted caps). The
integral up to t, scaled to the target, is the source's cumulative demand;
inverting it at a document's offset in its source's stream gives the training
position, and the mix is range-sorted by position.

Defined cases: null text has size 0 and is taken 0 words; null source is a
source, last in order; a source without words has target 0; rows with one
doc_id are told apart by a hash of the text, and full repeats tie; an empty
table gives an empty mix.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import bucket_of, fresh, load, ranked, word_count, written

#: Weights by rank of the source, repeating, and the schedules' shapes: start and end as parts of the mean.
WEIGHTS = (3.0, 1.0, 2.0)
SHAPES = ((1.5, 0.5), (0.5, 1.5))
#: Buckets of a source's stream; a bound on the rows of the table of bucket sums per source.
STREAM_BUCKETS = 4096


def source_targets(sized: DataFrame, share: float = 1.5, cap: float = 2.0, weights=WEIGHTS, shapes=SHAPES) -> DataFrame:
    """(source, source_size, target, first, last): one row per source.

    ``first`` and ``last`` are the weights at time 0 and 1. One row per source
    is all that the unpartitioned windows see.
    """
    per = sized.groupBy("source").agg(F.sum("size").cast("long").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    per = per.withColumn("__k", (F.row_number().over(order) - 1))
    pick = lambda xs: F.element_at(F.array(*[F.lit(float(x)) for x in xs]), (F.col("__k") % len(xs) + 1).cast("int"))
    per = per.withColumn("__mean", pick(weights)).withColumn("first", F.col("__mean") * pick([a for a, _ in shapes])).withColumn("last", F.col("__mean") * pick([b for _, b in shapes]))
    per = per.withColumn("__w", (F.col("first") + F.col("last")) / 2)  # the integral of the schedule
    fill = Window.orderBy(F.col("source_size") / F.col("__w"), "__k")
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    after = fill.rowsBetween(0, Window.unboundedFollowing)
    total = F.sum("source_size").over(Window.partitionBy())
    level = (share * total - cap * F.coalesce(F.sum("source_size").over(before), F.lit(0))) / F.sum("__w").over(after)
    per = per.withColumn("__level", level)
    # Levels fall from where filling stops; with every source at its cap there is none.
    stop = F.max(F.when(F.col("__level") * F.col("__w") <= cap * F.col("source_size"), F.col("__level"))).over(Window.partitionBy())
    per = per.withColumn("__stop", stop)
    target = F.least(cap * F.col("source_size"), F.coalesce(F.col("__stop") * F.col("__w"), cap * F.col("source_size")))
    return per.select("source", "source_size", target.cast("double").alias("target"), "first", "last")


def sized_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    return docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size"), F.xxhash64(text_col).alias("__text"))


def mix_plan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "", share: float = 1.5, cap: float = 2.0, weights=WEIGHTS, shapes=SHAPES) -> DataFrame:
    """Per document: doc_id, source, size, source_size, target, taken, position, passes.

    A source's stream is its documents in the order of a seeded hash. The mix
    takes the stream from its start until the target is met, over again when it
    ends; the last document of a source is taken in part, to the word.
    """
    sized = sized_documents(docs, id_col, text_col, source_col)
    sized = sized.withColumn("__key", F.md5(F.concat(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))))).withColumn("__b", bucket_of(F.concat(F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))), STREAM_BUCKETS))
    sized = written(sized, "sizes")
    at = ranked(sized, ["source"], "__b", ["__key", "doc_id", "__text"], "__before", "size")
    s = source_targets(sized, share, cap, weights, shapes).withColumnRenamed("source", "__source")
    joined = at.join(s, at["source"].eqNullSafe(s["__source"]))
    want = F.round("target").cast("long")
    whole = F.when(F.col("source_size") > 0, F.floor(want / F.greatest(F.col("source_size"), F.lit(1)))).otherwise(0).cast("long")
    joined = joined.withColumn("__whole", whole).withColumn("__rest", want - F.col("__whole") * F.col("source_size"))
    part = F.greatest(F.lit(0), F.least(F.col("size"), F.col("__rest") - F.col("__before")))
    joined = joined.withColumn("taken", (F.col("__whole") * F.col("size") + part).cast("long"))
    joined = joined.withColumn("passes", (F.col("__whole") + F.when((F.col("size") > 0) & (F.col("__before") < F.col("__rest")), 1).otherwise(0)).cast("int"))
    return joined.withColumn("position", position_of(F.col("__before"))).select("doc_id", "source", "size", "source_size", "target", "taken", "passes", "position", F.col("__before").alias("offset"), "first", "last", "__text")


def position_of(offset):
    """The time at which a source's cumulative demand reaches ``offset`` words.

    The schedule is w(t) = first + (last - first) t, so the demand up to t is a
    quadratic and its inverse a square root.
    """
    mean = (F.col("first") + F.col("last")) / 2
    need = F.when(F.col("target") > 0, F.least(F.lit(1.0), offset / F.col("target"))).otherwise(F.lit(1.0)) * mean
    slope = F.col("last") - F.col("first")
    return (2 * need / (F.col("first") + F.sqrt(F.greatest(F.lit(0.0), F.col("first") * F.col("first") + 2 * slope * need)))).cast("double")


def mixed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", partitions: int | None = None, **options) -> DataFrame:
    """The mix as documents in training order: all columns of ``docs``, a row for each pass.

    Whole documents only: one that the target cuts is kept where at least half of it fits.
    """
    plan = mix_plan(docs, id_col, text_col, source_col, **options)
    near = F.when(F.col("taken") % F.greatest(F.col("size"), F.lit(1)) * 2 >= F.col("size"), 1).otherwise(0)
    reps = F.when(F.col("size") > 0, F.floor(F.col("taken") / F.col("size")) + F.when(F.col("taken") % F.greatest(F.col("size"), F.lit(1)) == 0, 0).otherwise(near)).otherwise(0)
    plan = plan.withColumn("__reps", reps.cast("int")).where("__reps > 0").select(F.col("doc_id").alias("__id"), F.col("__text").alias("__xt"), "__reps", "offset", "source_size", "target", "first", "last")
    plan = plan.withColumn("__pass", F.explode(F.sequence(F.lit(0), F.col("__reps") - 1))).withColumn("__position", position_of(F.col("offset") + F.col("__pass") * F.col("source_size"))).select("__id", "__xt", "__pass", "__position")
    # Full repeats of a row have one plan row each; joined as they stand they would multiply.
    plan = plan.groupBy("__id", "__xt", "__pass").agg(F.min("__position").alias("__position"))
    own, pid, text, time = fresh(docs.columns, "__own", "__id", "__xt", "__position")
    plan = plan.select(F.col("__id").alias(pid), F.col("__xt").alias(text), F.col("__position").alias(time))
    keyed = docs.withColumn(own, F.xxhash64(text_col))
    # The narrow plan is hashed, part by part, so that the texts need no sort for the join.
    out = keyed.join(plan.hint("shuffle_hash"), keyed[id_col].eqNullSafe(plan[pid]) & (keyed[own] == plan[text]))
    n = partitions or int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return out.repartitionByRange(n, time, pid).sortWithinPartitions(time, pid).select(*docs.columns)


def op1_mixing(spark, sf_dir: str) -> DataFrame:
    plan = mix_plan(load(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "position")
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return plan.repartitionByRange(n, "position", "doc_id").sortWithinPartitions("position", "doc_id")


OP1_SQL = r"""
WITH d AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         md5(coalesce(doc_id::VARCHAR, 'null')) AS k FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
r AS (SELECT *, row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1 AS i FROM s),
w AS (SELECT *, CASE i % 3 WHEN 0 THEN 3.0::DOUBLE WHEN 1 THEN 1.0::DOUBLE ELSE 2.0::DOUBLE END AS m,
             CASE i % 2 WHEN 0 THEN 1.5::DOUBLE ELSE 0.5::DOUBLE END AS a FROM r),
f AS (SELECT *, m * a AS first, m * (2.0::DOUBLE - a) AS last, sum(source_size) OVER () AS total,
             coalesce(sum(source_size) OVER (ORDER BY source_size / m, i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
             sum(m) OVER (ORDER BY source_size / m, i ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS rest FROM w),
l AS (SELECT *, (1.5::DOUBLE * total - 2.0::DOUBLE * before) / rest AS level FROM f),
t AS (SELECT source, source_size, first, last,
             least(2.0::DOUBLE * source_size, coalesce(max(CASE WHEN level * m <= 2.0::DOUBLE * source_size THEN level END) OVER () * m, 2.0::DOUBLE * source_size)) AS target FROM l),
o AS (SELECT d.doc_id, d.size, t.source_size, t.target, t.first, t.last,
             coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY (('0x' || d.k[1:8])::BIGINT) % 4096, d.k, d.doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before,
             round(t.target)::BIGINT AS want
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source),
p AS (SELECT *, CASE WHEN source_size > 0 THEN want // greatest(source_size, 1) ELSE 0 END AS whole,
             CASE WHEN target > 0 THEN least(1.0::DOUBLE, before / target) ELSE 1.0::DOUBLE END * ((first + last) / 2) AS need FROM o)
SELECT doc_id, size, source_size, target,
       (whole * size + greatest(0, least(size, want - whole * source_size - before)))::BIGINT AS taken,
       2 * need / (first + sqrt(greatest(0.0::DOUBLE, first * first + 2 * (last - first) * need))) AS position
FROM p
"""
