"""Quality rules: counting rules, then a hashed n-gram likelihood ratio.

Words and word pairs are hashed into ``BUCKETS`` buckets. Two smoothed
multinomials over the buckets are counted, one over the trusted target (labelled
good documents) and one over all documents. A document's score is the sum of
the buckets' log ratios divided by the number of its n-grams; a document is kept
where the score reaches a threshold, the same for every document, without
randomness: the one that best tells the labelled good documents' scores from the
labelled bad ones'. All of it is DataFrame functions.

Defined cases: null and empty texts have no words and fail the base rule; a
document without n-grams scores 0; a bucket that the target never has is
smoothed; without any trusted document every ratio is 0; repeated rows get the
same verdict; an empty table gives an empty table.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import load, written

BUCKETS = 8192
#: Nats per n-gram below which a document is unlike the trusted target, where no trusted document passes the base rule.
THRESHOLD = -0.1
#: The share of trusted documents that may be lost where none is labelled bad; the bins of scores, in nats, and their bound.
LOST, BIN, LIMIT = 0.001, 0.001, 8.0
SYMBOLS = "#*$%&|<>"
SPACES = " \t\n\x0b\x0c\r"


def _words(text: Column) -> Column:
    return F.array_remove(F.split(text, r"[\x20\x09-\x0D]+"), "")


def _hashes(words: Column) -> Column:
    return F.transform(words, lambda w: F.xxhash64(w))


# Lambdas below never name a column: the optimizer may put the column's expression in its
# place, which would then run for every element.


def _shifted(items: Column, by: int, width: int) -> Column:
    """The items at place ``by`` of every window of ``width``."""
    return F.slice(items, by + 1, F.greatest(F.size(items) - (width - 1), F.lit(0)))


def _grams(hashes: Column) -> Column:
    """The hash of every word and of every pair of neighbouring words."""
    return F.concat(hashes, F.zip_with(_shifted(hashes, 0, 2), _shifted(hashes, 1, 2), lambda a, b: F.xxhash64(a, b)))


def _bucket(gram: Column) -> Column:
    return F.pmod(gram, F.lit(BUCKETS)).cast("int")


def _windows(hashes: Column) -> Column:
    """The hash of every 3-word window."""
    pairs = F.zip_with(_shifted(hashes, 0, 3), _shifted(hashes, 1, 3), lambda a, b: F.xxhash64(a, b))
    return F.zip_with(pairs, _shifted(hashes, 2, 3), lambda h, c: F.xxhash64(h, c))


def base_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, the words' hashes and the counting rules.

    For the words in repeated 3-word windows, the windows' hashes are sorted with
    their places; equal neighbours are repeated; their places, sorted, cover up
    to three words each. So no text is compared with itself window by window.
    """
    d = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    d = d.withColumn("words", _words(F.col("text")))
    d = d.withColumn("hashes", _hashes(F.col("words")))
    d = d.withColumn("__h", _windows(F.col("hashes")))
    # Most texts repeat no window; only the others pay for sorting the places.
    d = d.withColumn("__twice", F.size("__h") > F.size(F.array_distinct("__h")))
    placed = F.sort_array(F.transform("__h", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    d = d.withColumn("__placed", F.when(F.col("__twice"), placed))
    same = F.zip_with(_shifted(F.col("__placed"), 0, 2), _shifted(F.col("__placed"), 1, 2), lambda a, b: F.when(a["h"] == b["h"], F.array(a["i"], b["i"])))
    d = d.withColumn("__at", F.sort_array(F.array_distinct(F.flatten(F.filter(same, lambda x: x.isNotNull())))))
    covered = F.aggregate("__at", F.struct(F.lit(0).cast("long").alias("n"), F.lit(-3).alias("last")), lambda a, i: F.struct((a["n"] + F.least(F.lit(3), i - a["last"])).cast("long").alias("n"), i.cast("int").alias("last")))["n"]
    lines = F.filter(F.split("text", "\n"), lambda x: F.length(F.translate(x, SPACES, "")) > 0)
    return d.select(
        "doc_id",
        "hashes",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.translate("text", SPACES, "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size(lines) - F.size(F.array_distinct(lines))).cast("long").alias("n_dup_lines"),
        F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
    )


def _bucket_counts(docs: DataFrame, text_col: str) -> dict[int, int]:
    """How often each bucket's n-grams occur; what comes to the driver is one row for each of ``BUCKETS`` buckets."""
    hashed = docs.select(_words(F.coalesce(F.col(text_col), F.lit(""))).alias("__w")).select(_hashes(F.col("__w")).alias("__h"))
    grams = hashed.select(F.explode(_grams(F.col("__h"))).alias("g"))
    return {r["b"]: r["n"] for r in grams.groupBy(_bucket(F.col("g")).alias("b")).agg(F.count("*").alias("n")).collect()}


def _labelled(df: DataFrame, ids: DataFrame, of: str, id_col: str) -> DataFrame:
    """The rows of ``df`` whose ``of`` is among ``ids``, however many: both sides are dealt by id, the narrow one is hashed."""
    good = ids.select(F.col(id_col).alias("__id")).where(F.col("__id").isNotNull()).distinct().hint("shuffle_hash")
    return df.join(good, df[of] == good["__id"], "left_semi")


def log_ratios(docs: DataFrame, trusted: DataFrame, id_col: str = "doc_id", text_col: str = "text", smoothing: float = 1.0) -> list[float]:
    """log target - log raw per bucket: raw counts over all documents, target counts over all trusted ones.

    Neither side of the join with the trusted ids is broadcast, so their number
    is not bounded; the texts are shuffled once for it.
    """
    target = _bucket_counts(_labelled(docs.select(id_col, text_col), trusted, id_col, id_col), text_col)
    if not target:
        return [0.0] * BUCKETS
    raw = _bucket_counts(docs, text_col)
    p = [smoothing + target.get(i, 0) for i in range(BUCKETS)]
    q = [smoothing + raw.get(i, 0) for i in range(BUCKETS)]
    a, b = math.log(sum(p)), math.log(sum(q))
    return [math.log(x) - a - math.log(y) + b for x, y in zip(p, q, strict=True)]


def scored(docs: DataFrame, ratios: list[float], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The counting rules, ``base_failed`` and the score: narrow rows, without texts."""
    table = F.split(F.lit(",".join(repr(round(x, 6)) for x in ratios)), ",").cast("array<double>")
    d = base_counts(docs, id_col, text_col)
    total = F.aggregate(_grams(F.col("hashes")), F.lit(0.0), lambda a, g: a + F.get(table, _bucket(g)))
    d = d.withColumn("score", F.when(F.col("n_words") > 0, total / (2 * F.col("n_words") - 1)).otherwise(0.0))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return d.withColumn("base_failed", failed).drop("hashes")


def learned_threshold(rows: DataFrame, labels: DataFrame, id_col: str = "doc_id", label_col: str = "quality") -> float:
    """Where trusted documents that are lost and labelled bad ones that are kept, each as a share of their class, are fewest.

    Of equally good places it is the middle. Only documents that pass the base
    rule count. Scores are counted in bins of ``BIN``, so it is the same on every
    run and at most one row for each bin and class comes to the driver. Without
    bad documents, at most the share ``LOST`` of the trusted ones lies below.
    """
    known = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull()).groupBy(F.col(id_col).alias("__id")).agg(F.max(F.col(label_col) == 1).alias("good")).hint("shuffle_hash")
    of = rows.where(~F.col("base_failed")).join(known, F.col("doc_id") == F.col("__id"))
    found = of.groupBy("good", F.floor(F.greatest(F.lit(-LIMIT), F.least(F.lit(LIMIT), F.col("score"))) / BIN).cast("long").alias("b")).agg(F.count("*").alias("n")).collect()
    good, bad = ({r["b"]: r["n"] for r in found if r["good"] == g} for g in (True, False))
    if not good:
        return THRESHOLD
    n, m = sum(good.values()), sum(bad.values())
    edges = range(min([*good, *bad]), max([*good, *bad]) + 2)
    lost, kept, errors = 0, m, []
    for e in edges:  # the threshold is the lower edge of bin e
        errors.append(lost * m + kept * n if m else int(lost > math.floor(LOST * n)))
        lost, kept = lost + good.get(e, 0), kept - bad.get(e, 0)
    best = [e for e, x in zip(edges, errors, strict=True) if x == min(errors)]
    return round(BIN * (best[len(best) // 2] if m else best[-1]), 9)


def with_kept(rows: DataFrame, threshold: float) -> DataFrame:
    return rows.withColumn("kept", ~F.col("base_failed") & (F.col("score") >= threshold))


def judged(docs: DataFrame, ratios: list[float], threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The counting rules, ``base_failed``, the score and ``kept``."""
    return with_kept(scored(docs, ratios, id_col, text_col), threshold)


def op8_quality_rules(spark, sf_dir: str) -> DataFrame:
    docs, labels = load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels")
    # The threshold needs the scores first; as a table, texts are scored once.
    rows = written(scored(docs, log_ratios(docs, labels.where("quality = 1"))), "op8")
    return with_kept(rows, learned_threshold(rows, labels))
