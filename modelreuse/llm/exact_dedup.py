"""Exact deduplication by content-defined chunk recipes.

Every text is cut at content-defined boundaries (a sentence or line end at
least ``smallest`` characters after the last cut, at most ``largest``), so a
text is the concatenation of its chunks. Chunks are deduplicated once, over
their bytes: two different chunks with one digest get different identifiers.
Texts are equal just when their ordered identifier lists are. The long texts
move at most once, as distinct chunks; all later work is on identifiers.

Defined cases: null text counts as empty; an empty text has an empty recipe,
and all empty texts are one group; rows with the same doc_id and text are one
group, in which exactly one row stays; a null doc_id is smaller than any other;
an empty table gives an empty table. Columns beyond id and text are ignored
here and kept by ``deduplicated``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import dropped, fresh, load, meeting, written


def _pattern(smallest: int, largest: int) -> str:
    return rf"(?s).{{{smallest},{largest}}}?(?:[.!?]\x20|\n)|.{{1,{largest}}}"


def chunk_recipes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", smallest: int = 1024, largest: int = 8192, digest_bytes: int = 16) -> DataFrame:
    """(row, doc_id, text_sha256, recipe): recipe is the list of chunk digests in order.

    ``digest_bytes`` can be lowered to provoke equal digests of different chunks.
    """
    spark = docs.sparkSession
    base = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    chunks = F.regexp_extract_all("text", F.lit(_pattern(smallest, largest)), F.lit(0))
    digest = lambda c: F.substring(F.unhex(F.md5(c)), 1, digest_bytes)
    recipes = written(base.select(F.monotonically_increasing_id().alias("row"), "doc_id", F.sha2("text", 256).alias("text_sha256"), F.transform(chunks, digest).alias("recipe")), "recipes")

    store = base.select(F.explode(chunks).alias("chunk")).select(digest(F.col("chunk")).alias("digest"), "chunk").distinct()
    clashes = written(store.groupBy("digest").agg(F.count("*").alias("n")).where("n > 1"), "clashes")
    verified = clashes.isEmpty()
    dropped(clashes)
    if verified:  # every digest stands for one content: digests are verified identifiers
        return recipes
    # Different chunks under one digest: the identifier is the digest with the chunk's own content hash and length.
    wide = lambda c: F.concat(digest(c), F.unhex(F.sha2(c, 256)), F.encode(F.length(c).cast("string"), "UTF-8"))
    exact = base.select(F.monotonically_increasing_id().alias("row"), "doc_id", F.sha2("text", 256).alias("text_sha256"), F.transform(chunks, wide).alias("recipe"))
    dropped(recipes)
    return written(exact, "recipes")


def duplicate_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256, row."""
    return grouped(chunk_recipes(docs, id_col, text_col, **options))


def grouped(recipes: DataFrame) -> DataFrame:
    """The same from the table of recipes: equal lists are one group."""
    groups = (
        recipes.groupBy("recipe")
        .agg(F.max(F.struct("doc_id", (-F.col("row")).alias("neg"))).alias("last"), F.count("*").alias("group_size"))
        .where("group_size > 1")
        .select(F.xxhash64("recipe").alias("__h"), F.col("recipe").alias("__recipe"), F.col("last.doc_id").alias("__keep"), (-F.col("last.neg")).alias("__row"), "group_size")
    )
    # The join's key has the list and its hash, so both sides are dealt anew and a hot list can be split.
    r = recipes.withColumn("h", F.xxhash64("recipe"))
    joined = r.join(groups, (r["h"] == groups["__h"]) & (r["recipe"] == groups["__recipe"]), "left")
    alone = F.col("group_size").isNull()
    return joined.select(
        "doc_id",
        F.when(alone, F.col("doc_id")).otherwise(F.col("__keep")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"),
        (alone | (F.col("row") == F.col("__row"))).alias("kept"),
        "text_sha256",
        "row",
    )


def deduplicated(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The documents that stay, with all their columns.

    Only identifiers of the rows to drop meet the documents, and only documents
    that may have one of them move for it. A text's rows that share even the
    doc_id are told apart by a count and reduced in their own branch.
    """
    recipes = chunk_recipes(docs, id_col, text_col, **options)
    drop = grouped(recipes).where("not kept").select(F.col("doc_id").alias("__id"), "keep_id", "text_sha256").groupBy("__id", "text_sha256").agg(F.bool_or(F.col("__id").eqNullSafe(F.col("keep_id"))).alias("__twin")).withColumnRenamed("text_sha256", "__sha")
    drop = written(drop, "dropped")
    dropped(recipes)
    (own,) = fresh(docs.columns, "__own")
    apart = meeting(docs, docs[id_col], drop, drop["__id"], may=False)
    keyed = meeting(docs, docs[id_col], drop, drop["__id"]).withColumn(own, F.sha2(F.coalesce(F.col(text_col), F.lit("")), 256))
    here = keyed[id_col].eqNullSafe(drop["__id"]) & (keyed[own] == drop["__sha"])
    whole = keyed.join(drop.where("not __twin"), here, "left_anti")
    twins = drop.where("__twin")
    if twins.isEmpty():
        return apart.unionByName(whole.drop(own))
    rest = whole.join(twins, here, "left_anti")
    single = whole.join(twins, here, "left_semi").dropDuplicates([id_col, own])
    return apart.unionByName(rest.unionByName(single).drop(own))


def op2_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return duplicate_groups(load(spark, sf_dir, "documents")).drop("row")


OP2_SQL = """
SELECT doc_id,
       max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
       count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents
"""
