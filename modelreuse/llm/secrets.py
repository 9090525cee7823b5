"""Secret scans: patterns, then character Markov models of random strings and identifiers.

Three base patterns find assignments, access keys and long hex runs. The method
adds tokens that look random: two first-order character models, one of random
strings and one of ordinary identifiers, are counted from labelled samples; a
token's score is the log-likelihood ratio of its characters per character,
whatever its length and characters. All of it, training included, is DataFrame functions; the driver holds the two
models' counts, whose size is fixed by the alphabet.

Positions are code points, end exclusive. A token that overlaps a base span
isn't added again.

Defined cases: null and empty texts have no spans and the hash of no spans;
without labelled samples of one kind its model is uniform; repeated rows get
the same spans; an empty table gives an empty table.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import load

# The base patterns, in the order in which kinds sort.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
KINDS = ("assign", "access", "hex", "random")
#: Tokens that the models look at: whole runs of 16 characters or more, however long.
TOKEN = r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{16,}+"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"
THRESHOLD = 0.6

# Ordinary parts of names, from which labelled identifiers are made.
NAME_PARTS = (
    "user name account value index count total order customer region nation supplier date time start end first last "
    "number item list table column row key map set get put add remove update create delete read write open close file "
    "path config option default filter select group join sort limit offset schema format version build release server "
    "client request response handler manager service factory builder test data model train score label feature vector"
).split()

# Common words, beginnings and endings of prose in four languages, of which ordinary long words are made.
PROSE_PARTS = (
    "the and that this with which from have were been their would there about other into only time some could these than over after also "
    "tion ing ment ness able ible ful less ous ive ance ence ity ship ward wise inter trans under counter electro photo graph logy psych rhythm whole through "
    "der die das und ein eine nicht sich auch nach wird bei noch wie aber zur schon wenn durch gegen zwischen heit keit ung lich schaft isch chen pf tz sch "
    "schiff fahrt kraft werk recht stadt ver ent be ge zu von mit auf aus "
    "les des une que pour dans qui par plus avec sur pas sont mais comme tout elle nous vous leur aux eux elles ou au ment eau oir ais ait ent ique tre "
    "los las una por con para como pero sus este entre cuando muy sin sobre ser tiene hasta donde desde todo ado ido ando cion dad mente ente ia os as es"
).split()
#: What lines and fillings are made of: one character again and again, or two in turn.
RULES = [*"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-", *(a + b for a in "+/_=-" for b in "+/_=-" if a != b)]


def labelled_samples(spark: SparkSession, n: int = 4000, seed: int = 7) -> DataFrame:
    """(text, random): random strings (base64, hex, letters and digits) and ordinary ones.

    Ordinary are n identifiers (snake, camel, kebab, with numbers), 2 n long words
    of prose and names without a number in lower, upper and title case, some long
    numbers, and lines of one or two characters.
    """
    r = spark.range(n).select(F.sha2(F.concat(F.lit(f"{seed}:"), F.col("id").cast("string")), 512).alias("h"), "id")
    b64 = F.base64(F.unhex("h"))
    size = (F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(33)) + 16).cast("int")
    secret = F.when(F.col("id") % 3 == 0, F.substr(F.col("h"), F.lit(1), size)).when(F.col("id") % 3 == 1, F.substr(b64, F.lit(1), size)).otherwise(F.substr(F.regexp_replace(b64, "[+/=]", ""), F.lit(1), size))
    parts = F.array(*[F.lit(x) for x in NAME_PARTS])
    part = lambda k: F.element_at(parts, (F.pmod(F.xxhash64("id", F.lit(seed), F.lit(k)), F.lit(len(NAME_PARTS))) + 1).cast("int"))
    number = F.pmod(F.xxhash64("id", F.lit(seed), F.lit("n")), F.lit(3000)).cast("string")
    words = [part(k) for k in range(4)]
    kind = F.col("id") % 4
    name = (
        F.when(kind == 0, F.concat_ws("_", *words, number))
        .when(kind == 1, F.concat(words[0], *[F.initcap(w) for w in words[1:]], number))
        .when(kind == 2, F.concat_ws("-", *words, number))
        .otherwise(F.concat_ws("/", words[0], number, *words[1:]))
    )
    prose = F.array(*[F.lit(x) for x in (*PROSE_PARTS, *NAME_PARTS)])
    pick = lambda k: F.element_at(prose, (F.pmod(F.xxhash64("id", F.lit(seed), F.lit(f"prose {k}")), F.lit(len(PROSE_PARTS) + len(NAME_PARTS))) + 1).cast("int"))
    several = [pick(k) for k in range(5)]
    style = F.col("id") % 8
    word = (
        F.when(style < 3, F.concat(*several))
        .when(style == 3, F.initcap(F.concat(*several)))
        .when(style == 4, F.upper(F.concat(*several)))
        .when(style == 5, F.upper(F.concat_ws("_", *several[:4])))
        .when(style == 6, F.concat_ws("-", *several[:4]))
        .otherwise(F.concat(*[F.initcap(w) for w in several]))
    )
    digits = F.substr(F.conv(F.substr(F.sha2(F.concat(F.lit(f"{seed}:number:"), F.col("id").cast("string")), 256), F.lit(1), F.lit(15)), 16, 10), F.lit(2), F.lit(16))
    rule = F.element_at(F.array(*[F.lit(x) for x in RULES]), (F.col("id") % len(RULES) + 1).cast("int"))
    known = lambda df, text, random: df.select(text.alias("text"), F.lit(random).alias("random"))
    out = known(r, secret, True).unionByName(known(r.where("id % 3 = 0"), F.upper(secret), True))
    out = out.unionByName(known(spark.range(n), name, False)).unionByName(known(spark.range(2 * n), word, False)).unionByName(known(spark.range(n // 10), digits, False))
    return out.unionByName(known(spark.range(len(RULES) * max(1, 3 * n // 1000)), F.repeat(rule, F.lit(48)), False))


def _codes(text: Column) -> Column:
    """Places of the characters in the alphabet, from 1; 0 for others."""
    return F.transform(F.split(text, ""), lambda c: F.when(c == "", F.lit(0)).otherwise(F.instr(F.lit(ALPHABET), c)))


def _pairs(text: Column) -> Column:
    """A transition's place in the table: previous character (0 at the start) times the alphabet plus the next."""
    m = len(ALPHABET) + 1
    codes = _codes(text)
    return F.zip_with(F.slice(F.concat(F.array(F.lit(0)), codes), 1, F.size(codes)), codes, lambda a, b: (a * m + b).cast("int"))


def log_ratio_table(samples: DataFrame, smoothing: float = 0.5) -> list[float]:
    """log P(next | previous, random) - log P(next | previous, identifier) for each transition."""
    m = len(ALPHABET) + 1
    counts = {True: [smoothing] * (m * m), False: [smoothing] * (m * m)}
    for r in samples.select("random", F.explode(_pairs(F.col("text"))).alias("p")).groupBy("random", "p").count().collect():
        counts[r["random"]][r["p"]] += r["count"]
    out = []
    for a in range(m):
        one, two = counts[True][a * m : a * m + m], counts[False][a * m : a * m + m]
        s, t = math.log(sum(one)), math.log(sum(two))
        out += [math.log(x) - s - math.log(y) + t for x, y in zip(one, two, strict=True)]
    return out


def _found(text: Column, pattern: str) -> Column:
    """(start, match) of every match: matches, and the lengths of what lies between them."""
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    between = F.split(text, pattern, -1)
    steps = F.zip_with(F.slice(between, 1, F.size(matches)), matches, lambda b, m: F.struct(F.length(b).alias("gap"), m.alias("match")))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,match:string>>").alias("out"))
    # Appending costs the matches so far: there are few of them in a text.
    return F.aggregate(
        steps,
        start,
        lambda a, x: F.struct((a["at"] + x["gap"] + F.length(x["match"])).alias("at"), F.concat(a["out"], F.array(F.struct((a["at"] + x["gap"]).alias("start"), x["match"].alias("match")))).alias("out")),
        lambda a: a["out"],
    )


def _spans(found: Column, order: int) -> Column:
    return F.transform(found, lambda x: F.struct(x["start"].alias("start"), F.lit(order).alias("kind"), (x["start"] + F.length(x["match"])).alias("end")))


def scanned(docs: DataFrame, ratios: list[float], threshold: float = THRESHOLD, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, base (array of start, kind, end), added (likewise)."""
    d = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    d = d.withColumn("__assign", F.when(F.col("text").rlike(r"[:=]"), _found(F.col("text"), ASSIGN)))
    d = d.withColumn("__access", F.when(F.contains("text", F.lit("AKIA")), _found(F.col("text"), ACCESS)))
    d = d.withColumn("__hex", _found(F.col("text"), HEX)).withColumn("__token", _found(F.col("text"), TOKEN))
    long_value = F.filter("__assign", lambda x: F.length(F.regexp_extract(x["match"], ASSIGN, 2)) >= 6)
    table = F.split(F.lit(",".join(repr(round(x, 6)) for x in ratios)), ",").cast("array<double>")
    score = lambda t: F.aggregate(_pairs(t), F.lit(0.0), lambda a, p: a + F.get(table, p)) / F.length(t)
    random = F.filter("__token", lambda x: score(x["match"]) >= threshold)
    none = F.array().cast("array<struct<start:int,kind:int,end:int>>")
    d = d.select(
        "doc_id",
        F.sort_array(F.concat(F.coalesce(_spans(long_value, 0), none), F.coalesce(_spans(F.col("__access"), 1), none), F.coalesce(_spans(F.col("__hex"), 2), none))).alias("base"),
        F.coalesce(_spans(random, 3), none).alias("__random"),
    )
    # Both lists are short, so each token is held against each base span.
    return d.withColumn("added", F.filter("__random", lambda t: ~F.exists(F.col("base"), lambda b: (b["start"] < t["end"]) & (t["start"] < b["end"])))).drop("__random")


def _listed(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["kind"]), x["start"].cast("string"), x["end"].cast("string"))), ",")


def op6_secret_scans(spark, sf_dir: str) -> DataFrame:
    d = scanned(load(spark, sf_dir, "documents"), log_ratio_table(labelled_samples(spark)))
    n = lambda k: F.size(F.filter("base", lambda x: x["kind"] == k)).cast("long")
    return d.select("doc_id", n(0).alias("n_assign"), n(1).alias("n_access"), n(2).alias("n_hex"), F.sha2(_listed(F.col("base")), 256).alias("base_sha256"), _listed(F.sort_array(F.concat("base", "added"))).alias("spans"))
