"""Operators against plain Python versions of their methods, on whole small tables."""

import hashlib
import math
import re
import struct
import zlib
from bisect import bisect_right
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from modelreuse.llm import chat, exact_dedup, jaccard, mixing, packing, quality, secrets, sharding, textkernel, toxicity, warc
from modelreuse.llm.common import fresh, load

from .test_operators import TEXTS, WORD, brute_components, docs, none  # noqa: F401


def signed(x):
    return x - (1 << 64) if x >> 63 else x


def test_names_that_clash(spark):
    taken = ["__id", "__position", "__own", "__xt", "__sha", "__twin", "__y", "root", "sid", "h"]
    rows = [(i, f"some words of text {i // 2} here", f"s{i % 2}", *[i] * len(taken)) for i in range(8)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string, " + ", ".join(f"`{c}` long" for c in taken))
    model = toxicity.train(d, spark.createDataFrame([(i, i % 2) for i in range(8)], "doc_id long, toxic int"))
    for out in (mixing.mixed(d), exact_dedup.deduplicated(d), jaccard.one_of_each(d), toxicity.clean_documents(d, model, 2.0)):
        assert out.columns == d.columns and out.count() >= 4
        assert all(r[c] == r["doc_id"] for r in out.collect() for c in taken)
    assert fresh(["__a", "___A"], "__a", "b") == ["____a", "b"]


def test_packing_is_exact_at_any_length(spark, docs):  # noqa: F811
    long = spark.createDataFrame([(500 + i, "w " * n) for i, n in enumerate((16391, 20001, 16390, 40000))], "doc_id long, text string")
    rows = packing.packed(docs.select("doc_id", "text").unionByName(long), buckets=4).collect()
    sizes = [len(WORD.findall(t or "")) for t in [*TEXTS, "same", "same", None]] + [16391, 20001, 16390, 40000]
    assert sorted(r["n_tokens"] for r in rows) == sorted(sizes)
    x, c = np.unique(sizes, return_counts=True)
    cuts = packing.optimal_boundaries(x, c, 4)
    assert {r["padded"] for r in rows} == set(cuts) and all(r["padded"] == min(u for u in cuts if u >= r["n_tokens"]) for r in rows)
    single = packing.packed(long, buckets=9).collect()
    assert all(r["padded"] == r["n_tokens"] for r in single)


def test_shards_are_the_even_cuts_of_the_smallest_capacity(spark, sf):
    d = load(spark, sf, "documents")
    atoms = defaultdict(int)
    key = lambda t: int(hashlib.sha256((t or "").encode()).hexdigest()[:15], 16)
    for r in d.collect():
        atoms[key(r["text"])] += len((r["text"] or "").encode()) + 8
    keys = sorted(atoms)
    sizes = [atoms[k] for k in keys]
    capacity, _ = sharding.smallest_capacity(sizes, 24)
    cuts = sharding.balanced_cuts(sizes, capacity, 24)
    want = {k: bisect_right(cuts, i) for i, k in enumerate(keys)}
    text = {r["doc_id"]: r["text"] for r in d.collect()}
    load_of = Counter()
    for r in sharding.op3_sharding(spark, sf).collect():
        assert r["shard"] == want[key(text[r["doc_id"]])] and r["text_crc32"] == zlib.crc32((text[r["doc_id"]] or "").encode())
        load_of[r["shard"]] += r["size"]
    assert max(load_of.values()) <= capacity


def base_spans(text):
    out = [(m.start(), 0, m.end()) for m in re.finditer(secrets.ASSIGN, text, re.ASCII) if len(m.group(2)) >= 6]
    out += [(m.start(), 1, m.end()) for m in re.finditer(secrets.ACCESS, text)]
    return sorted(out + [(m.start(), 2, m.end()) for m in re.finditer(secrets.HEX, text)])


def test_secret_spans(spark, sf):
    sf = f"{sf}/../sf0.01"
    ratios = secrets.log_ratio_table(secrets.labelled_samples(spark))
    m = len(secrets.ALPHABET) + 1

    def score(token):
        codes = [secrets.ALPHABET.find(c) + 1 for c in token]
        return sum(ratios[a * m + b] for a, b in zip([0, *codes], codes, strict=False)) / len(token)

    texts = {r["doc_id"]: r["text"] or "" for r in load(spark, sf, "documents").collect()}
    found = 0
    for r in secrets.op6_secret_scans(spark, sf).collect():
        t = texts[r["doc_id"]]
        base = base_spans(t)
        spans = [(x.start(), 3, x.end()) for x in re.finditer(secrets.TOKEN, t) if score(x.group()) >= secrets.THRESHOLD]
        added = [s for s in spans if not any(b[0] < s[2] and s[0] < b[2] for b in base)]
        listed = lambda xs: ",".join(f"{secrets.KINDS[k]}:{a}:{b}" for a, k, b in sorted(xs))
        assert r["spans"] == listed(base + added) and r["base_sha256"] == hashlib.sha256(listed(base).encode()).hexdigest()
        assert (r["n_assign"], r["n_access"], r["n_hex"]) == tuple(sum(b[1] == k for b in base) for k in range(3))
        found += len(base)
    assert found


def test_toxicity_scores(spark, sf):
    d = load(spark, sf, "documents")
    words = "the a of and to in is it der die und le la".split()
    h = lambda w: int(textkernel.words(*textkernel.buffers(pa.array([w])))[2][0])
    keys = np.array([h(w) for w in words], np.uint64)
    order = np.argsort(keys)
    weights = np.linspace(-1, 2, len(words))
    model = toxicity.ToxicityModel(keys[order], weights[order], -4.0)
    value = dict(zip(words, weights, strict=True))
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")

    def score(text):
        bags = [WORD.findall(re.sub(r"""[.,!?;:()"'\[\]{}<>]""", " ", s).translate(lower)) for s in re.split(r"(?<=[.!?\n])", text)]
        z = [-4 + sum(value.get(w, 0.0) for w in b) for b in [b for b in bags if b] or [[]]]
        return 1 - math.prod(1 - 1 / (1 + math.exp(-x)) for x in z)

    texts = {r["doc_id"]: r["text"] or "" for r in d.collect()}
    rows = toxicity.scored(d.unionByName(d.limit(3)), model).collect()
    assert len(rows) == len(texts) + 3
    for r in rows:
        assert r["score"] == pytest.approx(score(texts[r["doc_id"]]), abs=1e-9)


def test_quality_scores(docs):  # noqa: F811
    rng = np.random.default_rng(4)
    ratios = [round(float(x), 6) for x in rng.normal(0, 0.3, quality.BUCKETS)]
    word = lambda w: signed(xxhash.xxh64(w.encode(), seed=42).intdigest())
    pair = lambda a, b: signed(xxhash.xxh64(struct.pack("<q", b), seed=xxhash.xxh64(struct.pack("<q", a), seed=42).intdigest()).intdigest())
    rows = {r["doc_id"]: r for r in quality.judged(docs, ratios, 0.01).where("doc_id is not null").collect()}
    for i, t in enumerate(TEXTS):
        w = [word(x) for x in WORD.findall(t or "")]
        grams = w + [pair(a, b) for a, b in zip(w, w[1:], strict=False)]
        want = sum(ratios[g % quality.BUCKETS] for g in grams) / len(grams) if grams else 0.0
        assert rows[i]["score"] == pytest.approx(want, abs=1e-9)
        assert rows[i]["n_symbols"] == sum(c in quality.SYMBOLS for c in t or "")
        assert rows[i]["kept"] == (not rows[i]["base_failed"] and want >= 0.01)


def test_warc_repeats_roll_and_cut(spark, tmp_path):
    same = [(1, "http://a", "x" * 3000)] * 5 + [(1, "http://b", "x" * 3000), (0, None, None)]
    pages = spark.createDataFrame(same, "page_id long, url string, html string").withColumn("payload", F.lit("clash")).withColumn("place", F.lit(1))
    rows = warc.page_records(pages).collect()
    assert sorted(r["warc_type"] for r in rows) == ["response"] * 2 + ["revisit"] * 5 and {r["refers_to"] for r in rows if r["warc_type"] == "revisit"} == {"1"}
    path = f"file://{tmp_path}/w"
    big = spark.range(40).select(F.col("id").alias("page_id"), F.concat(F.lit("http://u/"), F.repeat(F.lit("v"), 9000)).alias("url"), F.sha2(F.col("id").cast("string"), 512).alias("html")).coalesce(1)
    warc.register(spark)
    warc.page_records(big).write.format("warc").mode("append").option("path", path).option("rollBytes", "2000").save()
    files = sorted(p.name for p in (tmp_path / "w").iterdir())
    assert len(files) > 1 and not any("temporary" in f for f in files)
    assert sorted(int(r["record_id"]) for r in warc.read_archives(spark, path).collect()) == list(range(40))
    first = tmp_path / "w" / files[0]
    first.write_bytes(first.read_bytes()[:-9])
    with pytest.raises(Exception, match="cut short or corrupt"):
        warc.read_archives(spark, path).collect()
    (tmp_path / "p").mkdir()
    row = {"record_id": "1", "warc_type": "response", "target_uri": "u", "refers_to": None, "payload_digest": "D", "payload_length": 3, "payload": b"abc"}
    (tmp_path / "p" / "a.warc").write_bytes(warc.record_bytes(row)[:-8])
    with pytest.raises(Exception, match="cut short or corrupt"):
        warc.read_archives(spark, f"file://{tmp_path}/p").collect()


def test_chat_edges(spark):
    j = spark.createDataFrame([(1, '{"messages":[]}'), (2, '{"prompt":"p","response":null}'), (3, '{"messages":[{"role":"user","content":"a","extra":1}]}'), (4, '{"messages":[{"role":"user","content":"a"}]}'), (4, '{"messages":[{"role":"user","content":"a"}]}')], "prompt long, j string")
    rows = chat.canonical_json(j, "j", ["prompt"]).collect()
    got = sorted((r["prompt"], [tuple(t) for t in r["turns"]]) for r in rows)
    assert got == [(1, []), (2, [("user", "p"), ("assistant", None)]), (3, []), (4, [("user", "a")]), (4, [("user", "a")])]
    layout = {r["prompt"]: r["layout"] for r in rows}
    assert layout[1] == layout[4] != layout[3]
    empty = chat.canonical_json(j.where("false"), "j", ["prompt"])
    assert empty.count() == 0


def test_pipeline_stages_take_effect(spark, sf, docs, none):  # noqa: F811
    table = load(spark, sf, "documents")
    stage = dict(corpus_pipeline.STAGES)
    shape = table.columns
    odd = docs.select("doc_id", "text", "lang", "source", "n_chars")
    for d in (table, odd.unionByName(odd)):
        texts = [(r["doc_id"], r["text"]) for r in d.collect()]
        calm = stage["toxicity"](spark, d, sf)
        model = toxicity.train(d, load(spark, sf, "labels"))
        gone = sum(r["score"] >= 0.5 for r in toxicity.scored(d, model).collect())
        assert calm.columns == shape and calm.count() == len(texts) - gone
        once = stage["exact_dedup"](spark, d, sf)
        left = Counter(r["text"] or "" for r in once.collect())
        assert once.columns == shape and left == Counter({t or "" for _, t in texts})
        near = stage["near_dedup"](spark, once, sf)
        rows = [(r["doc_id"], r["text"]) for r in once.collect()]
        want = sorted(-1 if n else i for n, i, _, c in brute_components(rows, 5, 80) if n or i == c)
        assert near.columns == shape and sorted(-1 if r["doc_id"] is None else r["doc_id"] for r in near.collect()) == want
        mix = stage["mixing"](spark, near, sf)
        assert mix.columns == shape and {r["doc_id"] for r in mix.collect()} <= {r["doc_id"] for r in near.collect()}
        packed = stage["packing"](spark, mix, sf)
        assert packed.count() == mix.count()
    for f in stage.values():
        assert f(spark, odd.where("false"), sf).count() == 0
