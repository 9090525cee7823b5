"""Toxicity by multiple-instance learning.

A document is a bag of sentences. A sentence's score is a logistic function of
the hashed words in it; the document's score is the noisy-or of its sentences,
1 - prod(1 - p). The weights are learned from document labels alone, through
the noisy-or, so the gradient goes to the sentences that explain the label, and
the trained model points at the offending sentences.

Training uses a bounded sample of labelled rows (``max_docs``, all toxic and
clean rows in the order of a hash); every document is scored whole.

Defined cases: null and empty texts have one empty sentence; words longer than
any buffer are hashed whole; repeated rows are scored alike; without any
toxic row in the sample every score is 0; a labelled text that doesn't fit in
what is left of the sample's bytes is passed over; an empty table gives an
empty table.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .common import load

def sentences(raw: np.ndarray, offsets: np.ndarray):
    """(feature of each word, sentence of each word, row of each sentence, sentence bounds).

    A sentence ends at . ! ? or a line end; every row has at least one sentence.
    Punctuation at a word's edges is not part of its feature.
    """
    n = len(offsets) - 1
    low = raw.copy()
    edge = np.isin(low, np.frombuffer(b".,!?;:()\"'[]{}<>", np.uint8))
    low[edge] = 0x20
    start, _, h = K.words(low, offsets)
    ends = np.flatnonzero(np.isin(raw, np.frombuffer(b".!?\n", np.uint8))) + 1
    bounds = np.unique(np.concatenate([offsets[:-1], ends[ends < len(raw)]]))
    s = np.searchsorted(bounds, start, "right") - 1 if len(bounds) else start
    full = np.unique(s)
    # Empty sentences are left out, but for rows without any word.
    row = np.searchsorted(offsets, bounds[full], "right") - 1 if len(full) else full
    has = np.zeros(n, bool)
    has[row] = True
    compact = np.searchsorted(full, s)
    rows = np.concatenate([row, np.flatnonzero(~has)])
    to = np.append(bounds[1:], len(raw))
    spans = np.concatenate([np.stack([bounds[full], to[full]], 1), np.stack([offsets[:-1][~has], offsets[:-1][~has]], 1)]) if len(full) else np.stack([offsets[:-1][~has], offsets[:-1][~has]], 1)
    return h, compact, rows, spans


@dataclass(frozen=True)
class ToxicityModel:
    """``keys`` are the sorted 64-bit hashes of the words that have a weight."""

    keys: np.ndarray
    weights: np.ndarray
    bias: float

    def sentence_scores(self, feature: np.ndarray, sentence: np.ndarray, n: int) -> np.ndarray:
        if self.bias == -np.inf:
            return np.zeros(n)
        z = np.full(n, self.bias)
        if len(self.keys):
            at = np.minimum(np.searchsorted(self.keys, feature), len(self.keys) - 1)
            hit = np.flatnonzero(self.keys[at] == feature)
            z += np.bincount(sentence[hit], self.weights[at[hit]], n)
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))

    def scores(self, raw: np.ndarray, offsets: np.ndarray):
        """(score of each row, score of each sentence, row of each sentence, spans)."""
        f, s, rows, spans = sentences(raw, offsets)
        p = self.sentence_scores(f, s, len(rows))
        calm = np.bincount(rows, np.log1p(-np.minimum(p, 1 - 1e-12)), len(offsets) - 1)
        return -np.expm1(calm), p, rows, spans


#: The model of a sample without toxic rows: every score is 0.
NEVER = ToxicityModel(np.zeros(0, np.uint64), np.zeros(0), float("-inf"))


def fit(texts: pa.Array, labels: np.ndarray, steps: int = 500, rate: float = 0.15, decay: float = 1e-4, evidence: float = 20.0, heavier: float = 1.0) -> ToxicityModel:
    """Full-batch Adam on the noisy-or log-likelihood.

    Words whose document counts tell toxic from clean documents with a
    likelihood-ratio statistic below ``evidence`` have no weight: with far more
    words than labels, they would only memorise the sample.
    """
    if not np.any(labels):
        return NEVER
    raw, offsets = K.buffers(texts)
    parts, n = [], 0
    for at, _, r, o in K.pieces(raw, offsets):
        f, s, rows, _ = sentences(r, o)
        parts.append((f, (s + n).astype(np.int32), (rows + at).astype(np.int32)))
        n += len(rows)
    f, s, rows = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, np.int32))
    del parts
    d, y = len(offsets) - 1, np.asarray(labels, float)
    keys, f = np.unique(f, return_inverse=True)
    f = f.astype(np.int32)
    # Copies of one passage are one piece of evidence: of the same word between the same neighbours, only the first counts.
    around = K.mix64(np.append(f[1:], 0).astype(np.uint64) << np.uint64(32) | np.append(0, f[:-1]).astype(np.uint64)) + f.astype(np.uint64) if len(f) else f
    first = np.unique(around, return_index=True)[1]
    pairs = np.unique(rows[s[first]].astype(np.int64) * max(1, len(keys)) + f[first]) if len(f) else np.zeros(0, np.int64)
    keep = _evidence(pairs % max(1, len(keys)), y[pairs // max(1, len(keys))] > 0, len(keys), int(y.sum()), int(d - y.sum())) >= evidence
    use = keep[f]
    f, s, keys = (np.cumsum(keep) - 1)[f[use]], s[use], keys[keep]
    w, b = np.zeros(len(keys)), -6.0
    m1, m2 = np.zeros(len(keys) + 1), np.zeros(len(keys) + 1)
    pos = max(1.0, y.sum())
    weight = np.where(y > 0, heavier, 1.0) / max(1, d)
    for t in range(1, steps + 1):
        z = np.clip(b + np.bincount(s, w[f], len(rows)), -30, 30)
        p = 1 / (1 + np.exp(-z))
        calm = np.bincount(rows, np.log1p(-np.minimum(p, 1 - 1e-12)), d)
        score = np.clip(-np.expm1(calm), 1e-9, 1)
        # d log L / d z of a sentence: -p for a clean document, p (1 - score) / score for a toxic one.
        pull = weight * np.where(y > 0, (1 - score) / score, -1.0)
        g = pull[rows] * p
        grad = np.append(np.bincount(f, g[s], len(keys)) if len(f) else np.zeros(0), g.sum())
        m1, m2 = 0.9 * m1 + 0.1 * grad, 0.99 * m2 + 0.01 * grad**2
        step = rate * (m1 / (1 - 0.9**t)) / (np.sqrt(m2 / (1 - 0.99**t)) + 1e-9)
        w = (w + step[:-1]) * (1 - decay)
        b = min(-2.0, b + step[-1])
    return ToxicityModel(keys, w, float(b))


def _evidence(feature: np.ndarray, toxic: np.ndarray, size: int, n1: int, n0: int) -> np.ndarray:
    """Per feature the likelihood-ratio statistic of its document counts in n1 toxic and n0 clean documents."""
    a = np.bincount(feature[toxic], minlength=size).astype(float)
    b = np.bincount(feature[~toxic], minlength=size).astype(float)
    n = max(1, n1 + n0)

    def term(k, of, share):
        with np.errstate(divide="ignore", invalid="ignore"):
            return np.where(k > 0, k * np.log(k / np.maximum(of * share, 1e-300)), 0)

    p = (a + b) / n
    return 2 * (term(a, n1, p) + term(n1 - a, n1, 1 - p) + term(b, n0, p) + term(n0 - b, n0, 1 - p))


def held_out(id_col: str = "doc_id"):
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit(""))) % 5 == 0


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_docs: int = 4000, max_bytes: int = 24 << 20) -> ToxicityModel:
    """Fit on at most ``max_docs`` labelled rows outside the held-out fold, and texts of at most ``max_bytes`` together.

    The sample is chosen among the labels (narrow) by a hash, half toxic rows as
    far as there are any, before any text is read; its texts are then found by a
    broadcast of at most ``max_docs`` ids.
    """
    known = labels.where(~held_out(id_col) & F.col(label_col).isNotNull() & F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("__id")).agg(F.max(label_col).alias("__y"))
    half = max_docs // 2
    order = [F.xxhash64("__id"), F.col("__id")]
    toxic = known.where("__y = 1").orderBy(*order).limit(half)
    clean = known.where("__y = 0").orderBy(*order).limit(half)
    chosen = F.broadcast(toxic.unionByName(clean))
    d = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    sample = d.join(chosen, d["id"] == chosen["__id"]).select(F.col("__y").cast("double").alias("y"), "text", F.xxhash64("__id").alias("h"), "__id")
    sample = sample.repartition(1).sortWithinPartitions("h", "__id", "text").select("y", "text")

    def run(batches):
        y, texts, size = [], [], 0
        for batch in batches:
            for label, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                more = len(text.as_buffer()) if text.is_valid else 0
                if size + more > max_bytes:
                    continue  # later rows may still fit
                size += more
                y.append(label)
                texts.append(text.as_py())
        m = fit(pa.array(texts, pa.string()), np.array(y, float))
        yield pa.RecordBatch.from_arrays([pa.array(np.append(m.keys.view(np.int64), 0)), pa.array(np.append(m.weights, m.bias)), pa.array(np.append(np.zeros(len(m.keys), bool), True))], ["key", "weight", "bias"])

    # One task holds the bounded sample; only the model's few words come to the driver.
    got = sample.mapInArrow(K.trimmed(run), "key long, weight double, bias boolean").toArrow()
    bias = got["bias"].to_numpy()
    if not bias.any():
        return NEVER
    return ToxicityModel(got["key"].to_numpy()[~bias].view(np.uint64), got["weight"].to_numpy()[~bias], float(got["weight"].to_numpy()[bias][0]))


def scored(docs: DataFrame, model: ToxicityModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and score of every whole text."""
    schema = docs.select(F.col(id_col).alias("doc_id")).schema.add("score", "double")

    def run(batches):
        for batch in batches:
            raw, offsets = K.buffers(batch.column(1))
            found = [model.scores(r, o)[0] for _, _, r, o in K.pieces(raw, offsets)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate(found) if found else np.zeros(0))], ["doc_id", "score"])

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(K.trimmed(run), schema)


def offending_sentences(docs: DataFrame, model: ToxicityModel, at_least: float = 0.5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start, end, score, sentence): byte bounds in the UTF-8 text of the sentences that score high."""
    schema = docs.select(F.col(id_col).alias("doc_id")).schema.add("start", "long").add("end", "long").add("score", "double").add("sentence", "string")

    def run(batches):
        for batch in batches:
            raw, offsets = K.buffers(batch.column(1))
            for a, _, r, o in K.pieces(raw, offsets):
                _, p, rows, spans = model.scores(r, o)
                hit = np.flatnonzero(p >= at_least)
                hit = hit[np.lexsort((spans[hit, 0], rows[hit]))]
                text = [bytes(r[x:y]).decode("utf-8", "replace") for x, y in spans[hit]]
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(rows[hit] + a)), pa.array(spans[hit, 0] - o[rows[hit]]), pa.array(spans[hit, 1] - o[rows[hit]]), pa.array(p[hit]), pa.array(text, pa.string())], ["doc_id", "start", "end", "score", "sentence"])

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(K.trimmed(run), schema)


def clean_documents(docs: DataFrame, model: ToxicityModel, threshold: float = 0.5, text_col: str = "text") -> DataFrame:
    """The rows whose score is below the threshold, with all their columns, in one pass without a shuffle."""
    at = docs.columns.index(text_col)

    def run(batches):
        for batch in batches:
            raw, offsets = K.buffers(batch.column(at))
            found = [model.scores(r, o)[0] for _, _, r, o in K.pieces(raw, offsets)]
            yield batch.filter(pa.array(np.concatenate(found) < threshold if found else np.zeros(0, bool)))

    return docs.mapInArrow(K.trimmed(run), docs.schema)


def op7_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    model = train(docs, load(spark, sf_dir, "labels"))
    out = scored(docs, model)
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
