"""What moves and what stays on disk: wide rows that meet nothing stay where they are, and tables go once they are used up."""

import os
import random

import pytest

from modelreuse.llm import common, exact_dedup, jaccard
from modelreuse.llm.common import meeting, scratch_dir

from .test_operators import docs, none  # noqa: F401


def nodes_of(plan):
    name = plan.getClass().getSimpleName()
    if name == "AdaptiveSparkPlanExec":
        yield from nodes_of(plan.executedPlan())
    elif name.endswith("QueryStageExec"):
        yield from nodes_of(plan.plan())
    else:
        yield plan
        for i in range(plan.children().size()):
            yield from nodes_of(plan.children().apply(i))


def moved(df, column):
    """Rows that exchanges with ``column`` have written once ``df`` was collected."""
    n = 0
    for p in nodes_of(df._jdf.queryExecution().executedPlan()):
        if p.getClass().getSimpleName() == "ShuffleExchangeExec" and any(p.output().apply(i).name() == column for i in range(p.output().size())):
            n += p.metrics().apply("shuffleRecordsWritten").value()
    return n


@pytest.fixture
def unbroadcast(spark):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    yield
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


@pytest.mark.parametrize("keep", [exact_dedup.deduplicated, jaccard.one_of_each])
def test_texts_that_stay_do_not_move(spark, keep, unbroadcast):
    rows = [(i, " ".join(f"w{i}x{j}" for j in range(30))) for i in range(200)] + [(500 + i, " ".join(f"w{i}x{j}" for j in range(30))) for i in range(5)]
    d = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    left = keep(d.localCheckpoint())
    assert len({r["text"] for r in left.collect()}) == len(left.collect()) == 200
    assert 0 < moved(left, "text") <= 10


@pytest.mark.parametrize("bits", [64, 1 << 24])
def test_the_filter_loses_nothing(spark, docs, bits, monkeypatch):  # noqa: F811
    expected = [sorted(map(str, f(docs).collect())) for f in (exact_dedup.deduplicated, jaccard.one_of_each, jaccard.near_duplicates)]
    monkeypatch.setattr(common, "FILTER_BITS", bits)  # 64: full, so that hardly a row is kept apart
    assert [sorted(map(str, f(docs).collect())) for f in (exact_dedup.deduplicated, jaccard.one_of_each, jaccard.near_duplicates)] == expected
    keys = spark.createDataFrame([(None,), (3,), (3,)], "k long")
    d = spark.createDataFrame([(None, 1, 2), (3, 1, 2), (4, 1, 2)], "doc_id long, __w long, __m long")
    inside, outside = ([r["doc_id"] for r in meeting(d, d["doc_id"], keys, keys["k"], may).collect()] for may in (True, False))
    assert {None, 3} <= set(inside) and sorted(map(str, inside + outside)) == ["3", "4", "None"]


def test_prefixes_go_before_the_passes(spark, docs, monkeypatch):  # noqa: F811
    folder = scratch_dir(spark).removeprefix("file://")
    tables = lambda: set(os.listdir(folder)) if os.path.isdir(folder) else set()
    before, at = tables(), {}

    def watched(df, tag):
        at.setdefault(tag, {t.split("-")[0] for t in tables() - before})
        return common.written(df, tag)

    monkeypatch.setattr(jaccard, "written", watched)
    jaccard.near_duplicates(docs).collect()
    assert "nodes" in at["postings"] and "nodes" not in at["pairs"] and "members" in at["pairs"]
    assert "shared" in at["postings"]  # a table: the shuffle behind it is gone before the postings' one


def copies(n, words=150, seed=11):
    """A text and copies of it with one or two words changed: two changes are near to the text, and hardly to each other."""
    rng, base = random.Random(seed), [f"w{i}" for i in range(words)]
    out = [(0, " ".join(base))]
    for i in range(1, n):
        t = list(base)
        for j in rng.sample(range(words), 1 + i % 2):
            t[j] = f"x{i}y{j}"
        out.append((i, " ".join(t)))
    return out


def test_pairs_grow_with_the_copies_and_not_with_their_square(spark, monkeypatch):
    compared = []

    def counted(pairs, *rest):
        compared.append(pairs.count())
        return verified(pairs, *rest)

    verified = jaccard._verified
    monkeypatch.setattr(jaccard, "_verified", counted)
    d = spark.createDataFrame(copies(400), "doc_id long, text string").repartition(3)
    assert {r["component_id"] for r in jaccard.near_duplicates(d).collect()} == {0}
    assert sum(compared) <= 5 * 400, compared
