"""N-gram Jaccard join by rare-first prefix filtering.

Shingles are k consecutive words, as 64-bit hashes; a document is the set of
its shingles, and documents with one set are one node. All sets are ordered by
one global order, rare shingles first: by the frequency that a count-min table
of two rows of ``COUNTERS`` counters gives, then by hash. The table counts every
shingle of all documents; its size is fixed, and any total order is exact for
the join, so where two shingles share counters only the order of some prefix
changes. Two sets can only be similar enough if they share a shingle in their
prefixes. Nodes meet on prefix shingles that at least two have, under four
filters: length, position, a sketch of the whole set that bounds the difference
from below (a pair can't be closer than the parities of its hash bins differ),
and, last, the exact overlap, once for each pair.

The result is connected components, so pairs inside a component need no look.
A first pass joins each prefix shingle's nodes with a few hubs and links each
to the nearest where they are similar; a second does so again between the
groups that the first made; the last pass looks at every pair that is left:
those that share a prefix shingle across groups, each once. Groups are the whole
components of the links so far, and hubs are the nodes with the fewest prefix
shingles of their own: what copies were made from, rather than a copy that few
others are near to. So a large group of near copies costs its links to hubs and
not all its pairs, and no link between different groups is missed.

Defined cases: null and empty texts, or texts without words, have no shingles
and are linked with nothing; texts with fewer than k words have one shingle of
all their words; repeated rows are one node; a null doc_id is never the
smallest; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import textkernel as K
from .common import dropped, load, meeting, written

#: Counters in each of the two rows of the frequency table.
COUNTERS = 1 << 16
SKETCH_WORDS = 16
HUBS = 4
#: Posting lists above this length are compared in tiles, with the sketch and first-shingle tests at once.
LONG_LIST = 128
#: Rows on each side of a tile, about: what a task holds of a list, however long that is.
TILE = 1024
#: Set identities that a task remembers, so that it doesn't send copies of a set again; copies are dropped later in any case.
SEEN = 1 << 18
#: Bytes of text whose shingles are made at once; a worker needs some fifty times that beside its batch.
PIECE = 1 << 19
NODE = "doc_id {id}, sid long, n int, prefix array<long>, sketch array<long>, wide array<long>"
#: Sets above this size have a wide sketch too, of at least four bins a shingle: the narrow one says little of them.
WIDE_FROM = 64 * SKETCH_WORDS // 4


def prefix_length(n, percent: int):
    """|x| - ceil(t |x|) + 1 for t = percent / 100."""
    return n - (percent * n + 99) // 100 + 1


def _joined(found: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """All sets in one array, and where each begins (with the total at the end)."""
    edge = np.zeros(len(found) + 1, np.int64)
    np.cumsum([len(x) for x in found], out=edge[1:])
    return np.concatenate(found) if found else np.zeros(0, np.uint64), edge


def node_ids(every: np.ndarray, edge: np.ndarray) -> np.ndarray:
    """The identity of each set, as a signed 64-bit hash."""
    with np.errstate(over="ignore"):
        np.cumsum(K.mix64(every), out=(total := np.zeros(len(every) + 1, np.uint64))[1:])
        sums = total[edge[1:]] - total[edge[:-1]] + np.diff(edge).astype(np.uint64)
        return K.mix64(sums).view(np.int64)


def _slots(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A shingle's counter in each row."""
    low = np.uint64(COUNTERS - 1)
    return (x & low).astype(np.int64), ((x >> np.uint64(20)) & low).astype(np.int64) + COUNTERS


def _fresh(ids: np.ndarray, edge: np.ndarray, seen: set[int]) -> list[int]:
    """The sets that this task meets for the first time, as far as it remembers."""
    out = []
    for i, node in enumerate(ids.tolist()):
        if edge[i] < edge[i + 1] and node not in seen:
            if len(seen) >= SEEN:
                seen.clear()
            seen.add(node)
            out.append(i)
    return out


def shingle_ranks(docs: DataFrame, k: int = 4, text_col: str = "text") -> np.ndarray:
    """The frequency table of all documents' shingles, as dense ranks (2 x COUNTERS).

    Each task sends at most one row for each counter; the driver holds the table alone.
    """

    def run(batches):
        seen: set[int] = set()
        counts = np.zeros(2 * COUNTERS, np.int64)
        for batch in batches:
            raw, offsets = K.buffers(batch.column(0))
            for _, _, r, o in K.pieces(raw, offsets, PIECE):
                found = list(K.row_shingles(r, o, k))
                every, edge = _joined(found)
                new = _fresh(node_ids(every, edge), edge, seen)
                if new:
                    for slot in _slots(np.concatenate([found[i] for i in new])):
                        counts += np.bincount(slot, minlength=2 * COUNTERS)
        used = np.flatnonzero(counts)
        yield pa.RecordBatch.from_arrays([pa.array(used.astype(np.int32)), pa.array(counts[used])], ["slot", "n"])

    sums = docs.select(F.col(text_col).alias("text")).mapInArrow(K.trimmed(run), "slot int, n long").groupBy("slot").agg(F.sum("n").alias("n"))
    counts = np.zeros(2 * COUNTERS, np.int64)
    for batch in sums.toArrow().to_batches():
        counts[batch.column(0).to_numpy()] = batch.column(1).to_numpy()
    return np.unique(counts, return_inverse=True)[1].astype(np.int32)


def _parities(bins: np.ndarray, size: int) -> np.ndarray:
    """Per bin whether it has an odd number, as bits of longs."""
    return np.packbits((np.bincount(bins.astype(np.int64), minlength=size) & 1).astype(np.uint8), bitorder="little").view(np.int64)


def _nodes(docs: DataFrame, k: int, percent: int, ranks: np.ndarray, id_col: str, text_col: str) -> DataFrame:
    """One row per document; the arrays only for the first document of a set in its task."""
    d = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    schema = NODE.format(id=d.schema["doc_id"].dataType.simpleString())
    empty = np.zeros(0, np.int64)

    def run(batches):
        seen: set[int] = set()
        for batch in batches:
            raw, offsets = K.buffers(batch.column(1))
            for at, to, r, o in K.pieces(raw, offsets, PIECE):
                found = list(K.row_shingles(r, o, k))
                every, edge = _joined(found)
                ids = node_ids(every, edge)
                one, two = _slots(every)
                rank = np.minimum(ranks[one], ranks[two])
                # Sets come in ascending order, so a stable sort by rank is the global order.
                prefix, sketch, wide = ([empty] * len(found) for _ in range(3))
                for i in _fresh(ids, edge, seen):
                    x = found[i]
                    order = np.argsort(rank[edge[i] : edge[i + 1]], kind="stable")
                    prefix[i] = x[order[: prefix_length(len(x), percent)]].view(np.int64)
                    sketch[i] = _parities(x >> np.uint64(64 - 10), 64 * SKETCH_WORDS)
                    if len(x) > WIDE_FROM:
                        bins = 1 << (4 * len(x) - 1).bit_length()
                        wide[i] = _parities((x >> np.uint64(8)) & np.uint64(bins - 1), bins)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(at, to - at), pa.array(ids), pa.array(np.diff(edge).astype(np.int32)), _lists(prefix), _lists(sketch), _lists(wide)],
                    ["doc_id", "sid", "n", "prefix", "sketch", "wide"],
                )

    return d.mapInArrow(K.trimmed(run), schema)


def _lists(parts: list[np.ndarray]) -> pa.Array:
    ends = np.zeros(len(parts) + 1, np.int32)
    np.cumsum([len(p) for p in parts], out=ends[1:])
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(parts) if parts else np.zeros(0, np.int64)))


def _shared(nodes: DataFrame) -> DataFrame:
    """(__t, __h): the prefix shingles that at least two nodes have."""
    every = nodes.where(F.size("prefix") > 0).select("sid", F.explode("prefix").alias("token"))
    return every.groupBy("token").agg(F.min("sid").alias("lo"), F.max("sid").alias("hi")).where("lo < hi").select(F.col("token").alias("__t"), F.hash("token").alias("__h"))


def _postings(nodes: DataFrame, shared: DataFrame) -> DataFrame:
    """(token, sid, n, pos): the prefixes, without the shingles that one node alone has."""
    every = nodes.where(F.size("prefix") > 0).select("sid", "n", F.posexplode("prefix").alias("pos", "token"))
    # The second key makes both sides be dealt anew for the join, so a frequent shingle can be split.
    return every.join(shared, (every["token"] == shared["__t"]) & (F.hash(every["token"]) == shared["__h"]), "left_semi").select("token", "sid", "n", "pos").distinct()


def _side(nodes: DataFrame, postings: DataFrame) -> DataFrame:
    """(sid, doc_id, n, sketch columns) of the nodes that share a prefix shingle with another."""
    words = [F.max(F.get("sketch", i)).alias(c) for i, c in enumerate(_sketch_columns())]
    every = nodes.where("n > 0").groupBy("sid").agg(F.min("doc_id").alias("doc_id"), F.max("n").alias("n"), *words)
    return every.join(postings.select("sid").distinct(), "sid", "left_semi")


def least_overlap(n1: Column, n2: Column, percent: int) -> Column:
    """The overlap at which percent/100 of the union is reached: ceil(t (n1 + n2) / (1 + t))."""
    return F.floor((percent * (n1 + n2).cast("long") + (99 + percent)) / (100 + percent))


def _may_link(x: DataFrame, y: DataFrame, percent: int) -> Column:
    """Length and position filters for postings of one token."""
    n1, n2, i, j = x["n"], y["n"], x["pos"], y["pos"]
    lengths = (100 * n1.cast("long") >= percent * n2.cast("long")) & (100 * n2.cast("long") >= percent * n1.cast("long"))
    return lengths & (F.least(i, j) + 1 + F.least(n1 - i, n2 - j) - 1 >= least_overlap(n1, n2, percent))


def _sketch_columns(alias: str = "s") -> list[str]:
    return [f"{alias}{i}" for i in range(SKETCH_WORDS)]


def _near(x: DataFrame, y: DataFrame, percent: int) -> Column:
    """Suffix filter: the sketches differ in no more bins than the sets may in shingles."""
    bits = [F.bit_count(x[c].bitwiseXOR(y[c])) for c in _sketch_columns()]
    most = x["n"] + y["n"] - 2 * least_overlap(x["n"], y["n"], percent)
    return (reduce(lambda a, b: a + b, bits[:6]) <= most) & (reduce(lambda a, b: a + b, bits) <= most)


def _sets(docs: DataFrame, wanted: DataFrame, k: int, id_col: str, text_col: str) -> DataFrame:
    """(sid, shingles) of the wanted (sid, doc_id): texts that may be wanted are told by a filter of bounded size, then joined.

    A set whose doc_id is repeated can come from two tasks; its links are then found twice.
    """
    d = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    d = meeting(d, d["doc_id"], wanted, wanted["doc_id"])
    w = wanted.withColumnRenamed("doc_id", "__id")
    d = d.join(w, d["doc_id"].eqNullSafe(w["__id"])).select("sid", "text")

    def run(batches):
        seen: set[int] = set()
        for batch in batches:
            raw, offsets = K.buffers(batch.column(1))
            for at, to, r, o in K.pieces(raw, offsets, PIECE):
                found = list(K.row_shingles(r, o, k))
                asked = batch.column(0).slice(at, to - at).to_numpy()
                # Rows of one doc_id can differ, or be repeated.
                right = [i for i in np.flatnonzero(node_ids(*_joined(found)) == asked).tolist() if not (asked[i] in seen or seen.add(asked[i]))]
                if right:
                    yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, to - at).take(pa.array(right)), _lists([found[i].view(np.int64) for i in right])], ["sid", "shingles"])

    return d.mapInArrow(K.trimmed(run), "sid long, shingles array<long>")


def _wide_near(pairs: DataFrame, nodes: DataFrame, percent: int) -> DataFrame:
    """The pairs whose wide sketches don't tell them apart; sets without one stay.

    A sketch of twice the bins is folded: bins are low bits of the hashes, so
    its halves go together.
    """
    ends = pairs.select(F.explode(F.array("a", "b")).alias("sid")).distinct()
    side = nodes.where(F.size("wide") > 0).select("sid", "n", "wide")
    side = meeting(side, side["sid"], ends, ends["sid"]).join(ends, "sid", "left_semi").dropDuplicates(["sid"])
    x, y = (side.select(*[F.col(c).alias(f"{t}_{c}") for c in side.columns]) for t in ("x", "y"))
    xor = lambda p, q: F.zip_with(p, q, lambda u, v: u.bitwiseXOR(v))
    half = F.least(F.size("x_wide"), F.size("y_wide"))
    folded = lambda w: F.when(F.size(w) > half, xor(F.slice(w, 1, half), F.slice(w, half + 1, half))).otherwise(F.col(w))
    bits = F.aggregate(xor(folded("x_wide"), folded("y_wide")), F.lit(0), lambda c, w: c + F.bit_count(w))
    most = F.col("x_n") + F.col("y_n") - 2 * least_overlap(F.col("x_n"), F.col("y_n"), percent)
    j = pairs.join(x, pairs["a"] == x["x_sid"], "left").join(y, pairs["b"] == y["y_sid"], "left")
    return j.where(F.col("x_n").isNull() | F.col("y_n").isNull() | (bits <= most)).select(*pairs.columns)


def _verified(pairs: DataFrame, nodes: DataFrame, side: DataFrame, docs: DataFrame, k: int, percent: int, id_col: str, text_col: str) -> DataFrame:
    """The pairs (a, b) whose exact overlap suffices, as a table; only the sets of pairs that pass all sketches are made and moved."""
    met = written(pairs, "pairs")
    if met.isEmpty():
        return met
    pairs = written(_wide_near(met, nodes, percent), "pairs")
    dropped(met)
    ends = pairs.select(F.explode(F.array("a", "b")).alias("sid")).distinct()
    wanted = written(side.select("sid", "doc_id").join(ends, "sid"), "wanted")
    sets = written(_sets(docs, wanted, k, id_col, text_col), "sets")
    one = sets.select(F.col("sid").alias("a"), F.col("shingles").alias("__x"))
    two = sets.select(F.col("sid").alias("b"), F.col("shingles").alias("__y"))
    both = F.size(F.array_intersect("__x", "__y")).cast("long")
    found = pairs.join(one, "a").join(two, "b").where(100 * both >= percent * (F.size("__x") + F.size("__y") - both)).select(*pairs.columns)
    links = written(found, "links")
    dropped(pairs, wanted, sets)
    return links


def components(links: DataFrame, most: int = 200) -> DataFrame:
    """(sid, root) for every node of ``links(a, b)``: root is the smallest node it is connected with.

    Each round points every node's larger neighbours, and then itself, to the
    smallest node around it, until the edges are stars. Nodes never meet in one
    task. Rounds grow with the logarithm of the longest path; ``most`` of them
    without an end is an error, never a result.
    """
    edges = written(_stars(_stars(links, True), False), "edges")
    for _ in range(most):
        if _settled(edges):
            out = edges.select(F.col("a").alias("sid"), F.col("b").alias("root"))
            out._scratch = edges._scratch
            return out
        old, edges = edges, written(_stars(_stars(edges, True), False), "edges")
        dropped(old)
    raise RuntimeError(f"components did not settle in {most} rounds")


def _settled(edges: DataFrame) -> bool:
    """Every node has one edge, and none that others point to has any."""
    ends = edges.select(F.col("a").alias("v"), F.lit(1).alias("out"), F.lit(0).alias("to")).unionByName(edges.select(F.col("b").alias("v"), F.lit(0).alias("out"), F.lit(1).alias("to")))
    return ends.groupBy("v").agg(F.sum("out").alias("out"), F.max("to").alias("to")).where((F.col("out") > 1) | ((F.col("out") > 0) & (F.col("to") > 0))).isEmpty()


def _stars(edges: DataFrame, large: bool) -> DataFrame:
    """Edges (a, b) with a > b, after one star operation; after the large one with repeats."""
    both = edges.select("a", "b")
    both = both.unionByName(both.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else both.where("a > b")
    least = both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m")).select(F.col("a").alias("__a"), "m", F.hash("a").alias("__h"))
    j = both.join(least, (both["a"] == least["__a"]) & (F.hash(both["a"]) == least["__h"])).select("a", "b", "m")
    if large:
        out = j.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        # The smallest node's own edges stay, else a star would lose its centre.
        return out.unionByName(j.where("m < a").select("a", F.col("m").alias("b"))).where("a > b")
    out = j.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(j.select("a", F.col("m").alias("b")))
    return out.where("a > b").distinct()


def linked_nodes(docs: DataFrame, k: int = 4, percent: int = 85, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(members, components): members has doc_id, sid and n of every document, components sid and root of linked nodes."""
    nodes = written(_nodes(docs, k, percent, shingle_ranks(docs, k, text_col), id_col, text_col), "nodes")
    # Each of the two shuffles of all prefixes goes before the next comes, and the prefixes before the passes.
    shared = written(_shared(nodes), "shared")
    postings = written(_postings(nodes, shared), "postings")
    side = written(_side(nodes, postings), "side")
    whole, nodes = nodes, written(nodes.drop("prefix", "sketch"), "members")
    dropped(shared, whole)
    verified = lambda pairs: _verified(pairs, nodes, side, docs, k, percent, id_col, text_col)

    # First pass: every posting list against its hubs. Second: hubs of the groups that still meet. Last: all that is left.
    active, roots = postings.withColumn("root", F.col("sid")), None
    passes = [lambda t: _hub_links(t, side, percent, 0), lambda t: _hub_links(t, side, percent, 1), lambda t: _rest(t, side, percent)]
    for at, pairs in enumerate(passes):
        links, known = verified(pairs(active)), roots
        # A node and its group are connected by earlier links, so these count once for two groups.
        edges = links.select(F.col("ra").alias("a"), F.col("rb").alias("b")).distinct()
        if known is not None:
            edges = edges.unionByName(known.select(F.col("sid").alias("a"), F.col("root").alias("b")))
        roots = components(edges)
        dropped(links, *([known] if known is not None else []))
        if at + 1 < len(passes):
            old, active = active if at else postings, written(_active(active, roots), "active")
            dropped(old)
    dropped(active, side)
    return nodes, roots


def _hub_links(active: DataFrame, side: DataFrame, percent: int, seed: int) -> DataFrame:
    """(a, b, ra, rb): nodes of different groups that may be similar, b among the hubs of a shingle that a has, and their groups.

    A shingle's hubs are, of a few classes of groups, the nodes that have the
    largest share of their prefix in common with others: near copies have the same
    ones at all their shingles, and the text that copies were made from comes
    before them. Of a node's hubs the nearest by sketch in each of two halves is
    taken: if that one isn't similar, the others hardly are; whatever this leaves
    apart, the last pass looks at.
    """
    kind = F.pmod(F.xxhash64("root", F.lit(seed)), F.lit(HUBS))
    length = F.col("n") - F.floor((percent * F.col("n").cast("long") + 99) / 100) + 1
    ranked = active.withColumn("own", 1 - F.count("*").over(Window.partitionBy("sid")) / length)
    h = ranked.groupBy("token", kind.alias("__k")).agg(F.min(F.struct("own", "sid", "n", "pos", "root")).alias("h")).select(F.col("token").alias("__t"), "h.*")
    pairs = active.join(h, (active["token"] == h["__t"]) & (active["root"] != h["root"]) & _may_link(active, h, percent))
    pairs = pairs.select(active["sid"].alias("a"), h["sid"].alias("b"), active["root"].alias("ra"), h["root"].alias("rb")).distinct()
    x, y = side.alias("x"), side.alias("y")
    bits = reduce(lambda a, b: a + b, [F.bit_count(F.col(f"x.{c}").bitwiseXOR(F.col(f"y.{c}"))) for c in _sketch_columns()])
    near = pairs.join(x, F.col("a") == F.col("x.sid")).join(y, F.col("b") == F.col("y.sid")).where(_near(_As("x"), _As("y"), percent)).select("a", "b", "ra", "rb", bits.alias("d"))
    half = F.pmod(F.xxhash64("b"), F.lit(2))
    best = near.groupBy("a").agg(F.max("ra").alias("ra"), *[F.min(F.when(half == i, F.struct("d", "b", "rb"))).alias(f"h{i}") for i in (0, 1)])
    return best.select("a", "ra", F.explode(F.array_compact(F.array("h0", "h1"))).alias("h")).select("a", "h.b", "ra", "h.rb")


def _active(postings: DataFrame, roots: DataFrame) -> DataFrame:
    """The postings of shingles in which groups still meet, with the new ``root``; looked up by node, so a large group is not one key."""
    g = roots.select(F.col("sid").alias("__a"), F.col("root").alias("__b"))
    p = postings.join(g, postings["sid"] == g["__a"], "left").select("token", "sid", "n", "pos", F.coalesce("__b", "sid").alias("root"))
    meet = p.groupBy("token").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").select(F.col("token").alias("__t"), F.hash("token").alias("__h"))
    return p.join(meet, (p["token"] == meet["__t"]) & (F.hash(p["token"]) == meet["__h"]), "left_semi")


def _rest(active: DataFrame, side: DataFrame, percent: int) -> DataFrame:
    """Every pair (a, b) of different groups (ra, rb) that shares a prefix shingle and passes the filters.

    A shingle's largest group is held against all the others, and those against
    each other once.
    """
    size = active.groupBy("token", "root").agg(F.count("*").alias("n"))
    size = size.groupBy("token").agg(F.sum("n").alias("__rows"), F.max("n").alias("__most"), F.max_by("root", F.struct("n", "root")).alias("big"))
    tiles = lambda n: F.ceil(n / TILE).cast("long")
    size = size.select(F.col("token").alias("__t"), F.hash("token").alias("__h"), "__rows", "big", tiles(F.col("__rows") - F.col("__most")).alias("few"), tiles(F.col("__rows")).alias("all"))
    lists = active.join(size, (active["token"] == size["__t"]) & (F.hash(active["token"]) == size["__h"])).drop("__t", "__h")
    short, long = lists.where(F.col("__rows") <= LONG_LIST), _with_sketch(lists.where(F.col("__rows") > LONG_LIST), side)
    x, y = _As("x"), _As("y")
    once = (x["token"] == y["token"]) & (x["root"] != y["root"]) & ((y["root"] == x["big"]) | (x["sid"] < y["sid"])) & _may_link(x, y, percent)
    few = lambda t: t.where("root <> big")
    both = [F.struct(F.col(f"{t}.sid").alias("sid"), F.col(f"{t}.root").alias("root")) for t in ("x", "y")]
    pairs = few(short).alias("x").join(short.alias("y"), once).select(F.least(*both).alias("lo"), F.greatest(*both).alias("hi"))
    pairs = pairs.select(F.col("lo.sid").alias("a"), F.col("hi.sid").alias("b"), F.col("lo.root").alias("ra"), F.col("hi.root").alias("rb"))
    pairs = pairs.unionByName(_tiled(few(long), long, percent)).distinct()
    x, y = side.alias("x"), side.alias("y")
    return pairs.join(x, F.col("a") == F.col("x.sid")).join(y, F.col("b") == F.col("y.sid")).where(_near(_As("x"), _As("y"), percent)).select("a", "b", "ra", "rb")


class _As:
    """Columns of an aliased side of a join."""

    def __init__(self, alias: str):
        self.alias = alias

    def __getitem__(self, name: str) -> Column:
        return F.col(f"{self.alias}.{name}")


def _tiled(few: DataFrame, every: DataFrame, percent: int) -> DataFrame:
    """(a, b, ra, rb) of long lists: rows ``few`` of a shingle against all its rows, in tiles of bounded size."""
    key, part = ["token", "bx", "by"], lambda n: F.pmod(F.xxhash64("sid"), F.col(n))
    each = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    words = _sketch_columns()

    def compare(x: pa.Table, y: pa.Table) -> pa.Table:
        y = y.rename_columns([c.removeprefix("y_") for c in y.column_names])
        num = lambda t, c: t[c].to_numpy()
        out: list[tuple[int, int, int, int]] = []
        if x.num_rows and y.num_rows:
            token, big = num(x, "token")[0], num(x, "big")[0]
            ys, yn, yp, yr = (num(y, c) for c in ("sid", "n", "pos", "root"))
            xw, yw = (np.stack([num(t, c) for c in words], 1).view(np.uint64) for t in (x, y))
            xm, ym = x["mine"].to_pylist(), [set(v) for v in y["mine"].to_pylist()]
            bits = lambda p, q: np.bitwise_count(p ^ q).sum(-1, dtype=np.int32)
            for i, (sid, n, pos, root) in enumerate(zip(*(num(x, c).tolist() for c in ("sid", "n", "pos", "root")), strict=True)):
                least = (percent * (n + yn.astype(np.int64)) + (99 + percent)) // (100 + percent)
                ok = (yr != root) & ((yr == big) | (sid < ys)) & (100 * n >= percent * yn) & (100 * yn >= percent * n)
                ok &= np.minimum(pos, yp) + np.minimum(n - pos, yn - yp) >= least
                at = np.flatnonzero(ok)
                most = n + yn[at] - 2 * least[at]
                close = bits(xw[i, :6], yw[at, :6]) <= most
                at, most = at[close], most[close]
                at = at[bits(xw[i], yw[at]) <= most]
                for j in at.tolist():
                    if next(t for t in xm[i] if t in ym[j]) == token:
                        out.append(min((sid, int(ys[j]), root, int(yr[j])), (int(ys[j]), sid, int(yr[j]), root)))
        return pa.Table.from_arrays([pa.array([o[k] for o in out], pa.int64()) for k in range(4)], ["a", "b", "ra", "rb"])

    left = few.withColumn("bx", part("few")).withColumn("by", each("all")).groupBy(*key)
    right = every.withColumn("by", part("all")).where("few > 0").withColumn("bx", each("few"))
    right = right.toDF(*[f"y_{c}" for c in right.columns]).groupBy(*[f"y_{c}" for c in key])  # a second reading of the same rows needs names of its own
    return left.cogroup(right).applyInArrow(compare, "a long, b long, ra long, rb long")


def _with_sketch(active: DataFrame, side: DataFrame) -> DataFrame:
    """Adds the node's sketch and ``mine``, its active shingles in ascending order (a prefix at most)."""
    mine = active.groupBy("sid").agg(F.sort_array(F.collect_set("token")).alias("mine"))
    return active.join(side.drop("n", "doc_id").join(mine, "sid"), "sid")


def near_duplicates(docs: DataFrame, k: int = 4, percent: int = 85, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id of every document."""
    return _labelled(*linked_nodes(docs, k, percent, id_col, text_col))


def _labelled(members: DataFrame, roots: DataFrame) -> DataFrame:
    r = roots.withColumnRenamed("sid", "__sid")
    m = members.join(r, members["sid"] == r["__sid"], "left").select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.coalesce("root", "sid").alias("root"))
    some = m.where("n_shingles > 0")
    least = some.groupBy("root").agg(F.min("doc_id").alias("component_id"), F.count("*").alias("__n")).where("__n > 1").select(F.col("root").alias("__r"), F.hash("root").alias("__h"), "component_id")
    out = m.join(least, (m["root"] == least["__r"]) & (F.hash(m["root"]) == least["__h"]) & (m["n_shingles"] > 0), "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, k: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents with the smallest id of their component, with all columns; rows of one id share its fate."""
    members, roots = linked_nodes(docs, k, percent, id_col, text_col)
    drop = written(_labelled(members, roots).where("doc_id <> component_id").select(F.col("doc_id").alias("__id")).distinct(), "near")
    dropped(members, roots)
    # Documents that surely stay don't move.
    apart, near = (meeting(docs, docs[id_col], drop, drop["__id"], may) for may in (False, True))
    return apart.unionByName(near.join(drop, near[id_col] == drop["__id"], "left_anti"))


def op5_ngram_jaccard(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(load(spark, sf_dir, "documents"))


OP5_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(list_transform(range(1, greatest(len(ws) - 2, 2)), lambda i: array_to_string(ws[i:i + 3], ' '))) AS shingle FROM w WHERE len(ws) > 0),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
b AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM s x JOIN s y ON x.shingle = y.shingle AND x.doc_id < y.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM b JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * k >= 85 * (p.n + q.n - k)),
e AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r AS (SELECT doc_id, doc_id AS root FROM n UNION SELECT r.doc_id, e.b FROM r JOIN e ON e.a = r.root)
SELECT w.doc_id, coalesce(any_value(n.n), 0)::BIGINT AS n_shingles, coalesce(min(r.root), w.doc_id) AS component_id
FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN r ON r.doc_id = w.doc_id GROUP BY w.doc_id
"""
