"""Near copies by word shingles: documents link at a Jaccard similarity of LEAST or more.

Documents with equal sets of shingles fold into one node. Min-hashes in BANDS bands of ROWS make the
keys; nodes that share a key meet in a group of suspects, named through the smallest node of the
key, which is linear in the keys. Within a group every pair is compared by its exact overlap, in
blocks, so that no task holds more than two blocks; nothing is capped. Only a group's members have
their texts read again and their shingles shuffled.

No link below LEAST is ever made. A pair at similarity s has no key in common with probability
(1 - s ** ROWS) ** BANDS, which is 4.7e-8 at 0.8 and less above.

Defined results: null and empty texts have no shingles and are copies of each other; a text of
fewer than WORDS words is one shingle; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stx.llm.common import cut, join_small, map_batches
from stx.llm.components import components
from stx.llm.simhash import keep_one

WORDS, SEED = 5, 42
#: Links are at 4/5: 9 * overlap >= 4 * (size + size), in whole numbers.
LEAST = 0.8
ROWS, BANDS, JUMPS, BLOCK, COLUMNS, SLICE = 4, 32, 3, 512, 2048, 512
DRAW = np.random.default_rng(SEED)
XOR, ODD = (DRAW.integers(0, 1 << 64, ROWS * BANDS, dtype=np.uint64) for _ in range(2))
ODD |= np.uint64(1)
MIX = np.uint64(0x9E3779B97F4A7C15)


def shingles(text: str | None, words: int = WORDS) -> np.ndarray:
    """The sorted hashes of the text's different shingles."""
    tokens = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return np.empty(0, np.uint64)
    joined = b" ".join(tokens)
    ends = np.cumsum([len(t) + 1 for t in tokens]) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    k, digest = min(words, len(tokens)), xxhash.xxh64_intdigest
    spans = zip(starts[: len(tokens) - k + 1].tolist(), ends[k - 1 :].tolist())
    return np.unique(np.array([digest(joined[s:e], SEED) for s, e in spans], np.uint64))


def band_keys(found: np.ndarray) -> np.ndarray:
    """One key for each band of min-hashes; none without shingles."""
    if not len(found):
        return np.empty(0, np.int64)
    least = np.full(ROWS * BANDS, np.iinfo(np.uint64).max, np.uint64)
    for lo in range(0, len(found), SLICE):
        np.minimum(least, ((found[lo : lo + SLICE, None] ^ XOR) * ODD).min(axis=0), out=least)
    key = np.arange(1, BANDS + 1, dtype=np.uint64) * MIX
    for column in least.reshape(BANDS, ROWS).T:
        key = (key ^ column) * MIX
        key ^= key >> np.uint64(31)
    return key.view(np.int64)


def with_keys(docs: DataFrame, key: str, text: str) -> DataFrame:
    """(doc_id, mark, node, keys): node stands for the set of shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            nodes, keys = [], []
            for t in b.column(2):
                found = shingles(t.as_py())
                nodes.append(xxhash.xxh64_intdigest(found.tobytes(), SEED))
                keys.append(band_keys(found))
            ends = np.cumsum([0, *map(len, keys)])
            flat = pa.array(np.concatenate([np.empty(0, np.int64), *keys]))
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat)
            yield pa.record_batch([b.column(0), b.column(1), pa.array(np.array(nodes, np.uint64).view(np.int64)), lists], names=["doc_id", "mark", "node", "keys"])

    kind = dict(docs.dtypes)[key]
    return map_batches(docs.select(F.col(key), F.xxhash64(text), F.col(text)), run, f"doc_id {kind}, mark long, node long, keys array<long>")


def overlaps(sets: list[np.ndarray], split: int) -> np.ndarray:
    """Shingles in common of each of the first `split` sets with each of the others, or of all with all at 0."""
    row = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    _, column, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = times[column] > 1
    row, column = row[shared], (np.cumsum(times > 1) - 1)[column[shared]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    out = np.zeros((split or len(sets), len(sets) - split), np.float32)
    for lo in range(0, int(column[-1]) + 1 if len(column) else 0, COLUMNS):
        a, b = np.searchsorted(column, (lo, lo + COLUMNS))
        has = np.zeros((len(sets), COLUMNS), np.float32)
        has[row[a:b], column[a:b] - lo] = 1
        out += has[: split or len(sets)] @ has[split:].T
    return out


def block_links(left: list[np.ndarray], right: list[np.ndarray]) -> tuple[list[int], list[int]]:
    """Places (a, b) in left + right that span what its links connect: within left, or between both sides."""
    sets, split = left + right, len(left) if right else 0
    size = np.array([len(s) for s in sets])
    near = 9 * overlaps(sets, split) >= 4 * (size[: split or len(sets), None] + size[split:])
    if split:
        both = np.zeros((len(sets), len(sets)), bool)
        both[:split, split:], both[split:, :split] = near, near.T
        near = both
    new, a, b = np.ones(len(sets), bool), [], []
    for root in range(len(sets)):
        if not new[root]:
            continue
        new[root], front = False, np.array([root])
        while len(front):
            front = np.flatnonzero(near[front].any(axis=0) & new)
            new[front] = False
            a += [root] * len(front)
            b += front.tolist()
    return a, b


def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (root, p, q, side, node, shingles) sorted by the first four to links (a, b)."""
    now, held = None, ({}, {})

    def flush() -> pa.RecordBatch:
        nodes = [*held[0], *held[1]]
        a, b = block_links(*(list(x.values()) for x in held))
        return pa.record_batch([pa.array([nodes[i] for i in a], pa.int64()), pa.array([nodes[i] for i in b], pa.int64())], names=["a", "b"])

    for batch in batches:
        for n, (*place, side, node) in enumerate(zip(*(c.to_pylist() for c in batch.columns[:5]))):
            if now != place:
                if now is not None:
                    yield flush()
                now, held = place, ({}, {})
            if node not in held[side]:  # else a repeated row
                held[side][node] = batch.column(5)[n].values.to_numpy().view(np.uint64).copy()
    if now is not None:
        yield flush()


def suspects(marked: DataFrame) -> DataFrame:
    """(node, root): groups in which any two nodes that share a key meet; a node may be in several.

    The smallest node of a key names its group; names then move to the smallest name of the node
    that they are, JUMPS times, which folds the groups of a cluster into few and parts no pair.
    """
    keyed = cut(marked.select("node", F.explode("keys").alias("k")).distinct())
    shared = keyed.groupBy(F.col("k").alias("key")).agg(F.min("node").alias("root"), F.count(F.lit(1)).alias("n")).where("n > 1")
    group = cut(keyed.join(shared, F.col("k") == F.col("key")).select("node", "root").distinct())
    for _ in range(JUMPS):
        up = group.groupBy(F.col("node").alias("name")).agg(F.min("root").alias("to"))
        group = cut(group.join(up, F.col("root") == F.col("name")).select("node", F.col("to").alias("root")).distinct())
    return group


def links(docs: DataFrame, marked: DataFrame, key: str, text: str) -> DataFrame:
    """(a, b): nodes that link, enough of them to connect all that connect."""
    group = suspects(marked)
    blocks = group.groupBy(F.col("root").alias("r")).agg(F.ceil(F.count(F.lit(1)) / BLOCK).cast("int").alias("n"))
    blocks = group.join(blocks, F.col("root") == F.col("r")).groupBy("node").agg(F.collect_list(F.struct("root", "n")).alias("groups"))
    first = marked.groupBy(F.col("node").alias("own")).agg(F.min(F.struct("doc_id", "mark")).alias("x"))
    asked = cut(first.join(blocks, F.col("own") == F.col("node")).select(F.col("x.doc_id").alias("__id"), F.col("x.mark").alias("__mark"), "node", "groups"))
    named = docs.select(F.col(key).alias("__id"), F.xxhash64(text).alias("__mark"), F.col(text).alias("text"))
    texts = join_small(named, asked, ["__id", "__mark"], "inner").select("node", "groups", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = [shingles(t.as_py()) for t in b.column(2)]
            flat = pa.array(np.concatenate([np.empty(0, np.uint64), *sets]).view(np.int64))
            lists = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, sets)]), pa.int32()), flat)
            yield pa.record_batch([b.column(0), b.column(1), lists], names=["node", "groups", "found"])

    found = map_batches(texts, run, "node long, groups array<struct<root:long,n:int>>, found array<long>")
    placed = found.select("node", "found", F.explode("groups").alias("g")).select("node", "found", "g.root", "g.n")
    dealt = placed.withColumn("mine", F.pmod(F.xxhash64(F.lit("block"), "node"), F.col("n")).cast("int")).withColumn("o", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    dealt = dealt.select("root", F.least("mine", "o").alias("p"), F.greatest("mine", "o").alias("q"), (F.col("mine") > F.col("o")).cast("int").alias("side"), "node", "found")
    return cut(map_batches(dealt.repartition("root", "p", "q").sortWithinPartitions("root", "p", "q", "side"), compare, "a long, b long"))


def near_copies(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, mark, component_id, root): component_id is the smallest key that links lead to."""
    marked = cut(with_keys(docs, key, text))
    linked = components(links(docs, marked, key, text))
    nodes = marked.groupBy(F.col("node").alias("own")).agg(F.min("doc_id").alias("least"))
    rooted = cut(nodes.join(linked, nodes["own"] == linked["node"], "left").select("own", "least", F.coalesce("root", "own").alias("root")))
    least = cut(rooted.groupBy(F.col("root").alias("r")).agg(F.min("least").alias("component_id")))
    placed = cut(rooted.join(least, rooted["root"] == least["r"]).select("own", "component_id", "root"))
    return marked.join(placed, marked["node"] == placed["own"]).select("doc_id", "mark", "component_id", "root")


def joined(a: DataFrame, b: DataFrame) -> DataFrame:
    """(doc_id, mark, component_id, root) of what the links of either of two groupings of the same documents lead to."""
    own = lambda side, root: F.xxhash64(F.lit(side), root)  # noqa: E731  roots of the two are numbers of their own
    x = cut(a.select("doc_id", "mark", own("a", F.col("root")).alias("u")).distinct())
    y = b.select(F.col("doc_id").alias("i"), F.col("mark").alias("m"), own("b", F.col("root")).alias("v")).distinct()
    both = cut(x.join(y, F.col("doc_id").eqNullSafe(F.col("i")) & (F.col("mark") == F.col("m"))).select("doc_id", "u", "v"))
    linked = cut(components(both.select("u", "v").distinct(), "u", "v"))
    rooted = cut(both.join(linked, both["u"] == linked["node"]).groupBy("root").agg(F.min("doc_id").alias("component_id")))
    roots = linked.join(rooted.select(F.col("root").alias("r"), "component_id"), F.col("root") == F.col("r")).select("node", "component_id", "root")
    named = a.select("doc_id", "mark", own("a", F.col("root")).alias("u"))
    return named.join(roots, F.col("u") == F.col("node")).select("doc_id", "mark", "component_id", "root")


def drop_near_copies(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents with one of each group: the one of the smallest key."""
    return keep_one(docs, near_copies(docs, key, text), key, text)
