"""SimHash near-duplicates with pigeonring filtering.

Fingerprints are made in one pass without a shuffle. Equal fingerprints fold into one row before
anything is compared. Two fingerprints of 64 bits are links at up to 3 differing bits: over a ring
of four segments of 16 bits there is then a segment from which every chain of consecutive segments
stays within its share of the budget (none, 1, 2 and 3 differing bits for lengths 1 to 4). The
first segment of such a chain is equal on both sides, and of the other 48 bits, cut in four parts
of 12, one part is equal too; segment and part make a key of 28 bits, 16 keys a fingerprint. Within
a key, pairs must pass the chain of their segment before the full count of bits; a pair is taken
at its first such key alone.

Runs of a key longer than RUN are passed on, dealt as pairs of blocks, so that no task holds more
than two blocks; nothing is capped. Components of the links come from joins. For components, a
block returns a spanning set of its links, never all pairs within a group.

Defined results: null or empty texts have fingerprint 0 and link like any other; repeated rows
fold; null document ids never become a component id unless nothing else is there; an empty table
gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stx.llm.common import columns_of, cut, join_small, map_batches, named, own_prefix
from stx.llm.components import components

WORDS, BITS, SEED = 3, 3, 42
RUN, SMALL, CHUNK = 4096, 48, 1 << 16
ONE = np.uint64(1)


def fingerprint(text: str | None, words: int = WORDS) -> int:
    """64 bits: set where over half the shingles' hashes have the bit set; no words give 0."""
    tokens = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return 0
    joined = b" ".join(tokens)
    ends = np.cumsum([len(t) + 1 for t in tokens]) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    k = min(words, len(tokens))
    first, last = starts[: len(tokens) - k + 1].tolist(), ends[k - 1 :].tolist()
    votes, digest = np.zeros(64, np.int64), xxhash.xxh64_intdigest
    for lo in range(0, len(first), CHUNK):
        h = np.array([digest(joined[s:e], SEED) for s, e in zip(first[lo : lo + CHUNK], last[lo : lo + CHUNK])], dtype="<u8")
        votes += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = np.packbits(2 * votes > len(first), bitorder="little")
    return int(bits.view("<u8")[0])


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def with_fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", words: int = WORDS) -> DataFrame:
    """(doc_id, mark, fp): the key, a hash of the text, and the fingerprint as a signed long, in one pass over whole texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fps = [signed(fingerprint(t.as_py(), words)) for t in b.column(2)]
            yield pa.record_batch([b.column(0), b.column(1), pa.array(fps, pa.int64())], names=["doc_id", "mark", "fp"])

    kind = dict(docs.dtypes)[key]
    return map_batches(docs.select(F.col(key), F.xxhash64(text), F.col(text)), run, f"doc_id {kind}, mark long, fp long")


def keys(fps: DataFrame) -> DataFrame:
    """(k, fp): the 16 keys of each fingerprint: number of segment and part, and their bits."""
    out = []
    for i in range(4):
        seg = F.shiftrightunsigned("fp", 16 * i).bitwiseAND(0xFFFF)
        low, high = F.shiftrightunsigned("fp", 16 * (i + 1)) if i < 3 else F.lit(0).cast("long"), F.col("fp").bitwiseAND((1 << (16 * i)) - 1)
        rest = low.bitwiseOR(F.shiftleft(high, 16 * (3 - i))) if i else low  # the 48 bits after the segment, around the ring
        for j in range(4):
            part = F.shiftrightunsigned(rest, 12 * j).bitwiseAND(0xFFF)
            out.append(F.shiftleft(seg, 12).bitwiseOR(part).bitwiseOR(F.lit((4 * i + j) << 28)))
    return fps.select("fp", F.explode(F.array(*out)).alias("k"))


def around(x: np.ndarray, i: int) -> np.ndarray:
    """x turned so that segment i is lowest."""
    return x if not i else (x >> np.uint64(16 * i)) | (x << np.uint64(64 - 16 * i))


def chain(x: np.ndarray, i: int) -> np.ndarray:
    """Whether the differing bits x stay within the budgets of every chain from segment i."""
    t = around(x, i)
    ok = (t & np.uint64(0xFFFF)) == 0
    for length, budget in ((2, 1), (3, 2)):
        ok &= np.bitwise_count(t & np.uint64((1 << (16 * length)) - 1)) <= budget
    return ok


def linked(a: np.ndarray, b: np.ndarray, number: int) -> np.ndarray:
    """Of pairs that share key `number`, those that link and have no earlier key in common."""
    i, j = divmod(number, 4)
    x = a ^ b
    at = np.flatnonzero(chain(x, i))
    at = at[np.bitwise_count(x[at]) <= BITS]
    if number and len(at):
        y, first = x[at], np.ones(len(at), bool)
        for m in range(number):
            p, q = divmod(m, 4)
            part = (around(y, p) >> np.uint64(16 + 12 * q)) & np.uint64(0xFFF)
            first &= ~(chain(y, p) & (part == 0))
        at = at[first]
    return at


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A spanning set of the given links."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while (p := parent.setdefault(x, x)) != x:
            parent[x] = x = parent[p]
        return x

    keep = []
    for n, (x, y) in enumerate(zip(a.tolist(), b.tolist())):
        if (p := root(x)) != (q := root(y)):
            parent[p] = q
            keep.append(n)
    return a[keep], b[keep]


def block_links(a: np.ndarray, b: np.ndarray | None, number: int) -> tuple[np.ndarray, np.ndarray]:
    """A spanning set of the links within a, or between a and b."""
    left, right = [], []
    other = a if b is None else b
    for lo in range(0, len(a), 256):
        x, y = np.repeat(a[lo : lo + 256], len(other)), np.tile(other, len(a[lo : lo + 256]))
        at = linked(x, y, number)
        if b is None:
            at = at[x[at] < y[at]]
        if len(at):
            p, q = forest(x[at], y[at])
            left.append(p)
            right.append(q)
    if not left:
        return np.empty(0, np.uint64), np.empty(0, np.uint64)
    return forest(np.concatenate(left), np.concatenate(right))


def run_links(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (k, fp) to links (a, b, null); rows of a run beyond RUN to (fp, null, k)."""
    names = ["a", "b", "k"]

    def links(k: np.ndarray, fp: np.ndarray) -> Iterator[pa.RecordBatch]:
        """Of whole runs of up to RUN rows."""
        edge = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1], [True])))
        size = np.diff(edge)
        left, right = [], []
        big = size > SMALL
        for s, n in zip(edge[:-1][big].tolist(), size[big].tolist()):
            p, q = block_links(fp[s : s + n], None, int(k[s] >> 28))
            left.append(p)
            right.append(q)
        small = np.repeat((size > 1) & ~big, size)
        k, fp = k[small], fp[small]
        for d in range(1, SMALL):
            same = np.flatnonzero(k[d:] == k[:-d])
            if not len(same):
                break
            x, y, number = fp[same], fp[same + d], k[same] >> 28
            for m in np.unique(number).tolist():
                own = np.flatnonzero(number == m)
                at = own[linked(x[own], y[own], m)]
                left.append(x[at])
                right.append(y[at])
        if left:
            a, b = np.concatenate(left).view(np.int64), np.concatenate(right).view(np.int64)
            yield pa.record_batch([pa.array(a), pa.array(b), pa.nulls(len(a), pa.int64())], names=names)

    held_k, held_f, passing = np.empty(0, np.int64), np.empty(0, np.uint64), None
    for batch in batches:
        k, f = batch.column(0).to_numpy(), batch.column(1).to_numpy().view(np.uint64)
        if not len(k):
            continue
        held_k, held_f = np.concatenate((held_k, k)), np.concatenate((held_f, f))
        while len(held_k):
            last = held_k[-1]
            start = int(np.searchsorted(held_k, last))
            if passing is not None:  # the head belongs to a long run
                stop = int(np.searchsorted(held_k, passing, side="right"))
                if stop:
                    yield pa.record_batch([pa.array(held_f[:stop].view(np.int64)), pa.nulls(stop, pa.int64()), pa.array(held_k[:stop])], names=names)
                    held_k, held_f = held_k[stop:], held_f[stop:]
                    if not len(held_k):
                        break
                passing = None
                continue
            if start:
                whole_k, whole_f = held_k[:start], held_f[:start]
                yield from cut_long(whole_k, whole_f, links, names)
                held_k, held_f = held_k[start:], held_f[start:]
            if len(held_k) > RUN:
                passing = last
                continue
            break
    if len(held_k):
        yield from cut_long(held_k, held_f, links, names)


def cut_long(k: np.ndarray, fp: np.ndarray, links, names: list[str]) -> Iterator[pa.RecordBatch]:
    """Whole runs: those beyond RUN are passed on, the others give their links."""
    edge = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1], [True])))
    size = np.diff(edge)
    long = np.repeat(size > RUN, size)
    if long.any():
        yield pa.record_batch([pa.array(fp[long].view(np.int64)), pa.nulls(int(long.sum()), pa.int64()), pa.array(k[long])], names=names)
        k, fp = k[~long], fp[~long]
    if len(k):
        yield from links(k, fp)


def block_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (k, p, q, side): the links between two blocks of one key."""
    names, now, held = ["a", "b"], None, []

    def flush() -> pa.RecordBatch:
        k, p, q = now
        side, fp = (np.concatenate([x[i] for x in held]) for i in (0, 1))
        a = fp[side == 0].view(np.uint64)
        left, right = block_links(a, None if p == q else fp[side == 1].view(np.uint64), k >> 28)
        return pa.record_batch([pa.array(left.view(np.int64)), pa.array(right.view(np.int64))], names=names)

    for batch in batches:
        if not batch.num_rows:
            continue
        k, p, q, side, fp = (c.to_numpy() for c in batch.columns)
        turn = np.flatnonzero((k[1:] != k[:-1]) | (p[1:] != p[:-1]) | (q[1:] != q[:-1])) + 1
        for lo, hi in zip([0, *turn.tolist()], [*turn.tolist(), len(k)]):
            if now != (key := (int(k[lo]), int(p[lo]), int(q[lo]))):
                if now is not None:
                    yield flush()
                now, held = key, []
            held.append((side[lo:hi], fp[lo:hi]))
    if now is not None:
        yield flush()


def links(fps: DataFrame) -> DataFrame:
    """(a, b): links between different fingerprints, enough of them to connect all that connect."""
    keyed = keys(fps).select("k", "fp").repartition("k").sortWithinPartitions("k", "fp")
    found = cut(map_batches(keyed, run_links, "a long, b long, k long"))
    near = found.where("k is null").select("a", "b")
    long = found.where("k is not null").select("k", F.col("a").alias("fp"))
    if long.isEmpty():
        return near
    blocks = cut(long.groupBy(F.col("k").alias("k2")).agg(F.ceil(F.count(F.lit(1)) / (RUN // 2)).cast("int").alias("n")))
    dealt = long.join(blocks, F.col("k") == F.col("k2")).withColumn("own", F.pmod(F.xxhash64(F.lit("block"), "fp"), F.col("n")).cast("int"))
    dealt = dealt.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    dealt = dealt.select("k", F.least("own", "o").alias("p"), F.greatest("own", "o").alias("q"), (F.col("own") > F.col("o")).cast("int").alias("side"), "fp")
    far = map_batches(dealt.repartition("k", "p", "q").sortWithinPartitions("k", "p", "q", "side"), block_pairs, "a long, b long")
    return near.union(cut(far))


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", words: int = WORDS) -> DataFrame:
    """(doc_id, mark, fp, component_id, root): component_id is the smallest key that links lead to, root its smallest fingerprint."""
    marked = cut(with_fingerprints(docs, key, text, words))
    fps = cut(marked.groupBy("fp").agg(F.min("doc_id").alias("least")))
    linked_fps = components(links(fps.select("fp")))
    rooted = cut(fps.join(linked_fps, fps["fp"] == linked_fps["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root")))
    least = cut(rooted.groupBy(F.col("root").alias("r")).agg(F.min("least").alias("component_id")))
    placed = cut(rooted.join(least, rooted["root"] == least["r"]).select(F.col("fp").alias("f"), "component_id", "root"))
    return marked.join(placed, marked["fp"] == placed["f"]).select("doc_id", "mark", "fp", "component_id", "root")


def drop_near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", words: int = WORDS) -> DataFrame:
    """The documents with one of each group that fingerprints link."""
    return keep_one(docs, near_duplicates(docs, key, text, words), key, text)


def keep_one(docs: DataFrame, found: DataFrame, key: str, text: str) -> DataFrame:
    """The documents with one of each group of (doc_id, mark, component_id, root): the one of the smallest key; of its repeated rows, one.

    Only the keys of what goes meet the documents again, as a size-checked table; texts are not
    shuffled while that can be broadcast.
    """
    found = cut(found)
    stays = F.col("doc_id").eqNullSafe(F.col("component_id"))
    gone = found.where(~stays).select("doc_id", "mark", F.lit(1).alias("fate"))
    first = found.where(stays).groupBy("doc_id", "root").agg(F.min("mark").alias("first"), F.count(F.lit(1)).alias("n"))
    several = first.where("n > 1").select(F.col("doc_id").alias("i"), F.col("root").alias("r"), "first")
    again = found.where(stays).join(several, F.col("doc_id").eqNullSafe(F.col("i")) & (F.col("root") == F.col("r")))
    again = again.select("doc_id", "mark", F.when(F.col("mark") == F.col("first"), 2).otherwise(1).alias("fate"))
    p = own_prefix(docs)
    own, marked, fate = f"{p}id", f"{p}mark", f"{p}fate"
    fates = cut(gone.union(again).groupBy("doc_id", "mark").agg(F.max("fate").alias(fate)))
    rows = docs.withColumns({own: named(key), marked: F.xxhash64(named(text))})
    out = join_small(rows, fates.withColumnsRenamed({"doc_id": own, "mark": marked}), [own, marked])
    kept = out.where(F.col(fate).isNull()).select(*columns_of(docs))
    if fates.where(F.col(fate) == 2).isEmpty():
        return kept
    return kept.union(out.where(F.col(fate) == 2).dropDuplicates([own, marked]).select(*columns_of(docs)))


def hex16(fp: str = "fp"):
    return F.lower(F.lpad(F.hex(F.col(fp)), 16, "0"))
