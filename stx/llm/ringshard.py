"""Sharding on a consistent-hash ring with virtual nodes and bounded loads.

The ring is cut into equal slots. Each shard has virtual nodes in slots that depend on its own
number alone. A key knocks at the first shard clockwise of its slot, and goes on clockwise past
shards that are full. Keys of one slot see the same shards in the same order, so only counts by
slot (fixed by the ring's size, never by the data) meet on the driver to settle who overflows;
the keys themselves are numbered in cells of a slot and never meet.

Loads: with slack 0 the capacities add up to the number of rows, so that counts are at most one
apart; with slack e a shard takes up to ceil((1 + e) * rows / shards).

Defined results: null keys hash like any key; rows equal in all named columns are counted before
the shuffle and get neighbouring numbers; a text that is null has no bytes and CRC 0; an empty
table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stx.llm.common import cut, repeated

VNODES, CELLS = 128, 64


def ring(shards: int, vnodes: int = VNODES) -> tuple[int, dict[int, int]]:
    """Number of slots, and the shard of each slot that holds a virtual node."""
    bits = (4 * shards * vnodes - 1).bit_length()
    slots = 1 << bits
    owner: dict[int, int] = {}
    for s in range(shards):
        for v in range(vnodes):
            at = int.from_bytes(hashlib.blake2b(f"{s}/{v}".encode(), digest_size=8).digest(), "big") >> (64 - bits)  # high bits: a finer ring keeps the places
            while at in owner:
                at = (at + 1) % slots
            owner[at] = s
    return slots, owner


def clockwise(slots: int, owner: dict[int, int], shards: int) -> list[list[int]]:
    """For each slot the distinct shards, as met clockwise from it."""
    nodes = sorted(owner)
    out: list[list[int]] = [[]] * slots
    for i, at in enumerate(nodes):
        seen: dict[int, None] = {}
        for k in range(len(nodes)):
            seen.setdefault(owner[nodes[(i + k) % len(nodes)]])
            if len(seen) == shards:
                break
        first = nodes[i - 1] + 1 if i else nodes[-1] + 1 - slots
        for slot in range(first, at + 1):
            out[slot % slots] = list(seen)
    return out


def settle(counts: dict[int, int], prefs: list[list[int]], capacity: Sequence[int]) -> dict[int, list[tuple[int, int, int, int]]]:
    """Runs (from, to, shard, first number in the shard) of each slot's keys in their order.

    In turn r every key not yet placed knocks at the r-th shard of its slot, slots in ring order.
    """
    room, used, done = list(capacity), [0] * len(capacity), dict.fromkeys(counts, 0)
    runs: dict[int, list[tuple[int, int, int, int]]] = {k: [] for k in counts}
    for turn in range(len(capacity)):
        for slot in sorted(counts):
            left, s = counts[slot] - done[slot], prefs[slot][turn]
            if n := min(left, room[s]):
                runs[slot].append((done[slot], done[slot] + n, s, used[s]))
                room[s] -= n
                used[s] += n
                done[slot] += n
    return runs


def assign(df: DataFrame, key: str, shards: int, *, slack: float = 0.0, vnodes: int = VNODES) -> DataFrame:
    """The rows of `df` with `shard` and `slot` (0.. without gaps in each shard)."""
    spark, cols = df.sparkSession, df.columns
    slots, owner = ring(shards, vnodes)
    h = F.xxhash64(F.lit("ring"), F.col(key))
    cell = F.pmod(F.xxhash64(F.lit("cell"), *cols), F.lit(CELLS)).cast("int")
    rows = df.groupBy(*cols).agg(F.count(F.lit(1)).alias("__n")).withColumns({"__h": h, "__unit": F.shiftrightunsigned(h, 64 - slots.bit_length() + 1).cast("int"), "__cell": cell})
    rows = cut(rows)
    cells = cut(rows.groupBy("__unit", "__cell").agg(F.sum("__n").alias("__m")))
    counts = {r[0]: r[1] for r in cells.groupBy("__unit").agg(F.sum("__m")).collect()}  # at most `slots` rows
    n = sum(counts.values())
    if slack:
        capacity = [-int(-(1 + slack) * n // shards)] * shards
    else:
        capacity = [n // shards + (s < n % shards) for s in range(shards)]
    runs = settle(counts, clockwise(slots, owner, shards), capacity)
    kind = "__ru int, __runs array<struct<lo:long,hi:long,shard:int,base:long>>"
    quota = spark.createDataFrame([(u, r) for u, r in runs.items()], kind)
    ahead = Window.partitionBy("__unit").orderBy("__cell").rowsBetween(Window.unboundedPreceding, -1)
    offsets = cells.select(F.col("__unit").alias("__ou"), F.col("__cell").alias("__oc"), F.coalesce(F.sum("__m").over(ahead), F.lit(0)).alias("__off"))
    within = Window.partitionBy("__unit", "__cell").orderBy("__h", *cols).rowsBetween(Window.unboundedPreceding, -1)
    ranked = rows.withColumn("__before", F.coalesce(F.sum("__n").over(within), F.lit(0)))
    ranked = ranked.join(offsets, [F.col("__unit") == F.col("__ou"), F.col("__cell") == F.col("__oc")])
    start = F.col("__off") + F.col("__before")
    each = repeated(ranked.withColumn("__start", start), F.col("__n"), number="__copy_no").withColumn("__rank", F.col("__start") + F.col("__copy_no"))
    placed = each.join(F.broadcast(quota), F.col("__unit") == F.col("__ru"))  # at most `slots` rows
    run = F.filter("__runs", lambda r: (r["lo"] <= F.col("__rank")) & (F.col("__rank") < r["hi"]))[0]
    placed = placed.withColumn("__run", run)
    return placed.select(*cols, F.col("__run.shard").alias("shard"), (F.col("__run.base") + F.col("__rank") - F.col("__run.lo")).alias("slot"))


def shard_documents(docs: DataFrame, shards: int = 8) -> DataFrame:
    """One narrow row a document with its shard; joins back on doc_id, or feeds a writer."""
    text = F.coalesce(F.col("text"), F.lit(""))
    narrow = docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    out = assign(narrow, "doc_id", shards)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
