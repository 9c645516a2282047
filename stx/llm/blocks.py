"""A set of queries against all rows, in blocks.

Rows are dealt by hash into blocks of a bounded number of rows, queries into chunks of a bounded
number of queries, and each block meets each chunk in one group. A group is streamed from its
partition, so a task holds one block and one chunk at a time, whatever the table's size; a block
that is lost is made again from its input. Hot values spread, since dealing goes by id and value.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stx.llm.common import cut, map_batches, repeated

BASE_ROWS, QUERY_ROWS, TASKS = 8192, 4096, 20_000


def usable(vector: str):
    """Not null, without null, NaN or infinite components."""
    return F.col(vector).isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))


def meet(rows: DataFrame, is_query, search: Callable, schema: str, k: int, base_rows: int = BASE_ROWS, query_rows: int = QUERY_ROWS) -> DataFrame:
    """`search(ids, vectors, query_ids, query_vectors)` gives (places of queries, *columns) for each block and chunk.

    `rows` holds (id, v); vectors meet vectors of their own length alone. Rows equal in id and vector
    fold first, so that no group of copies fills a block: as candidates they come back `k` times at
    most, which is as often as a result can hold them, and as queries they are one, (query_id, mark,
    check), that asks `times` times. `mark` and `check` are 128 bits of the vector, so that different
    vectors of one id stay different queries. The result has these columns and those of `schema`.
    """
    marks = [F.xxhash64("v").alias("mark"), F.xxhash64(F.lit("check"), "v").alias("check")]
    folded = cut(rows.groupBy("id", *marks).agg(F.first("v").alias("v"), F.count(F.lit(1)).alias("times")))
    queries = folded.where(is_query)
    n, asking = folded.agg(F.sum(F.least("times", F.lit(k))), F.count_if(is_query)).first()
    blocks, chunks = max(1, -(-(n or 0) // base_rows)), max(1, -(-asking // query_rows))
    again = folded.withColumn("own", F.explode(F.sequence(F.lit(1).cast("long"), F.least("times", F.lit(k)))))
    base = again.select(F.pmod(F.xxhash64("id", "mark", "own"), F.lit(blocks)).cast("long").alias("b"), F.explode(F.sequence(F.lit(0), F.lit(chunks - 1))).alias("c"), F.lit(0).alias("side"), "id", "mark", "check", "times", "v")
    asked = queries.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("b"), F.pmod(F.xxhash64("id", "mark"), F.lit(chunks)).cast("int").alias("c"), F.lit(1).alias("side"), "id", "mark", "check", "times", "v")
    both = base.union(asked).withColumn("d", F.size("v"))
    keys, tasks = ["b", "c", "d"], min(blocks * chunks, TASKS)
    group = F.col("b") * chunks + F.col("c")  # a task a group up to TASKS, however few bytes a group has
    dealt = both.repartitionById(tasks, F.pmod(group, F.lit(tasks)).cast("int")).sortWithinPartitions(*keys, "side").select(*keys, "side", "id", "mark", "check", "times", "v")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            b, c, d = (batch.column(i).to_numpy() for i in range(3))
            turn = np.flatnonzero((b[1:] != b[:-1]) | (c[1:] != c[:-1]) | (d[1:] != d[:-1])) + 1
            for lo, hi in zip([0, *turn.tolist()], [*turn.tolist(), batch.num_rows]):
                if now != (key := (b[lo], c[lo], d[lo])):
                    if now is not None:
                        yield from flush(held, now[2])
                    now, held = key, []
                held.append(batch.slice(lo, hi - lo))
        if now is not None:
            yield from flush(held, now[2])

    def flush(held: list[pa.RecordBatch], d: int) -> Iterator[pa.RecordBatch]:
        side, ids, mark, check, times = (np.concatenate([x.column(i).to_numpy() for x in held]) for i in range(3, 8))
        flat = np.concatenate([x.column(8).flatten().to_numpy(zero_copy_only=False) for x in held])
        v = flat.reshape(len(ids), d)
        asked, base = side == 1, side == 0
        if d and asked.any() and base.any():
            who, *columns = search(ids[base], v[base], ids[asked], v[asked])
            if len(who):
                yield pa.record_batch([pa.array(x[asked][who]) for x in (ids, mark, check, times)] + [pa.array(x) for x in columns], names=names)

    names = ["query_id", "mark", "check", "times", *(x.split()[0] for x in schema.split(", "))]
    return map_batches(dealt, run, f"query_id long, mark long, check long, times long, {schema}")


def ranked(found: DataFrame, k: int, **sums: str) -> DataFrame:
    """The k best of each query over all blocks with their rank, once for each row that asks; `sums` adds up columns over a query."""
    query = Window.partitionBy("query_id", "mark", "check")
    out = found.withColumn("rank", F.row_number().over(query.orderBy(F.desc("score"), "vec_id")))
    out = out.withColumns({name: F.sum(c).over(query) for name, c in sums.items()}).where(F.col("rank") <= k)
    return repeated(out, F.col("times")).select("query_id", "rank", "vec_id", "score", *sums)


def best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k largest scores, ties to smaller id."""
    return np.lexsort((ids, -scores))[:k]
