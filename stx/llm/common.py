"""What the operators of this subpackage share: reading tables, cutting lineage, small joins."""

from __future__ import annotations

import ctypes
import gc
import tempfile
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Most rows and bytes of a side that is broadcast; beyond either the callers join by shuffle.
BROADCAST_ROWS, BROADCAST_BYTES = 200_000, 32 << 20
#: Bytes of an Arrow batch between Spark and a Python worker.
BATCH_BYTES = 4 << 20
#: Salts of the shuffle join that replaces a broadcast.
SALTS = 64


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it.

    Only a local master without a setting gets a temporary folder of its own.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        named = f"file://{tempfile.mkdtemp(prefix='stx-')}"
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(named)
    return named


def cut(df: DataFrame) -> DataFrame:
    """The same rows, kept in the shared folder, so that a lost executor costs no recomputation."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def own_prefix(*frames: DataFrame) -> str:
    """A prefix that no column of the frames begins with, for names of one's own."""
    taken, prefix = [c.lower() for df in frames for c in df.columns], "__"
    while any(c.startswith(prefix) for c in taken):
        prefix += "_"
    return prefix


def named(name: str) -> Column:
    """A column by its whole name, whatever characters that holds."""
    return F.col("`" + name.replace("`", "``") + "`")


def columns_of(df: DataFrame) -> list[Column]:
    return [named(c) for c in df.columns]


def row_bytes(df: DataFrame) -> Column:
    """About what a row takes in memory; arrays, maps and structs count all that they hold."""
    out = F.lit(16 * len(df.columns)).cast("long")
    for c, kind in df.dtypes:
        if kind in ("string", "binary"):
            out = out + F.coalesce(F.octet_length(named(c)), F.lit(0))
        elif kind.startswith(("array", "map", "struct")):
            out = out + 2 * F.length(F.to_json(F.struct(named(c))))
    return out


def fits(df: DataFrame, most: int = BROADCAST_ROWS, most_bytes: int = BROADCAST_BYTES) -> bool:
    """Whether a table is small enough to broadcast, by its counted rows and bytes."""
    n, size = df.agg(F.count(F.lit(1)), F.coalesce(F.sum(row_bytes(df)), F.lit(0))).first()
    return n <= most and size <= most_bytes


def join_small(large: DataFrame, small: DataFrame, keys: list[str], how: str = "left", most: int = BROADCAST_ROWS, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Null-safe join with a table of one row for each key.

    `small` is counted first. Up to `most` rows and `most_bytes` it is broadcast; beyond, its rows are
    copied to SALTS salts and the large side is salted, so that a hot key is spread over as many tasks.
    Both sides keep their columns; the keys of `small` go.
    """
    p = own_prefix(large, small)
    right = small.select(*[named(k).alias(f"{p}r_{k}") for k in keys], *[named(c) for c in small.columns if c not in keys])
    on = [named(k).eqNullSafe(F.col(f"{p}r_{k}")) for k in keys]
    if fits(small, most, most_bytes):
        out = large.join(F.broadcast(right), on, how)
    else:
        right = right.withColumn(f"{p}rsalt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        salt = F.pmod(F.xxhash64(*[named(c) for c, kind in large.dtypes if "map<" not in kind and kind != "variant"]), F.lit(SALTS)).cast("int")
        out = large.withColumn(f"{p}salt", salt).join(right, [*on, F.col(f"{p}salt") == F.col(f"{p}rsalt")], how).drop(f"{p}salt", f"{p}rsalt")
    return out.drop(*[f"{p}r_{k}" for k in keys])


def before(df: DataFrame, order: list[Column], each: int = 1_000_000, **sums: Column) -> DataFrame:
    """Sums over all rows ahead in a total order, as new columns of doubles or longs.

    Rows are dealt into ranges of about `each` rows in that order; a range is summed in its own task
    and only one row of totals a range reaches the driver, so no task sees the whole table.
    """
    p = own_prefix(df)
    ranges = max(1, -(-df.count() // each))
    dealt = cut(df.repartitionByRange(ranges, *order).withColumn(f"{p}range", F.spark_partition_id()))
    added = [F.sum(x).alias(n) for n, x in sums.items()]
    run, heads = dict.fromkeys(sums, 0), []
    for r, *values in dealt.groupBy(f"{p}range").agg(*added).orderBy(f"{p}range").collect():  # one row a range
        heads.append((r, *run.values()))
        run = {n: run[n] + v for n, v in zip(sums, values)}
    kinds = dict(dealt.agg(*added).dtypes)
    ahead = Window.partitionBy(f"{p}range").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    out = dealt.withColumns({n: F.coalesce(F.sum(x).over(ahead), F.lit(0).cast(kinds[n])) for n, x in sums.items()})
    if len(heads) > 1:
        heads = [(r, *(float(v) if kinds[n] == "double" else int(v) for n, v in zip(sums, values))) for r, *values in heads]
        table = df.sparkSession.createDataFrame(heads, ", ".join([f"{p}r int", *[f"{p}h_{n} {kinds[n]}" for n in sums]]))
        out = out.join(F.broadcast(table), F.col(f"{p}range") == F.col(f"{p}r"))
        out = out.withColumns({n: F.col(n) + F.col(f"{p}h_{n}") for n in sums})
    return out.select(*columns_of(df), *sums)


def repeated(df: DataFrame, times: Column, step: int = 4096, number: str | None = None) -> DataFrame:
    """Each row `times` times (no row below 1), by arrays of at most `step` numbers, however large `times` is.

    `number` names a column for the copy's number, from 0.
    """
    p = own_prefix(df)
    n, part, copy = f"{p}n", f"{p}part", f"{p}copy"
    whole = df.withColumn(n, times.cast("long")).where(F.col(n) > 0)
    parts = whole.withColumn(part, F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col(n) - 1) / step))))
    left = F.least(F.lit(step).cast("long"), F.col(n) - F.col(part) * step)
    out = parts.withColumn(copy, F.explode(F.sequence(F.lit(1).cast("long"), left)))
    return out.select(*columns_of(df), *([(F.col(part) * step + F.col(copy) - 1).alias(number)] if number else []))


def map_batches(df: DataFrame, run: Callable, schema) -> DataFrame:
    """mapInArrow in batches of at most BATCH_BYTES, since whole texts have no bound by number.

    The runtime setting stays with the session, where the plan is carried out; a smaller one is kept.
    """
    spark, setting = df.sparkSession, "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(setting)) > BATCH_BYTES:
        spark.conf.set(setting, f"{BATCH_BYTES}b")
    if any(set(c) & set(".`") for c in df.columns):  # mapInArrow takes such names apart; batches go by place
        df = df.toDF(*(f"_{i}" for i in range(len(df.columns))))
    return df.mapInArrow(lean(run), schema)


def lean(run: Callable) -> Callable:
    """The same map over Arrow batches, but what it held goes back to the system when it ends.

    Python workers are used again for other tasks, so memory that a task leaves behind would add up.
    """

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):  # of the C library, where it has one
                trim(0)

    return over


def word_count(text: Column) -> Column:
    """Number of runs of bytes other than the six ASCII white spaces; null counts 0."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")
