"""Small stand-ins for a dataset: summary, sample, histograms, Bloom filter, estimates, clusters.

All are one scan with partial aggregation; their size depends on a grid or a parameter, never on the
data.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stx.functions.sql import cell
from stx.types import Box, Summary, box_columns


def summary_frame(df: DataFrame) -> DataFrame:
    """One row: n, x0, y0, x1, y1, nbytes, npts, side_x, side_y."""
    b = box_columns(df)
    size = F.col("nbytes") if "nbytes" in b.columns else F.octet_length("geom") if "geom" in b.columns else F.lit(32)
    npts = F.col("npts") if "npts" in b.columns else F.lit(1)
    return b.agg(F.count(F.lit(1)).alias("n"), *[F.min(c).alias(c) for c in ("x0", "y0")], *[F.max(c).alias(c) for c in ("x1", "y1")], F.coalesce(F.sum(size), F.lit(0)).cast("long").alias("nbytes"),
                 F.coalesce(F.sum(npts), F.lit(0)).cast("long").alias("npts"), F.avg(F.col("x1") - F.col("x0")).alias("side_x"), F.avg(F.col("y1") - F.col("y0")).alias("side_y"))


def summarize(df: DataFrame) -> Summary:
    r = summary_frame(df).first()
    box = None if r.x0 is None else Box.of(r.x0, r.y0, r.x1, r.y1)
    return Summary(r.n, box, r.nbytes, r.npts, (r.side_x or 0.0, r.side_y or 0.0))


def mixer(key: Column, seed: int = 0, stream: int = 0) -> Column:
    """A number in [0, 1) from a counter: a 32-bit mixer in 64-bit arithmetic, the same in any engine.

    Counters from 2^32 on fold their high half in by a second round.
    """

    def rounds(a: Column) -> Column:
        m = 0xFFFFFFFF
        a = a.bitwiseAND(m)
        a = a.bitwiseXOR(F.shiftright(a, 16))
        a = (a * F.lit(0x21F0AAAD)).bitwiseAND(m)
        a = a.bitwiseXOR(F.shiftright(a, 15))
        a = (a * F.lit(0x735A2D97)).bitwiseAND(m)
        return a.bitwiseXOR(F.shiftright(a, 15))

    base = key.cast("long") + F.lit(7919 * seed + 104729 * stream)
    return rounds(rounds(F.shiftright(base, 32)) * F.when(base >= (1 << 32), 1).otherwise(0) + base.bitwiseAND(0xFFFFFFFF)) / F.lit(4294967296.0)


def mixers(key: Column, seed: int, first: int, count: int) -> Column:
    """The numbers of streams first, first + 1, ... as an array: one short plan for many streams."""
    m, start = 0xFFFFFFFF, key.cast("long") + F.lit(7919 * seed)

    def rounds(xs: Column) -> Column:
        xs = F.transform(xs, lambda a: a.bitwiseAND(m))
        xs = F.transform(xs, lambda a: (a.bitwiseXOR(F.shiftright(a, 16)) * F.lit(0x21F0AAAD)).bitwiseAND(m))
        xs = F.transform(xs, lambda a: (a.bitwiseXOR(F.shiftright(a, 15)) * F.lit(0x735A2D97)).bitwiseAND(m))
        return F.transform(xs, lambda a: a.bitwiseXOR(F.shiftright(a, 15)))

    base = F.transform(F.sequence(F.lit(first), F.lit(first + count - 1)), lambda s: start + s * F.lit(104729))
    high = rounds(F.transform(base, lambda b: F.shiftright(b, 32)))
    whole = F.zip_with(base, high, lambda b, h: h * F.when(b >= (1 << 32), 1).otherwise(0) + b.bitwiseAND(m))
    return F.transform(rounds(whole), lambda a: a / F.lit(4294967296.0))


def mixer_sql(key: str, seed: int = 0, stream: int = 0) -> str:
    """The same number as SQL, for keys below 2^32."""
    a = f"(({key} + {7919 * seed + 104729 * stream}) & 4294967295)"
    for shift, times in ((16, 0x21F0AAAD), (15, 0x735A2D97)):
        a = f"((xor({a}, {a} >> {shift}) * {times}) & 4294967295)"
    return f"xor({a}, {a} >> 15) / 4294967296e0"


def sample(df: DataFrame, ratio: float, seed: int = 0) -> DataFrame:
    return df.sample(False, ratio, seed)


def sample_n(df: DataFrame, k: int, seed: int = 0, key: str = "fid") -> DataFrame:
    """k rows at random, the same on each run: those of the smallest mixed keys."""
    return df.orderBy(mixer(F.col(key), seed), key).limit(k)


def first_k(df: DataFrame, k: int) -> DataFrame:
    return df.limit(k)


def histogram(df: DataFrame, grid: tuple[int, int], box: Box, weight: str = "count") -> DataFrame:
    """(cx, cy, w): records, or their bytes, by the cell of their centre; those outside the box are left out."""
    b, (nx, ny), (wx, wy) = box_columns(df), grid, box.sides
    x, y = (F.col("x0") + F.col("x1")) / 2.0, (F.col("y0") + F.col("y1")) / 2.0
    inside = (x >= box.lo[0]) & (x <= box.hi[0]) & (y >= box.lo[1]) & (y <= box.hi[1])
    w = F.count(F.lit(1)) if weight == "count" else F.sum("nbytes")
    return b.where(inside).groupBy(cell(x, box.lo[0], wx / nx, nx).alias("cx"), cell(y, box.lo[1], wy / ny, ny).alias("cy")).agg(w.cast("long").alias("w"))


def histogram_prefix(h: DataFrame, grid: tuple[int, int]) -> DataFrame:
    """(cx, cy, s): the weight of all cells up to and including each, over the whole grid."""
    spark = h.sparkSession
    full = spark.range(grid[0]).select(F.col("id").cast("int").alias("cx")).crossJoin(spark.range(grid[1]).select(F.col("id").cast("int").alias("cy")))
    dense = full.join(h, ["cx", "cy"], "left").fillna(0, ["w"])
    column = dense.withColumn("c", F.sum("w").over(Window.partitionBy("cx").orderBy("cy").rowsBetween(Window.unboundedPreceding, 0)))
    return column.select("cx", "cy", F.sum("c").over(Window.partitionBy("cy").orderBy("cx").rowsBetween(Window.unboundedPreceding, 0)).alias("s"))


def prefix_count(p: DataFrame, x0: int, y0: int, x1: int, y1: int) -> int:
    """Weight of the cells x0..x1, y0..y1 (inclusive), from four rows."""
    want = {(x1, y1): 1, (x0 - 1, y1): -1, (x1, y0 - 1): -1, (x0 - 1, y0 - 1): 1}
    rows = p.where(F.col("cx").isin([c[0] for c in want]) & F.col("cy").isin([c[1] for c in want])).collect()  # 9 rows at most
    return sum(want.get((r.cx, r.cy), 0) * r.s for r in rows)


def euler_histogram(df: DataFrame, grid: tuple[int, int], box: Box) -> DataFrame:
    """(kind, cx, cy, w): boxes over faces f, inner vertical edges v, horizontal edges h and vertices x.

    Each record leaves four signed corner marks for each kind, whatever its size; running sums over
    the grid turn marks into counts.
    """
    b, (nx, ny), (wx, wy) = box_columns(df), grid, box.sides
    c = {"a": cell(F.col("x0"), box.lo[0], wx / nx, nx), "b": cell(F.col("y0"), box.lo[1], wy / ny, ny), "c": cell(F.col("x1"), box.lo[0], wx / nx, nx), "d": cell(F.col("y1"), box.lo[1], wy / ny, ny)}
    inside = (F.col("x0") <= box.hi[0]) & (F.col("x1") >= box.lo[0]) & (F.col("y0") <= box.hi[1]) & (F.col("y1") >= box.lo[1])
    s = b.where(inside).select(*[v.alias(k) for k, v in c.items()])

    def marks(kind: str, dx: int, dy: int) -> list[Column]:
        """Signed corners of the index range of this kind: inner edges run one short on their axis."""
        x0, x1 = F.col("a"), F.col("c") - dx
        y0, y1 = F.col("b"), F.col("d") - dy
        return [F.struct(F.lit(kind).alias("kind"), x.alias("cx"), y.alias("cy"), F.lit(w).alias("w")) for x, y, w in ((x0, y0, 1), (x1 + 1, y0, -1), (x0, y1 + 1, -1), (x1 + 1, y1 + 1, 1))]

    all_marks = F.array(*marks("f", 0, 0), *marks("v", 1, 0), *marks("h", 0, 1), *marks("x", 1, 1))
    m = s.select(F.explode(all_marks).alias("m")).select("m.*").groupBy("kind", "cx", "cy").agg(F.sum("w").alias("w"))
    spark = df.sparkSession
    full = spark.range(nx).select(F.col("id").cast("int").alias("cx")).crossJoin(spark.range(ny).select(F.col("id").cast("int").alias("cy"))).crossJoin(spark.createDataFrame([("f",), ("v",), ("h",), ("x",)], "kind string"))
    dense = full.join(m, ["kind", "cx", "cy"], "left").fillna(0, ["w"])
    column = dense.withColumn("c", F.sum("w").over(Window.partitionBy("kind", "cx").orderBy("cy").rowsBetween(Window.unboundedPreceding, 0)))
    return column.select("kind", "cx", "cy", F.sum("c").over(Window.partitionBy("kind", "cy").orderBy("cx").rowsBetween(Window.unboundedPreceding, 0)).alias("w"))


def euler_count(h: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, n): exact numbers of boxes that meet the cell ranges (qid, a, b, c, d), inclusive."""
    inner = (F.col("cx") >= F.col("a")) & (F.col("cy") >= F.col("b"))
    upto = (F.col("cx") <= F.col("c") - F.when(F.col("kind").isin("v", "x"), 1).otherwise(0)) & (F.col("cy") <= F.col("d") - F.when(F.col("kind").isin("h", "x"), 1).otherwise(0))
    sign = F.when(F.col("kind").isin("f", "x"), 1).otherwise(-1)
    return F.broadcast(queries).join(h, inner & upto).groupBy("qid").agg(F.sum(sign * F.col("w")).alias("n"))


def bloom_build(df: DataFrame, key: str, n: int, fpp: float = 0.01) -> tuple[DataFrame, int, int]:
    """(bucket, bits) rows of a bitmap, with the numbers of bits and hashes; `n` keys at a false positive rate."""
    bits = max(1024, math.ceil(-n * math.log(fpp) / math.log(2) ** 2))
    hashes = max(1, round(bits / n * math.log(2)))
    place = F.explode(F.array(*[F.pmod(F.xxhash64(F.lit(i), key), F.lit(bits)) for i in range(hashes)]))
    marks = df.select(place.alias("p")).select(F.bitmap_bucket_number("p").alias("bucket"), F.bitmap_bit_position("p").alias("b"))
    return marks.groupBy("bucket").agg(F.bitmap_construct_agg("b").alias("bits")), bits, hashes


def bloom_probe(df: DataFrame, key: str, bloom: tuple[DataFrame, int, int]) -> DataFrame:
    """The rows that may be in the set: no row of the set is lost.

    The bitmap is broadcast as one map; its size is fixed by n and fpp at building.
    """
    words, bits, hashes = bloom
    one = words.agg(F.map_from_entries(F.collect_list(F.struct("bucket", "bits"))).alias("__bloom"))
    cond = F.lit(True)
    for i in range(hashes):
        p = F.pmod(F.xxhash64(F.lit(i), key), F.lit(bits))
        word = F.col("__bloom")[F.bitmap_bucket_number(p)]
        byte = F.conv(F.hex(F.substring(word, (F.floor(F.bitmap_bit_position(p) / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
        cond = cond & F.coalesce(byte.bitwiseAND(F.call_function("shiftleft", F.lit(1), F.pmod(F.bitmap_bit_position(p), F.lit(8)).cast("int"))) > 0, F.lit(False))
    return df.crossJoin(F.broadcast(one)).where(cond).drop("__bloom")


def estimate_range(h: DataFrame, queries: DataFrame, grid: tuple[int, int], box: Box) -> DataFrame:
    """(qid, est) for boxes (qid, x0, y0, x1, y1): cell weights by the share of the cell that is covered."""
    (nx, ny), (wx, wy) = grid, box.sides
    cw, ch = wx / nx, wy / ny

    def share(c: str, lo: float, w: float, a: str, b: str) -> Column:
        left = F.lit(lo) + F.col(c) * F.lit(w)
        return F.greatest(F.lit(0.0), F.least(F.col(b), left + F.lit(w)) - F.greatest(F.col(a), left)) / F.lit(w)

    return F.broadcast(queries).crossJoin(h).groupBy("qid").agg(F.sum(F.col("w") * share("cx", box.lo[0], cw, "x0", "x1") * share("cy", box.lo[1], ch, "y0", "y1")).alias("est"))


def estimate_join(h1: DataFrame, h2: DataFrame, sides1: tuple[float, float], sides2: tuple[float, float], cell_sides: tuple[float, float]) -> float:
    """Expected number of meeting pairs, from two histograms of one grid and mean side lengths."""
    p = min(1.0, (sides1[0] + sides2[0]) / cell_sides[0]) * min(1.0, (sides1[1] + sides2[1]) / cell_sides[1])
    r = h1.join(h2.withColumnRenamed("w", "w2"), ["cx", "cy"]).agg(F.sum(F.col("w") * F.col("w2") * F.lit(p))).first()
    return float(r[0] or 0.0)


def cluster(h: DataFrame, k: int, iters: int = 20, seed: int = 0, start: list[tuple[float, float]] | None = None) -> list[tuple[float, float, float]]:
    """Weighted k-means over histogram cells (their number is the grid's): centres and weights.

    Centres begin at `start`, or are drawn one by one away from those before; ties go to the first.
    """
    rows = h.orderBy("cx", "cy").collect()
    p, w = np.array([(r.cx + 0.5, r.cy + 0.5) for r in rows]).reshape(-1, 2), np.array([float(r.w) for r in rows])
    if not len(p):
        return []
    rng = np.random.default_rng(seed)
    centres = np.array(start, float) if start else p[[rng.choice(len(p), p=w / w.sum())]]
    while not start and len(centres) < min(k, len(p)):
        d = ((p[:, None] - centres[None]) ** 2).sum(axis=2).min(axis=1) * w
        centres = np.vstack((centres, p[rng.choice(len(p), p=d / d.sum())]))
    for _ in range(iters):
        own = ((p[:, None] - centres[None]) ** 2).sum(axis=2).argmin(axis=1)
        centres = np.array([np.average(p[own == i], axis=0, weights=w[own == i]) if (own == i).any() else c for i, c in enumerate(centres)])
    own = ((p[:, None] - centres[None]) ** 2).sum(axis=2).argmin(axis=1)
    return [(float(c[0]), float(c[1]), float(w[own == i].sum())) for i, c in enumerate(centres)]


def spread_of(h: DataFrame, centres: list[tuple[float, float]]) -> float:
    """Weighted squared distance of all cells from their nearest centre."""
    near = F.least(*[(F.col("cx") + 0.5 - x) * (F.col("cx") + 0.5 - x) + (F.col("cy") + 0.5 - y) * (F.col("cy") + 0.5 - y) for x, y in centres], F.lit(float("inf")))
    return float(h.agg(F.sum(F.col("w") * near)).first()[0] or 0.0)


def distinct_keys(df: DataFrame, key: str) -> DataFrame:
    return df.agg(F.approx_count_distinct(key).alias("n"))


def distinct_sketch(df: DataFrame, key: str, by: list[str] = (), bits: int = 12) -> DataFrame:
    """A mergeable sketch of the distinct keys of each group; `distinct_of` merges and reads them."""
    return df.groupBy(*by).agg(F.hll_sketch_agg(key, F.lit(bits)).alias("sketch"))


def distinct_of(sketches: DataFrame, by: list[str] = ()) -> DataFrame:
    return sketches.groupBy(*by).agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("n"))


def frequency_sketch(df: DataFrame, key: str, eps: float = 0.001, confidence: float = 0.99, seed: int = 1) -> DataFrame:
    """A count-min sketch of a key, as bytes: one small row."""
    return df.agg(F.count_min_sketch(F.col(key), F.lit(eps), F.lit(confidence), F.lit(seed)).alias("sketch"))


def quantiles(df: DataFrame, column: str, shares: list[float], accuracy: int = 10_000) -> DataFrame:
    return df.agg(F.percentile_approx(column, shares, accuracy).alias("q"))


def heavy_hitters(df: DataFrame, key: str, share: float) -> DataFrame:
    """Keys of at least a share of all rows, exactly: candidates and counts in one partial aggregation."""
    total = df.agg(F.count(F.lit(1)).alias("__all"))
    return df.groupBy(key).agg(F.count(F.lit(1)).alias("n")).crossJoin(F.broadcast(total)).where(F.col("n") >= F.col("__all") * share).drop("__all")


class Catalog:
    """Summaries of many datasets as a DataFrame, found by word, box and time."""

    schema = "name string, tags array<string>, n long, x0 double, y0 double, x1 double, y1 double, t0 timestamp_ntz, t1 timestamp_ntz, path string"

    def __init__(self, spark):
        self.spark, self.frame = spark, spark.createDataFrame([], self.schema)

    def register(self, df: DataFrame, name: str, tags: list[str] = (), path: str = "") -> None:
        s = summary_frame(df)
        if "t" in df.columns:
            t = df.agg(F.min("t").cast("timestamp_ntz").alias("t0"), F.max("t").cast("timestamp_ntz").alias("t1"))
        else:
            t = self.spark.sql("SELECT CAST(NULL AS TIMESTAMP_NTZ) AS t0, CAST(NULL AS TIMESTAMP_NTZ) AS t1")
        row = s.crossJoin(t).select(F.lit(name).alias("name"), F.array(*[F.lit(x) for x in tags]).cast("array<string>").alias("tags"), "n", "x0", "y0", "x1", "y1", "t0", "t1", F.lit(path).alias("path"))
        self.frame = self.frame.union(row)

    def find(self, keyword: str | None = None, box: Box | None = None, t_range: tuple | None = None) -> DataFrame:
        out = self.frame
        if keyword:
            out = out.where(F.lower("name").contains(keyword.lower()) | F.exists("tags", lambda t: F.lower(t).contains(keyword.lower())))
        if box:
            out = out.where((F.col("x0") <= box.hi[0]) & (F.col("x1") >= box.lo[0]) & (F.col("y0") <= box.hi[1]) & (F.col("y1") >= box.lo[1]))
        if t_range:
            out = out.where((F.col("t0") <= F.lit(t_range[1])) & (F.col("t1") >= F.lit(t_range[0])))
        return out
