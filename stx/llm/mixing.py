"""Mixing sources to target weights.

Tokens are added up for each source, every source gets a target by water-filling its weight
under a cap, and the repetition rate is target over size. A document is emitted floor(rate)
times, and once more if a number drawn from its hash is below the fraction.

Defined results: a null text has size 0; a null source is a source of its own, last in order; a
source of no tokens has target 0 and its documents are not emitted; an empty table gives an empty
result; rows equal in key, source and text are numbered and each draws for itself, so that a row
that repeats often still comes near its share; other columns pass through untouched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stx.llm.common import before, columns_of, cut, join_small, named, own_prefix, repeated, word_count

WEIGHTS, SHARE, CAP = (3, 1, 2), 1.5, 2.0
UNIT = 4503599627370496.0  # 2^52: 13 hexadecimal digits of a hash


def mark(text: Column) -> Column:
    return F.coalesce(F.md5(text), F.lit("-"))


def draw(key: Column, marked: Column, number: Column, seed: int) -> Column:
    """A number in [0, 1) from a hash of key, text and number among equal rows, the same on each run."""
    whole = F.concat(F.lit(f"{seed}:"), F.coalesce(key.cast("string"), F.lit("-")), F.lit(":"), marked, F.lit(":"), number.cast("string"))
    return F.conv(F.substring(F.md5(whole), 1, 13), 16, 10).cast("long") / F.lit(UNIT)


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = SHARE, cap: float = CAP) -> DataFrame:
    """(source, source_size) to (source, source_size, target), one row a source.

    Weights repeat over the sources in order of code point, null last. Together the targets take
    `share` of all sizes; none exceeds `cap` times its source, and what is above goes to the
    others by weight. A source fills up when cap / weight is below the level that the budget
    left by smaller ones still reaches, so one ordered pass finds the level without iterating.
    Sources are ordered in ranges, so that no task holds them all, however many there are.
    """
    by_name = F.col("source").asc_nulls_last()
    placed = before(cut(sizes), [by_name], __i=F.lit(1).cast("long"))
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.col("__i") % len(weights) + 1).cast("int"))
    placed = cut(placed.withColumn("__w", w).withColumn("__cap", F.lit(float(cap)) * F.col("source_size")))
    size, total = placed.agg(F.sum("source_size"), F.sum("__w")).first()
    budget, total = float(share) * float(size or 0), total or 0.0
    placed = before(placed, [(F.col("__cap") / F.col("__w")).asc(), by_name], __c0=F.col("__cap"), __w0=F.col("__w"))
    full = F.col("__cap") * (F.lit(total) - F.col("__w0")) <= F.col("__w") * (F.lit(budget) - F.col("__c0"))
    placed = cut(placed.withColumn("__full", full))
    spent, gone = placed.where("__full").agg(F.sum("__cap"), F.sum("__w")).first()
    left, rest = budget - (spent or 0.0), total - (gone or 0.0)
    level = F.col("__w") * F.lit(left) / F.lit(rest) if rest else F.col("__cap")
    return placed.select("source", "source_size", F.when(F.col("__full"), F.col("__cap")).otherwise(level).alias("target"))


def copies(target: Column, source_size: Column, chance: Column) -> Column:
    rate = F.when(source_size > 0, target / source_size).otherwise(0.0)
    return F.floor(rate).cast("long") + F.when(chance < rate - F.floor(rate), 1).otherwise(0)


def plan(docs: DataFrame, key="doc_id", text="text", source="source", *, weights=WEIGHTS, share=SHARE, cap=CAP, seed=11) -> DataFrame:
    """One narrow row a document: doc_id, size, source_size, target, copies, taken."""
    narrow = docs.select(named(key).alias("doc_id"), named(source).alias("source"), word_count(named(text)).alias("size"), mark(named(text)).alias("mark"))
    equal = cut(narrow.groupBy(*narrow.columns).agg(F.count(F.lit(1)).alias("n")))
    per = cut(targets(equal.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size")), weights, share, cap))
    rows = repeated(equal, F.col("n"), number="own").withColumn("u", draw(F.col("doc_id"), F.col("mark"), F.col("own"), seed))
    out = join_small(rows.select("doc_id", "source", "size", "u"), per, ["source"]).withColumn("copies", copies(F.col("target"), F.col("source_size"), F.col("u")))
    return out.select("doc_id", "size", "source_size", "target", "copies", (F.col("size") * F.col("copies")).alias("taken"))


def numbered(docs: DataFrame, key: str, text: str, source: str, name: str) -> DataFrame:
    """The rows with their number among those equal in key, text and source, as `name`.

    Only groups of several rows are shuffled. They fold over all their columns first, so that a row
    that is there a billion times is one; what is left of a group is numbered over ranges of its
    rows, so that no task holds a group.
    """
    p = own_prefix(docs)
    keys = [named(key).alias(f"{p}k"), mark(named(text)).alias(f"{p}m"), named(source).alias(f"{p}s")]
    parts = [f"{p}k", f"{p}m", f"{p}s"]
    several = cut(docs.select(*keys).groupBy(*parts).agg(F.count(F.lit(1)).alias(f"{p}n")).where(F.col(f"{p}n") > 1))
    if several.isEmpty():
        return docs.withColumn(name, F.lit(0).cast("long"))
    found = join_small(docs.select("*", *keys), several, parts)
    alone = found.where(F.col(f"{p}n").isNull()).select(*columns_of(docs), F.lit(0).cast("long").alias(name))
    maps = [c for c, kind in docs.dtypes if kind.startswith("map")]
    again = found.where(F.col(f"{p}n").isNotNull()).drop(f"{p}n")
    again = again.withColumns({c: F.array_sort(F.map_entries(named(c))) for c in maps})  # maps cannot be grouped
    again = cut(again.groupBy(*columns_of(again)).agg(F.count(F.lit(1)).alias(f"{p}n")))
    again = again.withColumn(f"{p}h", F.xxhash64(*columns_of(docs)))
    again = cut(before(again, [F.col(c).asc() for c in (*parts, f"{p}h")], 50_000, **{f"{p}a": F.col(f"{p}n")}))
    start = again.groupBy(*parts).agg(F.min(f"{p}a").alias(f"{p}b"))
    again = repeated(join_small(again, cut(start), parts), F.col(f"{p}n"), number=f"{p}o")
    again = again.withColumn(name, F.col(f"{p}a") - F.col(f"{p}b") + F.col(f"{p}o"))
    again = again.withColumns({c: F.map_from_entries(named(c)) for c in maps})
    return alone.union(again.select(*columns_of(docs), name))


def mix(docs: DataFrame, key="doc_id", text="text", source="source", *, weights=WEIGHTS, share=SHARE, cap=CAP, seed=11) -> DataFrame:
    """The documents of the mix, each as often as the plan says, with the columns of the input."""
    sizes = docs.groupBy(named(source).alias("source")).agg(F.sum(word_count(named(text))).alias("source_size"))
    p = own_prefix(docs)
    per = cut(targets(sizes, weights, share, cap)).select(F.col("source").alias(f"{p}source"), F.col("source_size").alias(f"{p}size"), F.col("target").alias(f"{p}target"))
    rows = numbered(docs, key, text, source, f"{p}own")
    rows = rows.withColumn(f"{p}source", named(source)).withColumn(f"{p}u", draw(named(key), mark(named(text)), F.col(f"{p}own"), seed))
    times = copies(F.col(f"{p}target"), F.col(f"{p}size"), F.col(f"{p}u"))
    out = join_small(rows, per, [f"{p}source"])
    return repeated(out, times).select(*columns_of(docs))


SQL = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || substr(md5('11:' || coalesce(doc_id::VARCHAR, '-') || ':' || coalesce(md5(text), '-')
           || ':' || row_number() OVER (PARTITION BY doc_id, source, text) - 1), 1, 13))::BIGINT / 4503599627370496e0 AS u
  FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
w AS (SELECT *, [3e0, 1e0, 2e0][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT] AS w, 2e0 * source_size AS cap FROM s),
p AS (SELECT *, 1.5e0 * (sum(source_size) OVER ())::DOUBLE AS b, sum(w) OVER () AS t,
             coalesce(sum(cap) OVER q, 0e0) AS c0, coalesce(sum(w) OVER q, 0e0) AS w0
      FROM w WINDOW q AS (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
f AS (SELECT *, cap * (t - w0) <= w * (b - c0) AS is_full FROM p),
g AS (SELECT *, sum(CASE WHEN is_full THEN cap ELSE 0e0 END) OVER () AS spent, sum(CASE WHEN is_full THEN w ELSE 0e0 END) OVER () AS gone FROM f),
z AS (SELECT source, source_size, CASE WHEN is_full THEN cap ELSE w * (b - spent) / (t - gone) END AS target FROM g),
r AS (SELECT d.doc_id, d.size, z.source_size, z.target, d.u, CASE WHEN z.source_size > 0 THEN z.target / z.source_size ELSE 0e0 END AS rate
      FROM d JOIN z ON d.source IS NOT DISTINCT FROM z.source),
c AS (SELECT *, floor(rate)::BIGINT + CASE WHEN u < rate - floor(rate) THEN 1 ELSE 0 END AS copies FROM r)
SELECT doc_id, size, source_size, target, copies, size * copies AS taken FROM c
"""
