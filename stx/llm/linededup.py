"""Line dedup by site-relative frequency, in DataFrame functions alone.

Documents are grouped by site. The share of a site's documents that hold a line decides: a line in
more than `max_ratio` of them, and in `min_pages` at least, is boilerplate of that site and goes.
The floor of two pages asks only that a line repeats, so the ratio decides at every size.
Counting by site and line combines before the shuffle, so that a line in every document costs one
row a task. What comes out is short: a site has at most (distinct lines a document) / max_ratio
boilerplate lines, whatever its size.

Defined results: blank lines are structure and are neither counted nor dropped; a null text stays
null and counts as a document of its site; a null site is a site of its own; a document that loses
all lines keeps its row with an empty text; lines end at \n alone and a line counts once in each
document; an empty table gives an empty result; other columns pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stx.llm.common import columns_of, cut, join_small, named, own_prefix

#: A line on more than one page in twelve or so of a site is taken for the site's own; callers set another share.
MAX_RATIO, MIN_PAGES, BUCKET = 0.08, 2, 8
def mark(line: Column) -> Column:
    """128 bits that stand for a line."""
    return F.struct(F.xxhash64(line).alias("a"), F.xxhash64(F.lit("line"), line).alias("b"))


def boilerplate(docs: DataFrame, site: str, text: str, max_ratio: float = MAX_RATIO, min_pages: int = MIN_PAGES) -> DataFrame:
    """(site, marks): for each site that has some, the marks of its boilerplate lines.

    `marks` is an array of buckets of about BUCKET marks; a mark lies in the bucket that its first
    half names, so that a line is looked up in one short bucket, however many marks a site has.
    """
    pages = cut(docs.groupBy(named(site).alias("site")).agg(F.count(F.lit(1)).alias("pages")))
    lines = docs.select(named(site).alias("site"), F.explode(F.array_distinct(F.split(named(text), "\n", -1))).alias("line"))
    lines = lines.where(F.trim("line") != "").select("site", mark(F.col("line")).alias("mark"))
    counts = lines.groupBy("site", "mark.a", "mark.b").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_pages)
    often = cut(join_small(counts, pages, ["site"], "inner").where(F.col("n") / F.col("pages") > max_ratio).select("site", "a", "b"))
    sizes = cut(often.groupBy("site").agg(F.ceil(F.count(F.lit(1)) / BUCKET).cast("int").alias("buckets")))
    every = sizes.select("site", F.explode(F.sequence(F.lit(0), F.col("buckets") - 1)).alias("i"), F.lit(None).cast("struct<a:long,b:long>").alias("m"))
    placed = join_small(often, sizes, ["site"], "inner").select("site", F.pmod("a", "buckets").cast("int").alias("i"), F.struct("a", "b").alias("m"))
    filled = every.union(placed).groupBy("site", "i").agg(F.collect_list("m").alias("m"))  # nulls only keep their bucket's place
    return filled.groupBy("site").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "m"))), lambda x: x["m"]).alias("marks"))


def drop_boilerplate(docs: DataFrame, site: str = "source", text: str = "text", *, max_ratio: float = MAX_RATIO, min_pages: int = MIN_PAGES, dropped: str | None = None) -> DataFrame:
    """The documents without their site's boilerplate; `dropped` names a column for the number of lines."""
    p = own_prefix(docs)
    own, held, kept = f"{p}site", f"{p}marks", f"{p}kept"
    marks = cut(boilerplate(docs, site, text, max_ratio, min_pages)).select(F.col("site").alias(own), F.col("marks").alias(held))
    out = join_small(docs.withColumn(own, named(site)), marks, [own])
    lines = F.split(named(text), "\n", -1)
    known = lambda m: F.array_contains(F.get(F.col(held), F.pmod(m["a"], F.size(held)).cast("int")), m)
    out = out.withColumn(kept, F.when(F.col(held).isNotNull(), F.filter(lines, lambda line: (F.trim(line) == "") | ~known(mark(line)))))
    if dropped:
        out = out.withColumn(dropped, F.coalesce(F.size(lines) - F.size(kept), F.lit(0)).cast("long"))
    out = out.withColumn(text, F.coalesce(F.array_join(kept, "\n"), named(text)))
    return out.select(*columns_of(docs), *[dropped] * bool(dropped))


SQL = r"""
WITH d AS (SELECT doc_id, source, text, string_split(text, chr(10)) AS lines FROM documents),
p AS (SELECT source, count(*) AS pages FROM documents GROUP BY source),
x AS (SELECT source, unnest(list_distinct(lines)) AS line FROM d),
b AS (SELECT x.source, x.line FROM x JOIN p ON x.source IS NOT DISTINCT FROM p.source WHERE trim(x.line, ' ') <> ''
      GROUP BY x.source, x.line, p.pages HAVING count(*) >= 2 AND count(*) / p.pages > 0.08e0),
m AS (SELECT source, list(line) AS marks FROM b GROUP BY source),
k AS (SELECT d.doc_id, d.source, d.text, d.lines, m.marks,
             list_filter(d.lines, lambda l: trim(l, ' ') = '' OR NOT list_contains(m.marks, l)) AS kept
      FROM d LEFT JOIN m ON d.source IS NOT DISTINCT FROM m.source)
SELECT doc_id, source, CASE WHEN marks IS NULL THEN text ELSE array_to_string(kept, chr(10)) END AS text,
       CASE WHEN marks IS NULL OR text IS NULL THEN 0 ELSE len(lines) - len(kept) END::BIGINT AS dropped_lines
FROM k
"""
