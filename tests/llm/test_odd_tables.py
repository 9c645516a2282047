"""The pipeline and the operators on empty tables, nulls, repeated and long rows, and clashing names."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from stx.llm import annsearch, linededup, maxscore, mixing, nearcopies, packing, pieces, queries, ringshard, simhash, toxicity, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
ROWS = [(1, "a b c d e\nshared line", "s"), (1, "a b c d e\nshared line", "s"), (2, None, "s"), (3, "", None), (None, "x", None), (4, "é" * 30, "t"), (6, "\x0b\x1c  q", "é"), (7, "", "s")]
CLASH = ["__site", "__score", "__size", "__copy", "__id", "__mark", "__fate", "node", "root", "k", "fp", "component_id", "mark", "score", "ids", "a.b"]


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in rows], DOCS)


def folder(tmp_path, spark, docs, labels=()):
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(list(labels), "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    return f"file://{tmp_path}"


def test_pipeline_on_odd_rows(spark, tmp_path):
    d = frame(spark, ROWS * 2 + [(100 + i, f"plain words number {i} in a longer line of text", "u") for i in range(60)])
    for n, c in enumerate(CLASH):
        d = d.withColumn(c, F.lit(f"v{n}"))
    out = corpus_pipeline.run(spark, folder(tmp_path, spark, d, [(i, 1, i % 2) for i in range(100, 130)] + [(None, 1, 1), (3, None, None)]))
    assert all(r.decodes for r in out.collect()) and out.count() > 30


def test_pipeline_on_nothing(spark, tmp_path):
    assert corpus_pipeline.run(spark, folder(tmp_path, spark, frame(spark, []))).count() == 0


@pytest.mark.parametrize("stage", [s for s in corpus_pipeline.STAGES[:4]], ids=lambda s: s[0])
def test_stages_hand_columns_on(spark, tmp_path, stage):
    d = frame(spark, ROWS + [(100 + i, f"words {i} of text", "u") for i in range(30)])
    for n, c in enumerate(CLASH):
        d = d.withColumn(c, F.lit(f"v{n}"))
    out = stage[1](spark, d, folder(tmp_path, spark, frame(spark, [])))
    assert out.columns == d.columns
    assert all(r[c] == f"v{n}" for r in out.collect() for n, c in enumerate(CLASH))


def test_queries_on_empty_tables(spark, tmp_path):
    f = folder(tmp_path, spark, frame(spark, []))
    spark.createDataFrame([], "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    spark.createDataFrame([], "page_id long, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    assert {name: q(spark, f).count() for name, q in queries.queries().items()} == dict.fromkeys(queries.queries(), 0)


def test_a_very_long_text(spark):
    """A megabyte in one text, one line and one word; a million characters without a space."""
    words = " ".join(f"w{i % 997}" for i in range(200_000))
    d = frame(spark, [(1, words, "s"), (2, "x" * 200_000, "s"), (3, "short text here", "s"), (4, words + " end", "s")])
    assert linededup.drop_boilerplate(d, max_ratio=0.9).count() == 4
    got = {r.doc_id: r for r in pieces.encode_documents(d, pieces.load(), 2).collect()}
    assert all(r.decodes for r in got.values()) and got[1].n_pieces > 200_000
    assert nearcopies.drop_near_copies(d).count() == 3
    found = {r.doc_id: r.component_id for r in simhash.near_duplicates(d).collect()}
    assert found[1] == found[4] == 1 and found[3] == 3
    packed = packing.pack_documents(d, packing.load()).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    assert all(r.n > 0 for r in packed) and {r.doc_id for r in packed} == {1, 2, 3, 4}
    assert {r.doc_id: r.size for r in mixing.plan(d).collect()}[1] == 200_000
    assert toxicity.score_documents(d, spark.createDataFrame([(1, 1), (3, 0)], "doc_id long, toxic int")).count() == 4
    assert ringshard.shard_documents(d).count() == 4
    pages = d.select(F.col("doc_id").alias("page_id"), F.lit("http://a.b/c").alias("url"), F.col("text").alias("html"))
    assert {r.page_id: r.payload_bytes for r in warc.archive_and_read(pages).collect()}[2] == 200_000


def test_repeated_page_ids(spark):
    big = "p" * 1500
    pages = spark.createDataFrame([(1, "u", big), (1, "u", big), (2, "v", big), (1, "u", "small"), (None, None, None)], "page_id long, url string, html string")
    rows = warc.archive_and_read(pages).collect()
    assert len(rows) == 5 and sorted((r.page_id, r.record_type) for r in rows if r.payload_bytes == 1500) == [(1, "revisit"), (1, "revisit"), (2, "response")]


def test_searches_without_vectors(spark):
    none = spark.createDataFrame([(1, None), (2, [None]), (3, [float("nan")]), (None, [1.0])], "vec_id long, embedding array<double>")
    assert annsearch.nearest(none, F.lit(True)).count() == 0 and maxscore.top_scores(none, F.lit(True)).count() == 0


def test_ring_against_a_plain_walk(spark):
    """Every key's shard is one that a plain walk round the ring gives its slot, in the same numbers."""
    import collections

    shards, n = 5, 700
    df = spark.createDataFrame([(i if i % 3 else 0, i) for i in range(n)], "doc_id long, other long")
    slots, owner = ringshard.ring(shards)
    bits = slots.bit_length() - 1
    placed = ringshard.assign(df, "doc_id", shards).withColumn("h", F.xxhash64(F.lit("ring"), F.col("doc_id"))).collect()
    want, room, left = collections.Counter(), [n // shards + (s < n % shards) for s in range(shards)], collections.Counter((r.h % (1 << 64)) >> (64 - bits) for r in placed)
    for turn in range(shards):
        for slot in sorted(left):
            seen, at = [], slot
            while len(seen) <= turn:  # walk on, slot by slot, to the next shard not met before
                if at in owner and owner[at] not in seen:
                    seen.append(owner[at])
                at = (at + 1) % slots
            take = min(left[slot], room[seen[turn]])
            want[slot, seen[turn]] += take
            left[slot] -= take
            room[seen[turn]] -= take
    got = collections.Counter(((r.h % (1 << 64)) >> (64 - bits), r.shard) for r in placed)
    assert got == +want and len(placed) == n
    for s in range(shards):
        assert sorted(r.slot for r in placed if r.shard == s) == list(range(n // shards + (s < n % shards)))
