"""The pipeline's stages, their effect and order."""

import collections

import corpus_pipeline
from stx.llm import queries
from stx.llm.common import table


def test_queries_and_sql_agree(spark, sf, duck):
    for name, sql in queries.oracle_sql().items():
        a = queries.queries()[name](spark, sf).toPandas()
        b = duck.sql(sql).df()[list(a.columns)]
        keys = list(a.columns)
        a, b = (x.sort_values(keys).reset_index(drop=True) for x in (a, b))
        assert len(a) == len(b) and all(((a[c] == b[c]) | (a[c].isna() & b[c].isna())).all() for c in keys), name


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    columns, counts = docs.columns, [docs.count()]
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        docs = stage(spark, docs, sf)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert docs.columns == columns, name
        docs = docs.checkpoint()
        counts.append(docs.count())
    assert counts[1] <= counts[0] and counts[2] == counts[1] and counts[3] < counts[2]
    assert all(r.decodes for r in docs.select("decodes").collect())


def test_run_is_its_stages(spark, sf):
    want = table(spark, sf, "documents")
    for _, stage in corpus_pipeline.STAGES:
        want = stage(spark, want, sf).checkpoint()
    got = corpus_pipeline.run(spark, sf)
    key = lambda d: collections.Counter((r.doc_id, r.n_pieces, r.score) for r in d.select("doc_id", "n_pieces", "score").collect())
    assert key(got) == key(want)
