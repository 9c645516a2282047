"""Every one of the N best segmentations comes out of the operator."""

import numpy as np
import pyarrow as pa
import pytest

from stx.llm import pieces


@pytest.mark.parametrize("n", [1, 2, 5])
def test_rows_hold_all_segmentations(spark, n):
    model = pieces.load()
    texts = ["the cat", "a b  c", "éù\x00x", "☃ y", "word " * 900, None, "", "Of orea nt lyeaing thre"]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = {r.doc_id: r for r in pieces.encode_documents(d, model, n).withColumn("all", pieces.whole_ids()).collect()}
    for i, t in enumerate(texts):
        r = rows[i]
        found = pieces.Lattices(model).nbest(pa.array([t], pa.string()), n)[0]
        assert r.ids == found.ids.tolist() and r.score == found.score and r.decodes
        assert r.all == found.whole() and [o.score for o in r.others] == [s for s, _ in found.others]
        assert r.other_scores == [o.score for o in r.others]
        assert len({tuple(w) for w in r.all}) == len(r.all) and all(pieces.decode(model, w) == (t or "") for w in r.all)
    assert len(rows[4].others) == n - 1


def test_decodes_sees_the_others(spark, monkeypatch):
    model, plain = pieces.load(), pieces.Lattices.nbest
    wrong = lambda found: pieces.Segmented(found.ids, found.score, [(x, [(a, c, (*new, 300)) for a, c, new in y]) for x, y in found.others])
    monkeypatch.setattr(pieces.Lattices, "nbest", lambda self, texts, n: [wrong(f) for f in plain(self, texts, n)])
    monkeypatch.setattr(pieces, "map_batches", lambda df, run, schema: next(run(iter([pa.record_batch([pa.array([1]), pa.array(["the cat"])], names=["doc_id", "text"])]))))

    class Rows:
        """Stands for a table; the task's function runs here, where the change is seen."""

        dtypes = [("doc_id", "bigint"), ("text", "string")]
        select = lambda self, *c: self

    assert pieces.encode_documents(Rows(), model).column("decodes").to_pylist() == [False]


def test_words_and_texts_cut_alike(spark):
    """Texts that Arrow cuts at spaces have the segmentations of those cut one by one."""
    model = pieces.load()
    texts = ["a b", "two\nlines here", "é ☃ x\x00y z", " lead", "trail ", "in  side", "▁ mark", None, "", "x", "same same same"]
    whole = pieces.Lattices(model).nbest(pa.array(texts, pa.string()), 4)
    for t, w in zip(texts, whole):
        chunks = model.chunks(pieces.SPACE + t.replace(" ", pieces.SPACE)) if t else []
        best = [pieces.solve(model, c, 1)[0] for c in chunks]
        assert w.ids.tolist() == [i for b in best for i in b[1]] and w.score == pytest.approx(sum(b[0] for b in best), abs=1e-9)
        assert pieces.decode(model, w.ids.tolist()) == (t or "").replace(pieces.SPACE, " ")
