"""The pipeline's line stage on sites of few pages."""

import corpus_pipeline

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_ratio_decides_on_small_sites(spark):
    small = [(i, f"own {i}\nfooter", "small") for i in range(9)]
    fifty = [(100 + i, f"own {i}" + "\nfooter" * (i < 5) + "\nrare" * (i < 4), "fifty") for i in range(50)]
    single = [(1000, "alone\nfooter", "single")]
    d = spark.createDataFrame([(i, t, "en", s, len(t)) for i, t, s in small + fifty + single], DOCS)
    got = {r.doc_id: r.text for r in corpus_pipeline.lines(spark, d, "").collect()}
    assert all(got[i] == f"own {i}" for i in range(9))
    assert all(got[100 + i] == f"own {i}" + "\nrare" * (i < 4) for i in range(50))
    assert got[1000] == "alone\nfooter"
