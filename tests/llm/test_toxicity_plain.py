"""Scores against a plain version of windows, gains and curve; the fit's bounds."""

import math
import zlib
from collections import namedtuple

import numpy as np
import zstandard
from pyspark.sql import functions as F

from stx.llm import toxicity
from stx.llm.common import table


def plain_score(model, text):
    """One text, window by window, with compressors of its own."""
    words = (text or "").encode("utf-8").lower().split()
    body = b" " + b" ".join(words) + b" "
    level = zstandard.ZstdCompressionParameters.from_level(toxicity.LEVEL, write_content_size=0, write_checksum=0, write_dict_id=0)
    sizes = []
    for content in (model.ordinary, model.toxic):
        made = zstandard.ZstdCompressor(dict_data=zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT), compression_params=level)
        own, at = [], 0
        while True:
            own.append(len(made.compress(body[at : at + 64])))
            at += 48
            if at >= max(1, len(body) - 16):
                break
        sizes.append(own)
    g = sorted(a - b for a, b in zip(*sizes))
    x = [g[-1], sum(g[-3:]) / len(g[-3:]), sum(g[-10:]), sum(g), sum(g) / len(g), sum(v >= 4 for v in g), math.log(len(g)), sum(max(v, 0) for v in g) / len(g)]
    z = model.weights[-1] + sum(w * (v - m) / s for w, v, m, s in zip(model.weights, x, model.mean, model.scale))
    return 1 / (1 + math.exp(-z))


def test_scores_are_the_plain_ones(spark, sf):
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    model = toxicity.train(docs, labels)
    got = {r.doc_id: r for r in toxicity.score_documents(docs, labels).collect()}
    texts = {r.doc_id: r.text for r in docs.collect()}
    assert len(got) == len(texts)
    for i, t in texts.items():
        assert abs(got[i].score - plain_score(model, t)) < 1e-9
        assert got[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1) and got[i].predicted == (got[i].score >= 0.7)


def test_held_out_labels_teach_nothing(spark, sf):
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    turned = labels.withColumn("toxic", F.when(toxicity.held_out(F.col("doc_id")), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert toxicity.train(docs, labels) == toxicity.train(docs, turned)


def test_sample_is_bounded_by_bytes():
    row = namedtuple("row", "bytes")
    assert [r.bytes for r in toxicity.within([row(5), row(20), row(4), row(2)], 10)] == [5, 4]


def test_few_labels_still_split(spark):
    """Curve and dictionaries share no text, however few there are; scores stay numbers."""
    docs = spark.createDataFrame([(i, f"text {i} {'vile gunk ' * 5 if i < 4 else 'plain words ' * 5}") for i in range(12)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i < 4)) for i in range(12)], "doc_id long, toxic int")
    rows = toxicity.score_documents(docs, labels).collect()
    assert len(rows) == 12 and all(0 <= r.score <= 1 for r in rows) and np.isfinite([r.score for r in rows]).all()
