"""Toxicity by compression distance, with two zstandard dictionaries.

One dictionary is trained on ordinary text, one on toxic text; both share a third, of ordinary text,
as background, and are of one length. A document is lower-cased, its white space folded, and cut in
windows of WINDOW bytes that overlap. The gain of a window is its compressed length with the ordinary
dictionary less that with the toxic one. A logistic curve over a few sums of the gains, fitted on
labelled rows that the dictionaries have not seen, turns them into a score, so that 0.7 is a
calibrated threshold.

Samples for the toxic dictionary are the stretches of toxic texts that ordinary ones lack: runs of
K bytes that come in at least CONTEXTS different contexts (copies of one text count once) and RATIO
times as often as in ordinary text.

The fit takes a bounded sample of whole texts, in order of a hash of the id: TOXIC and ORDINARY
labelled rows and SAMPLE_BYTES of each class at most; a text that would go beyond the class's bytes
is passed over. The dictionaries see BACKGROUND_WINDOWS and ORDINARY_WINDOWS windows of the sample,
drawn over all its ordinary texts. Scoring covers every byte of every text, in one pass.

Defined results: null and empty texts get the score of no gain; without labels of both classes all
scores are 0; of several labels of one id the largest counts; null labels and ids are not used; an
empty table gives an empty result; other columns never enter a score.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from stx.llm.common import columns_of, cut, map_batches, named, own_prefix

TOXIC, ORDINARY, SAMPLE_BYTES = 2000, 4000, 16 << 20
BACKGROUND_WINDOWS, ORDINARY_WINDOWS = 40_000, 20_000
WINDOW, STEP, LEVEL = 64, 48, 9
BACKGROUND, DICTIONARY = 16_000, 2_048
K, MARGIN, CONTEXTS, RATIO = 6, 5, 6, 10.0
THRESHOLD = 0.7


@dataclass(frozen=True)
class Model:
    ordinary: bytes
    toxic: bytes
    mean: tuple[float, ...]
    scale: tuple[float, ...]
    weights: tuple[float, ...]


def folded(text: str | None) -> bytes:
    return b" " + b" ".join((text or "").encode("utf-8", "surrogatepass").lower().split()) + b" "


def windows(b: bytes) -> Iterator[bytes]:
    return (b[i : i + WINDOW] for i in range(0, max(1, len(b) - WINDOW + STEP), STEP))


def compressor(content: bytes):
    level = zstandard.ZstdCompressionParameters.from_level(LEVEL, write_content_size=0, write_checksum=0, write_dict_id=0)
    known = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
    known.precompute_compress(compression_params=level)
    return zstandard.ZstdCompressor(dict_data=known, compression_params=level).compress


def features(text: str | None, ordinary, toxic) -> list[float]:
    gains = np.sort(np.array([len(ordinary(w)) - len(toxic(w)) for w in windows(folded(text))]))
    return [gains[-1], gains[-3:].mean(), gains[-10:].sum(), gains.sum(), gains.mean(), (gains >= 4).sum(), np.log(len(gains)), np.maximum(gains, 0).mean()]


def grams(b: bytes) -> np.ndarray:
    """Every run of K bytes as a number."""
    a = np.frombuffer(b, np.uint8)
    n = max(0, len(a) - K + 1)
    x = np.zeros(n, np.uint64)
    for j in range(K):
        x = (x << np.uint64(8)) | a[j : n + j].astype(np.uint64)
    return x


def stretches(toxic: list[bytes], ordinary: list[bytes]) -> list[bytes]:
    seen = []
    for b in toxic:
        x = grams(b)
        if len(x) > 2 * MARGIN:
            mid = x[MARGIN:-MARGIN]
            context = mid * np.uint64(0x9E3779B97F4A7C15) ^ x[: -2 * MARGIN] * np.uint64(0xC2B2AE3D27D4EB4F) ^ x[2 * MARGIN :] * np.uint64(0x165667B19E3779F9)
            seen.append((mid, (context >> np.uint64(32)).astype(np.uint32)))
    if not seen:
        return []
    mid, context = (np.concatenate(c) for c in zip(*seen))
    seen.clear()
    _, once = np.unique(context, return_index=True)
    known, times = np.unique(mid[once], return_counts=True)
    usual, total = np.zeros(len(known)), 1
    for b in ordinary:
        x = grams(b)
        at = np.minimum(np.searchsorted(known, x), len(known) - 1)
        usual += np.bincount(at[known[at] == x], minlength=len(known))
        total += len(x)
    telling = known[(times >= CONTEXTS) & (times > RATIO * (usual + 0.5) * len(once) / total)]
    out = []
    for b in toxic:
        hit = np.flatnonzero(np.isin(grams(b), telling))
        if len(hit):
            turn = np.flatnonzero(np.diff(hit) > K)
            out += [b[hit[s] : hit[e] + K] for s, e in zip(np.concatenate(([0], turn + 1)), np.concatenate((turn, [len(hit) - 1])))]
    return out


def dictionary(size: int, samples: list[bytes]) -> bytes:
    """Content of `size` bytes at most; too few samples to train on are taken as they are."""
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(dict.fromkeys(samples))[-size:]


def fit(rows: list[tuple[str | None, int]], ordinary_per_toxic: float = 1.0) -> Model | None:
    """From (text, toxic) rows in a settled order: two thirds for dictionaries, a third for the curve.

    The curve's rows are weighed so that the classes stand as they do among all labelled rows.
    """
    both = [[t for t, y in rows if y == k] for k in (0, 1)]
    if not all(both):
        return None
    learn = [[folded(t) for n, t in enumerate(x) if n % 3] for x in both]
    parts = [w for b in learn[0] for w in (b[i : i + WINDOW] for i in range(0, len(b), WINDOW))]
    parts = [parts[i] for i in np.random.default_rng(1).permutation(len(parts))]
    two = len(parts) * 2 // 3
    shared, plain = dictionary(BACKGROUND, parts[:two][:BACKGROUND_WINDOWS]), dictionary(DICTIONARY, parts[two:][:ORDINARY_WINDOWS])
    insult = dictionary(DICTIONARY, stretches(learn[1], learn[0]))
    ordinary, toxic = plain + shared, insult + shared
    by_o, by_t = compressor(ordinary), compressor(toxic)
    x, y = [], []
    for label, texts in enumerate(both):
        for n, t in enumerate(texts):
            if n % 3 == 0:
                x.append(features(t, by_o, by_t))
                y.append(label)
    x, y = np.array(x, float), np.array(y, float)
    mean, scale = x.mean(axis=0), x.std(axis=0) + 1e-9
    a, w = np.c_[(x - mean) / scale, np.ones(len(x))], np.zeros(x.shape[1] + 1)
    weight = np.where(y == 1, 1.0, ordinary_per_toxic * y.sum() / (1 - y).sum())
    weight *= len(y) / weight.sum()
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        w += np.linalg.solve((a * (weight * p * (1 - p))[:, None]).T @ a + 0.1 * np.eye(len(w)), a.T @ (weight * (y - p)) - 0.1 * w)
    return Model(ordinary, toxic, tuple(mean), tuple(scale), tuple(w))


def score_texts(model: Model | None, texts: list[str | None]) -> list[float]:
    if model is None:
        return [0.0] * len(texts)
    by_o, by_t = compressor(model.ordinary), compressor(model.toxic)
    x = (np.array([features(t, by_o, by_t) for t in texts]) - model.mean) / np.array(model.scale)
    return (1 / (1 + np.exp(-np.clip(x @ np.array(model.weights[:-1]) + model.weights[-1], -30, 30)))).tolist()


def within(rows: list, most: int) -> list:
    """The rows in their order whose bytes together stay within `most`."""
    out, used = [], 0
    for r in rows:
        if used + r.bytes <= most:
            used += r.bytes
            out.append(r)
    return out


def held_out(key: Column) -> Column:
    """Rows that never teach: crc32 of the id as text leaves 1 on division by 3."""
    return F.coalesce(F.crc32(key.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "toxic") -> Model | None:
    marked = labels.where(F.col(key).isNotNull() & F.col(label).isin(0, 1) & ~held_out(F.col(key)))
    marked = marked.groupBy(F.col(key).alias("k")).agg(F.max(label).alias("y"))
    here = docs.where(named(text).isNotNull() & ~held_out(named(key))).select(named(key).alias("d"), named(text).alias("t"))
    known = here.select("d", F.octet_length("t").alias("n")).join(marked, F.col("d") == F.col("k")).groupBy("k").agg(F.max("y").alias("y"), F.max("n").alias("bytes"))
    known = cut(known)
    size = {r[0]: r[1] for r in known.groupBy("y").count().collect()}
    taken = [r for y, most in ((1, TOXIC), (0, ORDINARY)) for r in within(known.where(F.col("y") == y).orderBy(F.xxhash64("k"), "k").limit(most).collect(), SAMPLE_BYTES)]
    kind = dict(docs.dtypes)[key]
    ids = F.broadcast(docs.sparkSession.createDataFrame([(r.k, r.y) for r in taken], f"k {kind}, y int"))  # bounded by the sample
    rows = here.join(ids, F.col("d") == F.col("k")).groupBy("d", "y").agg(F.min("t").alias("t")).collect()
    rank = {r.k: n for n, r in enumerate(taken)}
    return fit([(r.t, r.y) for r in sorted(rows, key=lambda r: rank[r.d])], size.get(0, 0) / max(1, size.get(1, 0)))


def with_scores(docs: DataFrame, model: Model | None, text: str = "text", name: str = "score") -> DataFrame:
    """The rows of `docs` with their score, in one pass."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            scores = score_texts(model, b.column(at).to_pylist()) if b.num_rows else []
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(scores, pa.float64())], names=names)

    at, names = docs.columns.index(text), [*docs.columns, name]
    return map_batches(docs, run, T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())]))


def score_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted) for every document."""
    scored = with_scores(docs.select("doc_id", "text"), train(docs, labels))
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents that are not rejected, with their columns."""
    name = own_prefix(docs) + "score"
    return with_scores(docs, train(docs, labels), name=name).where(F.col(name) < threshold).select(*columns_of(docs))
