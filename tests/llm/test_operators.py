"""Each operator against a plain version, and its defined results on odd input."""

import collections
import math
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from stx.llm import annsearch, linededup, maxscore, mixing, packing, pieces, ringshard, simhash, toxicity, warc
from stx.llm.components import components
from stx.llm.files import new_folder

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "en", s, len(t or "")) for i, t, s in rows], DOCS)


ODD = [(1, "a b c d e\nshared line", "s"), (1, "a b c d e\nshared line", "s"), (2, None, "s"), (3, "", None), (None, "x", None), (4, "é" * 30, "t"), (5, "w " * 5000, "t"), (6, "\x0b\x1c  q", "é")]


# 1


def test_mixing_targets_fill_by_weight(spark):
    sizes = spark.createDataFrame([("a", 100), ("b", 1000), ("c", 10), (None, 50)], "source string, source_size long")
    got = {r.source: r.target for r in mixing.targets(sizes).collect()}
    share, left = 1.5 * 1160, {"a": (3, 200.0), "b": (1, 2000.0), "c": (2, 20.0), None: (3, 100.0)}
    want, level = {}, 0.0
    while True:  # reshare by weight until no target is above its cap
        level = (share - sum(want.values())) / sum(w for k, (w, _) in left.items() if k not in want)
        over = {k: cap for k, (w, cap) in left.items() if k not in want and level * w >= cap}
        if not over:
            break
        want |= over
    want |= {k: level * w for k, (w, _) in left.items() if k not in want}
    assert got == pytest.approx(want)
    assert sum(got.values()) == pytest.approx(share)


def test_mixing_plan_and_mix_agree(spark):
    d = docs(spark, [(i, "w " * (i % 7 + 1), f"s{i % 3}") for i in range(300)])
    plan = {r.doc_id: r for r in mixing.plan(d).collect()}
    times = collections.Counter(r.doc_id for r in mixing.mix(d).collect())
    assert all(times.get(i, 0) == r.copies and r.taken <= 2 * r.size for i, r in plan.items())
    assert mixing.mix(d).columns == d.columns
    again = {r.doc_id: r for r in mixing.plan(d.repartition(7)).collect()}
    assert again == plan


def test_mixing_odd_rows_and_empty(spark):
    d = docs(spark, ODD).withColumn("size", F.lit("x")).withColumn("copies", F.lit(None).cast("string"))
    rows = mixing.plan(d).collect()
    assert len(rows) == len(ODD) and all(r.size == 0 for r in rows if r.doc_id in (2, 3))
    assert mixing.mix(d).columns == d.columns
    mixing.mix(d).collect()
    assert mixing.plan(d.limit(0)).count() == 0 and mixing.mix(d.limit(0)).count() == 0


def test_mixing_without_broadcast(spark, monkeypatch):
    d = docs(spark, [(i, "w " * (i % 7 + 1), f"s{i % 3}") for i in range(100)])
    want = sorted(mixing.plan(d).collect())
    from stx.llm import common

    monkeypatch.setattr(mixing, "join_small", lambda a, b, k, how="left": common.join_small(a, b, k, how, most=0))
    assert sorted(mixing.plan(d).collect()) == want


# 2 and 5


def vectors(spark, n=600, d=16, seed=0):
    x = np.random.default_rng(seed).standard_normal((n, d)).astype(np.float32)
    x[5] = x[6] = x[7]
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)]
    odd = [(n, None), (n + 1, [0.0] * d), (n + 2, [float("nan")] * d), (n + 3, [None] * d), (n + 4, [float("inf")] * d), (None, [1.0] * d)]
    return spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>"), x


def test_chi_square_matches_simulation():
    x = (np.random.default_rng(1).standard_normal((200_000, 8)) ** 2).sum(axis=1)
    for p in (0.5, 0.9, 0.98):
        assert (x <= annsearch.chi_square_quantile(p, 8)).mean() == pytest.approx(p, abs=0.005)


def test_neighbours_recall_and_scores(spark):
    df, x = vectors(spark)
    rows = annsearch.nearest(df, F.col("id") % 20 == 0, k=10).collect()
    s = x.astype(float) @ x.astype(float).T
    got = collections.defaultdict(list)
    for r in sorted(rows, key=lambda r: (r.query_id, r.rank)):
        assert r.score == pytest.approx(s[r.query_id, r.vec_id], abs=1e-12)
        got[r.query_id].append(r.vec_id)
    hits = 0
    for q in range(0, 600, 20):
        order = [i for i in sorted(range(600), key=lambda i: (-s[q, i], i)) if i != q][:10]
        assert len(got[q]) == 10 and q not in got[q]
        hits += len(set(order) & set(got[q]))
    assert hits >= 0.9 * 300


def test_neighbours_stop_early_on_clusters():
    """In tight clusters the stopping test leaves most leaves unread and still finds the neighbours."""
    r = np.random.default_rng(3)
    centres = r.standard_normal((40, 32)) * 10
    x = np.repeat(centres, 100, axis=0) + r.standard_normal((4000, 32)) * 0.1
    ids = np.arange(4000)
    q, found, scores, seen = annsearch.searcher(10)(ids, x, ids[:50], x[:50])
    s = x[:50] @ x.T
    np.fill_diagonal(s, -np.inf)
    want = np.argsort(-s, axis=1, kind="stable")[:, :10]
    assert sum(len(set(found[q == i]) & set(want[i])) for i in range(50)) >= 450
    assert seen.sum() <= 0.25 * 50 * 4000


def test_few_candidates_and_none(spark):
    df = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.5, 0.5]), (2, [1.0])], "vec_id long, embedding array<float>")
    assert [(r.query_id, r.vec_id) for r in annsearch.nearest(df, F.col("id") == 0).collect()] == [(0, 1)]
    assert annsearch.nearest(df.limit(0), F.col("id") == 0).count() == 0
    assert maxscore.top_scores(df.limit(0), F.col("id") == 0).count() == 0


@pytest.mark.parametrize("sparse", [False, True])
def test_maxscore_is_exact(sparse):
    r = np.random.default_rng(4)
    for _ in range(30):
        n, d = int(r.integers(1, 300)), int(r.integers(1, 12))
        x = r.integers(-50, 200, (n, d)) * (r.random((n, d)) < (0.3 if sparse else 1))
        x[r.integers(0, n)] = x[0]
        ids = r.permutation(n)
        q, found, score = maxscore.searcher(5)(ids, x.astype(float), ids[:7], x[:7].astype(float))
        for i, own in enumerate(ids[:7]):
            s = x @ x[i]
            want = [j for j in sorted(range(n), key=lambda j: (-s[j], ids[j])) if ids[j] != own][:5]
            assert found[q == i].tolist() == ids[want].tolist()
            assert score[q == i].tolist() == s[want].tolist()


def test_maxscore_over_blocks(spark, monkeypatch):
    df, x = vectors(spark, 300, 8, 2)
    from stx.llm import blocks

    got = maxscore.top_scores(df, F.col("id") % 50 == 0).collect()
    monkeypatch.setattr(maxscore, "meet", lambda *a: blocks.meet(*a, base_rows=37, query_rows=2))
    small = maxscore.top_scores(df, F.col("id") % 50 == 0).collect()
    assert sorted(got) == sorted(small)


# 3


def test_ring_counts_slots_and_groups(spark):
    d = docs(spark, [(i, f"text {i}", "s") for i in range(203)] + ODD)
    rows = ringshard.shard_documents(d).collect()
    assert len(rows) == 203 + len(ODD)
    by = collections.defaultdict(list)
    for r in rows:
        by[r.shard].append(r.slot)
    sizes = [len(by[s]) for s in range(8)]
    assert max(sizes) - min(sizes) <= 1
    assert all(sorted(v) == list(range(len(v))) for v in by.values())
    texts = {i: t for i, t, _ in ODD if i and i > 1}
    for r in rows:
        if r.doc_id in (4, 5, 6) and r.size in [len(t.encode()) + 1 for t in texts.values() if t]:
            assert r.text_crc32 == zlib.crc32(texts[r.doc_id].encode()) or r.doc_id in range(203)
    assert sorted(r for r in ringshard.shard_documents(d.repartition(5)).collect() if r.doc_id) == sorted(r for r in rows if r.doc_id)
    assert ringshard.shard_documents(d.limit(0)).count() == 0


def test_ring_moves_little_when_a_shard_comes(spark):
    ids = spark.range(4000).select(F.col("id").alias("k"))
    a = {r.k: r.shard for r in ringshard.assign(ids, "k", 8, slack=0.25).collect()}
    b = {r.k: r.shard for r in ringshard.assign(ids, "k", 9, slack=0.25).collect()}
    assert sum(a[k] != b[k] for k in a) < 0.3 * len(a)
    assert max(collections.Counter(a.values()).values()) <= math.ceil(1.25 * 4000 / 8)


def test_ring_overflow_goes_clockwise():
    slots, owner = ringshard.ring(3, 2)
    prefs = ringshard.clockwise(slots, owner, 3)
    at = min(owner)
    assert prefs[at][0] == owner[at] and all(sorted(p) == [0, 1, 2] for p in prefs)
    runs = ringshard.settle({at: 10}, prefs, [4, 3, 3])
    assert [(hi - lo) for lo, hi, _, _ in runs[at]] == [[4, 3, 3][s] for s in prefs[at]]


# 4


def plain_lines(rows, ratio, least):
    pages, seen = collections.Counter(s for _, _, s in rows), collections.Counter()
    for _, t, s in rows:
        if t is not None:
            seen.update((s, x) for x in set(t.split("\n")) if x.strip(" "))
    bad = {k for k, n in seen.items() if n >= least and n / pages[k[0]] > ratio}
    return [(i, None if t is None else "\n".join(x for x in t.split("\n") if (s, x) not in bad), s) for i, t, s in rows]


def test_line_dedup_is_by_site(spark):
    rows = [(i, f"own {i}\n\nfooter {'a' if i % 2 else 'b'}\nrare {i % 40}", f"s{i % 2}") for i in range(120)] + [(1000 + i, f"own {i}\nfooter a", "s2") for i in range(9)] + ODD
    got = linededup.drop_boilerplate(docs(spark, rows), max_ratio=0.3, min_pages=10).collect()
    key = lambda r: (r[0] is None, r[0], r[1] is None, r[1] or "", r[2] or "")
    assert sorted([(r.doc_id, r.text, r.source) for r in got], key=key) == sorted(plain_lines(rows, 0.3, 10), key=key)


def test_line_dedup_odd(spark):
    d = docs(spark, ODD).withColumn("lines", F.lit(1))
    assert linededup.drop_boilerplate(d).count() == len(ODD) and linededup.drop_boilerplate(d).columns == d.columns
    assert linededup.drop_boilerplate(d.limit(0)).count() == 0
    one = docs(spark, [(i, "same", "s") for i in range(20)])
    assert {r.text for r in linededup.drop_boilerplate(one).collect()} == {""}


# 6


def test_loser_tree_merges():
    r = np.random.default_rng(0)
    for k in range(0, 9):
        runs = [sorted(r.integers(0, 30, r.integers(0, 8)).tolist()) for _ in range(k)]
        assert list(warc.LoserTree(runs)) == sorted(sum(runs, []))


def test_warc_round_trip(spark):
    big = "é" * 600
    rows = [(i, f"http://h{i % 3}.com/p{i}?q=1", f"<p>{i}</p>" * i) for i in range(40)]
    rows += [(100, "http://a.b/c", big), (101, None, big), (102, "x\ny", big), (None, "http://a.b/d", big), (103, "http://a.b", None), (104, "u", "z" * 999), (105, "u", "z" * 999)]
    d = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5)
    folder = new_folder(spark, "warc")
    runs = warc.write_archives(d, folder)
    index = warc.merge_index(runs)
    order = [warc.order((r.url_key, r.stamp, r.id)) for r in index.orderBy("range", "pos").collect()]
    assert order == sorted(order) and len(order) == len(rows)
    stored = warc.store_index(index, folder)
    got = {r.page_id: r for r in warc.read_back(stored, folder, 3).collect()}
    assert [r.id for r in warc.captures_of(spark, folder, "u").collect()] == [104, 105] and warc.captures_of(spark, folder, "none").count() == 0
    import hashlib

    for i, _, h in rows:
        b = (h or "").encode()
        assert (got[i].payload_bytes, got[i].payload_digest) == (len(b), hashlib.sha1(b).hexdigest())
    assert got[102].record_type == "response" and {got[i].refers_to for i in (100, 101, None)} == {102}
    assert got[104].record_type == got[105].record_type == "response"
    names = {h["WARC-Record-ID"] for f in runs.collect() for h, _ in warc.scan(folder, f.file) if h["WARC-Type"] != "warcinfo"}
    assert len(names) == len(rows)
    assert warc.archive_and_read(d.limit(0)).count() == 0


# 7


def plain_fp(text, k=3):
    w = (text or "").encode().lower().split()
    if not w:
        return 0
    sh = [b" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))]
    h = [xxhash.xxh64_intdigest(s, 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_fingerprints():
    for t in [None, "", " \n", "one", "A b", "a  B\tc", "x y z w " * 40, "É é ß İ", "q\x1cw e r"]:
        assert simhash.fingerprint(t) == plain_fp(t), t


def close_prints(n, seed):
    """Fingerprints in clusters of few differing bits, with chains."""
    r = np.random.default_rng(seed)
    base = r.integers(0, 1 << 63, n // 10, dtype=np.uint64) * np.uint64(2)
    out = []
    for b in base:
        x = b
        for _ in range(10):
            for bit in r.integers(0, 64, r.integers(0, 4)):
                x ^= np.uint64(1) << np.uint64(bit)
            out.append(x)
            if r.random() < 0.5:
                x = b
    return np.unique(np.array(out, np.uint64))


def plain_components(u):
    parent = list(range(len(u)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(u)):
        for j in np.flatnonzero(np.bitwise_count(u[i + 1 :] ^ u[i]) <= 3) + i + 1:
            parent[root(int(j))] = root(i)
    return [root(i) for i in range(len(u))]


@pytest.mark.parametrize(("run", "small"), [(4096, 48), (3, 2), (8, 48)])
def test_links_connect_all(spark, monkeypatch, run, small):
    """Also with runs so short that long ones are dealt as pairs of blocks."""
    u = close_prints(400, run)
    monkeypatch.setattr(simhash, "RUN", run)
    monkeypatch.setattr(simhash, "SMALL", small)
    df = spark.createDataFrame([(simhash.signed(int(x)),) for x in u], "fp long")
    found = simhash.links(df)
    pairs = [(int(np.uint64(np.int64(r.a))), int(np.uint64(np.int64(r.b)))) for r in found.collect()]
    assert all((a ^ b).bit_count() <= 3 for a, b in pairs)
    got = {r.node: r.root for r in components(found).collect()}
    want = plain_components(u)
    groups = collections.defaultdict(set)
    for x, k in zip(u, want):
        groups[k].add(simhash.signed(int(x)))
    for g in groups.values():
        assert {got.get(x, x) for x in g} == {min(g)}


def test_near_duplicates_and_drop(spark):
    long = " ".join(f"word{i}" for i in range(600))
    rows = [(7, long, "s"), (3, long + " end", "s"), (9, long, "t"), (9, long, "t"), (2, "other text here now", "s"), (5, None, "s"), (6, "", None), (None, "lone text of none", "s")]
    d = docs(spark, rows)
    got = {(r.doc_id, r.mark): r.component_id for r in simhash.near_duplicates(d).collect()}
    by = {k[0]: v for k, v in got.items()}
    assert by[7] == by[9] and by[5] == by[6] == 5 and by[2] == 2 and by[None] is None
    kept = simhash.drop_near_duplicates(d).collect()
    assert sorted((r.doc_id or -1) for r in kept if r.doc_id != 9) == sorted({-1, 2, 5, by[7], *([7] if by[7] != by[3] else [])} - {None} | {by[3]})
    assert simhash.drop_near_duplicates(d.limit(0)).count() == 0
    only = docs(spark, [(1, "a b c", "s"), (1, "a b c", "s")])
    assert simhash.drop_near_duplicates(only).count() == 1


def test_components_of_long_path(spark):
    n = 200
    e = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(1000, 1001), (5000, 5000)], "a long, b long")
    got = {r.node: r.root for r in components(e).collect()}
    assert all(got[i] == 0 for i in range(n + 1)) and got[1001] == 1000


# 8


def test_best_fit_matches_plain():
    r = np.random.default_rng(1)
    for _ in range(100):
        size = int(r.integers(1, 30))
        n = r.integers(1, size + 1, int(r.integers(1, 50)))
        row, offset, rows = packing.best_fit(n, size)
        left: list[int] = []
        for i in np.argsort(-n, kind="stable"):
            fits = [x for x in left if x >= n[i]]
            if fits:
                left[left.index(min(fits))] -= n[i]
            else:
                left.append(size - n[i])
        assert rows == len(left)
        assert sorted(size - np.bincount(row, weights=n).astype(int)) == sorted(left)


def test_packing_round_trip(spark):
    v = packing.load()
    encode = packing.Encoder(v).encode
    rows = [(i, "some words to pack, número ß 漢字 " * (i % 9 * 12), "s") for i in range(60)] + [(100, None, "s"), (101, "", "s"), (102, "x" * 9000, "s")]
    folder = new_folder(spark, "packed")
    out = packing.pack_documents(docs(spark, rows).repartition(3), v, length=64, block=500, folder=folder).toPandas()
    arrays = {f: packing.read_array(folder, f"{f}.ids") for f in out.file.dropna().unique()}
    for i, t, _ in rows:
        g = out[out.doc_id == i].sort_values("segment")
        ids = [x for s in g.itertuples() if s.length for x in arrays[s.file][int(s.row), int(s.offset) : int(s.offset) + s.length].tolist()]
        assert ids == (encode(t) if t else [])
    for f, a in arrays.items():
        pos, lengths, starts = packing.positions(packing.read_array(folder, f"{f}.resets"), a.shape), packing.read_array(folder, f"{f}.lengths"), packing.read_array(folder, f"{f}.rows")
        for s in out[out.file == f].itertuples():
            assert pos[int(s.row), int(s.offset) : int(s.offset) + s.length].tolist() == list(range(s.length))
            own = lengths[starts[int(s.row)] : (starts[int(s.row) + 1] if int(s.row) + 1 < len(starts) else len(lengths))].tolist()
            assert s.offset in own and s.offset + s.length in own
    assert packing.pack_documents(docs(spark, rows).limit(0), v).count() == 0


# 9


def toxic_corpus(n, seed):
    r = np.random.default_rng(seed)
    syllables = ["ta", "ne", "ri", "so", "ul", "em", "or", "an", "th", "ing"]
    word = lambda: "".join(r.choice(syllables, r.integers(1, 4)))
    rows = []
    for i in range(n):
        bad = r.random() < 0.25
        w = [word() for _ in range(r.integers(20, 200))]
        if bad:
            for at in r.integers(0, len(w), max(3, len(w) // 15)):
                w[at] = str(r.choice(["gobshite", "numbskull", "wretch", "vermin"]))
        rows.append((i, " ".join(w), int(bad)))
    return rows


def test_toxicity_on_held_out_rows(spark):
    rows = toxic_corpus(900, 0)
    d = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows], "doc_id long, toxic int")
    out = {r.doc_id: r for r in toxicity.score_documents(d, labels).collect()}
    held = [(out[i], y) for i, _, y in rows if out[i].held_out]
    assert all(out[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i, _, _ in rows)
    right = sum(o.predicted == y for o, y in held) / len(held)
    assert right > 0.9
    flipped = labels.withColumn("toxic", F.when(toxicity.held_out(F.col("doc_id")), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    again = {r.doc_id: r.score for r in toxicity.score_documents(d, flipped).collect()}
    assert all(again[i] == out[i].score for i in again)  # held-out labels teach nothing


def test_toxicity_odd(spark):
    d, none = docs(spark, ODD), spark.createDataFrame([], "doc_id long, toxic int")
    assert {r.score for r in toxicity.score_documents(d, none).collect()} == {0.0}
    labels = spark.createDataFrame([(4, 1), (5, 0), (4, None), (None, 1), (6, 1), (6, 0)], "doc_id long, toxic int")
    assert toxicity.score_documents(d, labels).count() == len(ODD)
    assert toxicity.drop_toxic(d.limit(0), labels).count() == 0 and toxicity.drop_toxic(d, none).columns == d.columns


# 10


@pytest.fixture(scope="module")
def model():
    return pieces.load()


def plain_nbest(m, text):
    s = pieces.SPACE + text.replace(" ", pieces.SPACE)

    def ways(i):
        if i == len(s):
            yield 0.0, ()
            return
        single = False
        for j in range(i + 1, len(s) + 1):
            e = m.table.get(s[i:j])
            if e:
                single |= j == i + 1
                for a, b in ways(j):
                    yield a + e[1], (e[0], *b)
        if not single:
            raw = s[i].encode()
            for a, b in ways(i + 1):
                yield a + m.fallback * len(raw), (*(m.byte_ids[x] for x in raw), *b)

    return sorted(ways(0), key=lambda w: -w[0])


def best_of(model, text, n):
    import pyarrow as pa

    found = pieces.Lattices(model).nbest(pa.array([text], pa.string()), n)[0]
    return found.ids, found.score, [(score, ids) for (score, _), ids in zip(found.others, found.whole()[1:])]


@pytest.mark.parametrize("text", ["the cat", "a b  c", "éù\x00x", "  sp", "☃ y", "aaaaaa bb", "re\nstart in"])
def test_nbest_is_exact(model, text):
    want = plain_nbest(model, text)
    known = {(a, tuple(i)) for a, i in want}
    for n in (1, 2, 5, 9):
        ids, score, others = best_of(model, text, n)
        got = [(score, tuple(ids.tolist())), *((s, tuple(i)) for s, i in others)]
        assert [s for s, _ in got] == [s for s, _ in want[:n]]
        assert set(got) <= known and len({i for _, i in got}) == len(got)
        assert pieces.decode(model, list(got[-1][1])) == text


def test_pieces_odd(spark, model):
    rows = pieces.encode_documents(docs(spark, ODD), model, n=3).collect()
    assert len(rows) == len(ODD) and all(r.decodes for r in rows)
    assert all(r.n_pieces == len(r.ids) and list(r.other_scores) == sorted(r.other_scores, reverse=True) and all(s <= r.score for s in r.other_scores) for r in rows)
    assert pieces.encode_documents(docs(spark, ODD).limit(0), model).count() == 0


def test_whole_lattice_agrees_with_chunks(model):
    text = "Of orea nt lyeaing thre of tionre, ereringre\nÊtre  là."
    ids, score, others = best_of(model, text, 4)
    whole = pieces.solve(model, pieces.SPACE + text.replace(" ", pieces.SPACE), 4)
    assert [w[0] for w in whole] == [score, *(s for s, _ in others)]
