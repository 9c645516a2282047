"""SentencePiece encoding and decoding with exact N-best segmentation.

A text becomes a lattice of the model's pieces with their scores. A forward Viterbi pass gives the
best score up to every position; it is the exact heuristic of an A* search that runs backward from
the end, so that complete segmentations come out best first and nothing off the best paths opens.

No piece holds a space after another character (checked on loading; a model with such pieces is
handled as one long chunk), so a lattice falls apart before every run of spaces: chunks are solved
apart, once for each different chunk of a task, and the N best of a text follow from the smallest
losses of its chunks' other segmentations. Memory holds a few texts, their chunks and a bounded cache.

Scores are the model's own; a character that no piece covers becomes its UTF-8 bytes at a cost
below every piece. Segmentations of equal score come in the order in which the search meets them,
which depends on the text alone.

Defined results: null and empty texts have no pieces, one segmentation of score 0 and decode to the
empty text; a text with fewer than N segmentations returns all; U+2581 decodes to a space, as the
model's format says; repeated rows repeat; an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import cached_property
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stx.llm.common import map_batches

MODEL = "/opt/tokenizers/piece_bpe_32k.model"
SPACE = "▁"
CACHE_CHUNKS, CACHE_CHARS, CACHE_WAYS, BATCH_BYTES, SOLVE_CHUNKS = 300_000, 48, 50_000, 1_000_000, 16_000
Path = tuple[float, tuple[int, ...]]


@dataclass(frozen=True)
class Model:
    pieces: tuple[str, ...]
    scores: tuple[float, ...]
    kinds: tuple[str, ...]  # n: normal, b: byte, c: control or unknown

    @cached_property
    def table(self) -> dict[str, tuple[int, float] | None]:
        """Every prefix of a normal piece; the piece's id and score where it is one."""
        out: dict[str, tuple[int, float] | None] = {}
        for i, (p, s, k) in enumerate(zip(self.pieces, self.scores, self.kinds)):
            if k == "n":
                for j in range(1, len(p)):
                    out.setdefault(p[:j], None)
                out[p] = (i, s)
        return out

    @cached_property
    def byte_ids(self) -> dict[int, int]:
        return {int(p[3:5], 16): i for i, (p, k) in enumerate(zip(self.pieces, self.kinds)) if k == "b"}

    @cached_property
    def fallback(self) -> float:
        return min(s for s, k in zip(self.scores, self.kinds) if k == "n" and s > -1e8) - 10.0

    @cached_property
    def covered(self) -> frozenset[str]:
        """Characters that are pieces."""
        return frozenset(p for p, k in zip(self.pieces, self.kinds) if k == "n" and len(p) == 1)

    @cached_property
    def surface(self) -> list[bytes]:
        return [p.encode() if k == "n" else bytes((int(p[3:5], 16),)) if k == "b" else b"" for p, k in zip(self.pieces, self.kinds)]

    @cached_property
    def apart(self) -> bool:
        """Whether no piece holds a space after another character, so that words come apart before spaces."""
        return not any(re.search(f"[^{SPACE}]{SPACE}", p) for p, k in zip(self.pieces, self.kinds) if k == "n")

    @cached_property
    def line(self) -> str:
        """A line end with marks round it, if no piece holds one, so that it is a chunk of its own."""
        return "\n" if any("\n" in p for p, k in zip(self.pieces, self.kinds) if k == "n") else "\x00\n\x00"

    @cached_property
    def chunks(self) -> Callable[[str], list[str]]:
        """Cuts a text where no piece can reach over: before spaces, and around foreign characters."""
        normal = [p for p, k in zip(self.pieces, self.kinds) if k == "n"]
        if not self.apart:
            return lambda s: [s] if s else []
        known = "".join(re.escape(c) for c in sorted({c for p in normal for c in p} - {SPACE}))
        return re.compile(f"{SPACE}*[{known}]+|{SPACE}+|[^{known}{SPACE}]").findall


def load(path: str = MODEL) -> Model:
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    n = range(sp.piece_size())
    kind = ["b" if sp.is_byte(i) else "c" if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) else "n" for i in n]
    return Model(tuple(sp.id_to_piece(i) for i in n), tuple(sp.get_score(i) for i in n), tuple(kind))


def solve(model: Model, chunk: str, n: int) -> list[Path]:
    """The n best segmentations of a chunk, best first: score and ids."""
    size, find, missing = len(chunk), model.table.get, ()
    best = [float("-inf")] * (size + 1)
    best[0] = 0.0
    into: list[list] = [[] for _ in range(size + 1)]
    for i in range(size):
        here, covered = best[i], False
        for j in range(i + 1, size + 1):
            piece = find(chunk[i:j], missing)
            if piece is missing:
                break
            if piece is not None:
                covered = covered or j == i + 1
                into[j].append((i, piece[1], piece[0]))
                if here + piece[1] > best[j]:
                    best[j] = here + piece[1]
        if not covered:
            raw = chunk[i].encode("utf-8", "surrogatepass")
            cost = model.fallback * len(raw)
            into[i + 1].append((i, cost, tuple(model.byte_ids[b] for b in raw)))
            if here + cost > best[i + 1]:
                best[i + 1] = here + cost
    out: list[Path] = []
    agenda, count = [(-best[size], 0, size, 0.0, ())], 0
    while agenda and len(out) < n:
        _, _, at, gone, tail = heapq.heappop(agenda)
        while at:  # the best way on keeps the total, so it is followed at once
            head, goal, chosen = best[at], None, None
            for step in into[at]:
                i, s, _ = step
                if chosen is None and best[i] + s == head:
                    chosen = step
                elif n > 1:
                    count += 1
                    heapq.heappush(agenda, (-(best[i] + s + gone), count, i, gone + s, (step[2], tail)))
            i, s, ids = chosen
            at, gone, tail = i, gone + s, (ids, tail)
        ids: list[int] = []
        while tail:
            x, tail = tail
            ids.extend(x) if isinstance(x, tuple) else ids.append(x)
        out.append((gone, tuple(ids)))
    return out


Swap = tuple[int, int, tuple[int, ...]]


@dataclass(frozen=True)
class Segmented:
    """The best segmentation, and the next ones by score and the swaps that make them of it: each
    swap puts ids in the place of `count` ids from `start` on."""

    ids: np.ndarray
    score: float
    others: list[tuple[float, list[Swap]]]

    def whole(self) -> list[list[int]]:
        """The ids of every segmentation."""
        out = [self.ids.tolist()]
        for _, swaps in self.others:
            ids = self.ids.tolist()
            for start, count, new in reversed(swaps):
                ids[start : start + count] = new
            out.append(ids)
        return out


class Lattices:
    """Best segmentations of the chunks a task has met, kept as flat arrays.

    New chunks are solved together: the forward pass runs over all of them by position, and the same
    pass gives the loss of the first deviation, which is what the search would take next from its
    agenda. The search itself goes on only in chunks whose loss brings them among a text's N best.
    """

    def __init__(self, model: Model):
        self.model = model
        pieces = sorted((p, i) for i, (p, k) in enumerate(zip(model.pieces, model.kinds)) if k == "n")
        state, ends, edges = {"": 0}, [-1], {}
        for p, i in pieces:
            for j in range(1, len(p) + 1):
                if p[:j] not in state:
                    state[p[:j]] = len(ends)
                    ends.append(-1)
                    edges[(state[p[: j - 1]] << 21) | ord(p[j - 1])] = state[p[:j]]
            ends[state[p]] = i
        self.keys = np.array(sorted(edges), np.int64)
        self.to = np.array([edges[k] for k in self.keys.tolist()], np.int64)
        self.ends, self.piece_scores = np.array(ends), np.array(model.scores)
        self.opening = np.full(1 << 16, -1)  # states after one character, for the lower plane
        low = self.keys < 1 << 16
        self.opening[self.keys[low]] = self.to[low]
        self.reset()

    def reset(self) -> None:
        self.index: dict[str, int] = {}
        self.chunk: list[str] = []
        self.known: dict[tuple[int, int], list[Path]] = {}
        self.score, self.loss = np.empty(0), np.empty(0)
        self.start, self.count, self.flat = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int32)

    def add(self, chunks: list[str]) -> None:
        covers, plain, other = self.model.covered.issuperset, [], []
        for c in chunks:
            (plain if len(c) <= CACHE_CHARS and covers(c) else other).append(c)
        none = (np.empty(0), np.empty(0), np.empty(0, np.int64), np.empty(0, np.int32))
        parts = [none, *(self.together(plain[i : i + SOLVE_CHUNKS]) for i in range(0, len(plain), SOLVE_CHUNKS))]
        score, loss, count, flat = (np.concatenate(x) for x in zip(*parts))
        apart = [solve(self.model, c, 2) for c in other]
        for c in (*plain, *other):
            self.index[c] = len(self.index)
            self.chunk.append(c)
        score = np.concatenate((score, [w[0][0] for w in apart]))
        loss = np.concatenate((loss, [w[0][0] - w[1][0] if len(w) > 1 else np.inf for w in apart]))
        count = np.concatenate((count, np.array([len(w[0][1]) for w in apart], np.int64)))
        flat = np.concatenate([flat, *[np.array(w[0][1], np.int32) for w in apart]])
        start = len(self.flat) + np.cumsum(count) - count
        self.score, self.loss, self.start = np.concatenate((self.score, score)), np.concatenate((self.loss, loss)), np.concatenate((self.start, start))
        self.count, self.flat = np.concatenate((self.count, count)), np.concatenate((self.flat, flat.astype(np.int32)))

    def together(self, chunks: list[str]):
        """Score, loss of the first deviation, and ids of the best segmentation of covered chunks."""
        size = np.array([len(c) for c in chunks])
        code = np.frombuffer("".join(chunks).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
        owner = np.repeat(np.arange(len(chunks)), size)
        first = np.cumsum(size) - size
        stop = np.repeat(first + size, size)
        at, state, length = np.arange(len(code)), np.zeros(len(code), np.int64), 0
        begin, end, piece = [], [], []
        while len(at):
            if not length and code.max() < 1 << 16:
                state = self.opening[code]
                hit = state >= 0
                at, state = at[hit], state[hit]
            else:
                key = (state << 21) | code[at + length]
                place = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
                hit = self.keys[place] == key
                at, state = at[hit], self.to[place[hit]]
            length += 1
            full = self.ends[state] >= 0
            begin.append(at[full])
            end.append(at[full] + length)
            piece.append(self.ends[state[full]])
            on = at + length < stop[at]
            at, state = at[on], state[on]
        begin, end, piece = np.concatenate(begin), np.concatenate(end), np.concatenate(piece)
        chunk = owner[begin]
        rel = end - first[chunk]
        order = np.lexsort((begin, end, rel))
        begin, end, piece, chunk, rel = begin[order], end[order], piece[order], chunk[order], rel[order]
        begin, end = begin + chunk, end + chunk  # nodes: one more than characters in each chunk
        gain, best = self.piece_scores[piece], np.full(len(code) + len(chunks), -np.inf)
        best[first + np.arange(len(chunks))] = 0.0
        taken = np.full(len(best), -1)
        turns = np.searchsorted(rel, np.arange(1, rel[-1] + 2))
        for lo, hi in zip(turns[:-1].tolist(), turns[1:].tolist()):
            value, node = best[begin[lo:hi]] + gain[lo:hi], end[lo:hi]
            head = np.flatnonzero(np.concatenate(([True], node[1:] != node[:-1])))
            most = np.maximum.reduceat(value, head)
            best[node[head]] = most
            equal = np.flatnonzero(value == np.repeat(most, np.diff(np.append(head, hi - lo))))
            taken[node[equal[::-1]]] = lo + equal[::-1]  # of equals the earliest start stays
        last = first + size + np.arange(len(chunks))
        on_path = np.zeros(len(best), bool)
        who, node, trail = np.arange(len(chunks)), last.copy(), []
        while len(who):
            on_path[node] = True
            edge = taken[node]
            trail.append((who, piece[edge]))
            node = begin[edge]
            more = node > first[who] + who
            who, node = who[more], node[more]
        who, ids = np.concatenate([w for w, _ in trail][::-1]), np.concatenate([i for _, i in trail][::-1])
        order = np.argsort(who, kind="stable")
        off = on_path[end] & (taken[end] != np.arange(len(end)))
        loss = np.full(len(chunks), np.inf)
        np.minimum.at(loss, chunk[off], best[end[off]] - best[begin[off]] - gain[off])
        return best[last], loss, np.bincount(who, minlength=len(chunks)), ids[order].astype(np.int32)

    def nbest(self, texts: pa.Array, n: int) -> list[Segmented]:
        """Of each text the ids and score of the best segmentation, and the others, best first."""
        if len(self.index) > CACHE_CHUNKS:
            self.reset()
        places, ends = self.places(texts)
        out = []
        for lo, hi in zip(ends[:-1].tolist(), ends[1:].tolist()):
            i = places[lo:hi]
            count = self.count[i]
            ahead = np.cumsum(count) - count
            ids = self.flat[np.repeat(self.start[i] - ahead, count) + np.arange(count.sum())]
            total = float(self.score[i].sum())
            out.append(Segmented(ids, total, self.others(i, ahead, total, n - 1) if n > 1 and len(i) else []))
        return out

    def places(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The chunks of each text as places in the cache, one text after the other, and where each text ends.

        Words are told apart by Arrow before single spaces and around line ends, and each different one
        is cut in chunks once. Texts with runs of spaces, which belong to the chunk after them, are cut
        one by one.
        """
        blank = pc.fill_null(pc.equal(texts, ""), True)
        plain = pc.invert(pc.or_(blank, pc.match_substring_regex(pc.fill_null(texts, ""), f"^ |  | $|{SPACE}|\x00")))
        plain = pc.and_(plain, pa.scalar(self.model.apart))
        marked = pc.replace_substring(pc.replace_substring(texts.filter(plain), " ", f"\x00{SPACE}"), "\n", self.model.line)
        words = pc.split_pattern(pc.binary_join_element_wise(SPACE, marked, ""), "\x00")
        coded = words.flatten().dictionary_encode()
        spelt = coded.dictionary.to_pylist()
        hard = [self.model.chunks(SPACE + t.replace(" ", SPACE)) for t in texts.filter(pc.and_(pc.invert(plain), pc.invert(blank))).to_pylist()]
        code = np.fromiter(map(self.index.get, spelt, repeat(-1)), np.int64, len(spelt))  # most words are one chunk
        miss = code < 0
        units = [u if len(u := self.model.chunks(spelt[i])) != 1 else [spelt[i]] for i in np.flatnonzero(miss).tolist()]
        if new := set(chain.from_iterable((*units, *hard))) - self.index.keys():
            self.add(list(new))
        size = np.ones(len(spelt), np.int64)
        size[miss] = np.fromiter(map(len, units), np.int64, len(units))
        first, late = np.cumsum(size) - size, np.repeat(miss, size)
        flat = np.empty(len(late), np.int64)
        flat[~late] = code[~miss]
        flat[late] = np.fromiter(map(self.index.__getitem__, chain.from_iterable(units)), np.int64, int(size[miss].sum()))
        code = coded.indices.to_numpy()
        own = size[code]  # chunks of each word of each plain text
        gone = np.cumsum(own) - own
        easy = flat[np.repeat(first[code] - gone, own) + np.arange(own.sum())]
        edge = np.concatenate(([0], np.cumsum(own)))[np.cumsum(np.concatenate(([0], pc.list_value_length(words).to_numpy())))]
        lengths = np.zeros(len(texts), np.int64)
        kind = np.where(plain.to_numpy(zero_copy_only=False), 1, np.where(blank.to_numpy(zero_copy_only=False), 0, 2))
        lengths[kind == 1], lengths[kind == 2] = np.diff(edge), [len(h) for h in hard]
        ends = np.cumsum(np.concatenate(([0], lengths)))
        out = np.empty(ends[-1], np.int64)
        which = np.repeat(kind, lengths)
        out[which == 1] = easy
        out[which == 2] = np.fromiter(map(self.index.__getitem__, chain.from_iterable(hard)), np.int64, int(lengths[kind == 2].sum()))
        return out, ends

    def ways(self, place: int, n: int) -> list[Path]:
        """The n best segmentations of a chunk; those of chunks that many texts share are kept."""
        found = self.known.get((place, n))
        if found is None:
            if len(self.known) >= CACHE_WAYS:
                self.known.clear()
            found = self.known[place, n] = solve(self.model, self.chunk[place], n)
        return found

    def others(self, places: np.ndarray, ahead: np.ndarray, total: float, n: int) -> list[tuple[float, list[Swap]]]:
        loss = self.loss[places]
        near = np.flatnonzero(loss <= np.partition(loss, n - 1)[n - 1]) if len(loss) > n else np.arange(len(loss))
        near = near[np.isfinite(loss[near])]
        near = near[np.argsort(loss[near], kind="stable")][:n].tolist()
        options = []
        for c in near:
            ways = self.ways(int(places[c]), n + 1)
            options += [(ways[0][0] - w[0], c, k, ways) for k, w in enumerate(ways) if k]
        if not options:
            return []
        options.sort(key=lambda o: o[:3])
        out, heap, count = [], [(options[0][0], 0, (0,))], 0
        while heap and len(out) < n:  # sets of options by growing loss, one for a chunk at most
            lost, _, chosen = heapq.heappop(heap)
            last = chosen[-1]
            if len({options[c][1] for c in chosen}) == len(chosen):
                out.append((total - lost, swaps(ahead, [options[c] for c in chosen])))
            if last + 1 < len(options):
                count += 2
                heapq.heappush(heap, (lost + options[last + 1][0], count - 1, (*chosen, last + 1)))
                heapq.heappush(heap, (lost - options[last][0] + options[last + 1][0], count, (*chosen[:-1], last + 1)))
        return out


KEPT: list[Lattices] = []


def kept(model: Model) -> Lattices:
    """The lattices of the model that this worker used last, with the words they know; bounded like one task's."""
    if not KEPT or KEPT[0].model != model:
        KEPT[:] = [Lattices(model)]
    return KEPT[0]


def swaps(ahead: np.ndarray, options: list) -> list[Swap]:
    """Other ways through some chunks, in order of place."""
    return [(int(ahead[chunk]), len(ways[0][1]), ways[k][1]) for _, chunk, k, ways in sorted(options, key=lambda o: o[1])]


def id_lists(ids: list) -> pa.ListArray:
    flat = np.concatenate([np.empty(0, np.int32), *(np.asarray(x, np.int32) for x in ids)])
    return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, ids)]), pa.int32()), pa.array(flat, pa.int32()))


def spelling(model: Model) -> Callable[[Segmented, str | None], bool]:
    """Whether every segmentation gives the text again, byte by byte: the best one is spelt whole, and
    each swap must spell the bytes of the ids that it replaces."""
    surface = model.surface
    flat = np.frombuffer(b"".join(surface), np.uint8)
    size = np.array([len(x) for x in surface])
    start = np.cumsum(size) - size

    def spelt(ids: np.ndarray) -> bytes:
        n = size[ids]
        return flat[np.repeat(start[ids] - (np.cumsum(n) - n), n) + np.arange(n.sum())].tobytes()

    def part(ids) -> bytes:
        return b"".join(map(surface.__getitem__, ids))

    def same(found: Segmented, text: str | None) -> bool:
        want = (SPACE + text.replace(" ", SPACE)).encode("utf-8", "surrogatepass") if text else b""
        return spelt(found.ids) == want and all(part(new) == part(found.ids[at : at + n].tolist()) for _, all_ in found.others for at, n, new in all_)

    return same


def decode(model: Model, ids: list[int]) -> str:
    whole = b"".join(map(model.surface.__getitem__, ids)).decode("utf-8", "surrogatepass").replace(SPACE, " ")
    return whole[1:] if whole.startswith(" ") else whole


SWAPS = "array<struct<start:int,count:int,ids:array<int>>>"


def swap_lists(others: list[list[tuple[float, list[Swap]]]]) -> pa.Array:
    """The other segmentations of each text, as nested lists of an Arrow array."""
    ways = [w for found in others for w in found]
    flat = [x for _, all_ in ways for x in all_]
    inner = pa.StructArray.from_arrays([pa.array([x[0] for x in flat], pa.int32()), pa.array([x[1] for x in flat], pa.int32()), id_lists([x[2] for x in flat])], names=["start", "count", "ids"])
    lists = pa.ListArray.from_arrays(pa.array(np.cumsum([0, *(len(all_) for _, all_ in ways)]), pa.int32()), inner)
    pairs = pa.StructArray.from_arrays([pa.array([s for s, _ in ways], pa.float64()), lists], names=["score", "swaps"])
    return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, others)]), pa.int32()), pairs)


def whole_ids(ids: str = "ids", others: str = "others") -> Column:
    """The ids of all segmentations, best first, as one column of arrays."""

    def applied(way: Column) -> Column:
        first = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("out"))
        step = lambda a, x: F.struct((x["start"] + x["count"]).alias("at"), F.concat(a["out"], F.slice(F.col(ids), a["at"] + 1, x["start"] - a["at"]), x["ids"]).alias("out"))
        return F.aggregate(way["swaps"], first, step, lambda a: F.concat(a["out"], F.slice(F.col(ids), a["at"] + 1, F.size(ids))))

    return F.concat(F.array(F.col(ids)), F.transform(F.col(others), applied))


def encode_documents(docs: DataFrame, model: Model, n: int = 4, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_pieces, score, other_scores, ids, others, decodes) for every document, in one pass.

    `ids` and `score` are the best segmentation; `others` holds the next n - 1, best first: score, and
    the swaps that turn the best one's ids into theirs, since they differ in a word or two of a whole
    document. `whole_ids` makes arrays of ids of them. `decodes` says that each of the n gives the text.
    """
    kind = dict(docs.dtypes)[key]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lattices, same = kept(model), spelling(model)
        for b in batches:
            sizes, lo = pc.fill_null(pc.binary_length(b.column(1)), 0).to_numpy(), 0
            while lo < b.num_rows:  # a text at a time if it is long
                hi = max(lo + 1, lo + int(np.searchsorted(np.cumsum(sizes[lo:]), BATCH_BYTES)))
                part = b.slice(lo, hi - lo)
                lo = hi
                found = lattices.nbest(part.column(1), n)
                columns = [part.column(0), pa.array([len(w.ids) for w in found], pa.int64()), pa.array([w.score for w in found], pa.float64())]
                columns += [pa.array([[s for s, _ in w.others] for w in found], pa.list_(pa.float64())), id_lists([w.ids for w in found]), swap_lists([w.others for w in found])]
                yield pa.record_batch([*columns, pa.array([same(w, t) for w, t in zip(found, part.column(1).to_pylist())], pa.bool_())], names=names)

    names = ["doc_id", "n_pieces", "score", "other_scores", "ids", "others", "decodes"]
    schema = f"doc_id {kind}, n_pieces long, score double, other_scores array<double>, ids array<int>, others array<struct<score:double,swaps:{SWAPS}>>, decodes boolean"
    return map_batches(docs.select(F.col(key), F.col(text)), run, schema)
