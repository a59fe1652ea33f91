"""The best N segmentations of texts into pieces of a SentencePiece vocabulary, and back.

A text's lattice has an arc for every piece that it spells; a segmentation's score is
the sum of its pieces' scores. A forward pass gives the best score of each prefix,
which is the exact remainder for a search that goes backward from the end: A-star
then pops segmentations in order of score and expands no state in vain.

No piece crosses from a mark-free character to a word mark, so a text falls into
chunks, and the N best of a text combine the N best of its chunks: beside the best
of each, only the N - 1 chunks with the cheapest second choices can matter. Chunks
are cached by a worker; a chunk's list of N is searched only where it can matter.

Results for odd input: null and empty texts have one empty segmentation of score 0;
characters without a piece become byte pieces at a fixed penalty; texts and chunks
of any length are segmented whole; ties go to the segmentation found first, in an
order that depends on the text alone; rows that repeat are segmented each.
"""

from __future__ import annotations

import gc
import heapq
import zlib
from collections.abc import Iterator
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import batches, claim, narrow, texts

VOCABULARY, BEST = "piece_bpe_32k.model", 4
MARK = "▁"
#: Entries of each of the two generations of a worker's caches.
CACHED = 300_000
#: Stands for "no second choice".
NONE = 1 << 60
#: An unknown character costs this much more than the worst piece; scores from BARRED down mark pieces for the vocabulary's author only.
UNKNOWN_PENALTY, BARRED = 10, -100_000_000
#: Longest string, and longest piece, that are handled in bulk; base of the piece hash.
WIDEST, BASE = 24, 0x9E3779B97F4A7C15


class Pieces:
    """Vocabulary: texts, integral scores and byte pieces, read from a model file."""

    def __init__(self, path: str):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        skip = lambda i: sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i)
        self.byte = {int(sp.id_to_piece(i)[3:5], 16): i for i in range(n) if sp.is_byte(i)}
        self.score = {sp.id_to_piece(i): round(sp.get_score(i)) for i in range(n) if not skip(i) and not sp.is_byte(i)}
        self.id = {sp.id_to_piece(i): i for i in range(n) if not skip(i) and not sp.is_byte(i)}
        self.longest = max(map(len, self.score))
        self.unknown = min(s for s in self.score.values() if s > BARRED) - UNKNOWN_PENALTY
        self.spelt = [b""] * n
        for p, i in self.id.items():
            self.spelt[i] = p.replace(MARK, " ").encode()
        for b, i in self.byte.items():
            self.spelt[i] = bytes([b])
        #: Neighbouring characters that some piece holds side by side; a text may be cut between all others.
        self.beside = {p[i : i + 2] for p in self.score for i in range(len(p) - 1)}

        self._index()

    def _index(self) -> None:
        """Two hash tables from a piece's polynomial hash to its place in `hashes`; what collides in the first is in the second."""
        pieces = [p for p in self.score if len(p) <= WIDEST]
        h = np.zeros(len(pieces), np.uint64)
        for k, p in enumerate(pieces):
            x = 0
            for c in p:
                x = (x * BASE + ord(c) + 1) & 0xFFFFFFFFFFFFFFFF
            h[k] = x
        assert len(np.unique(h)) == len(h)
        self.hashes = np.append(h, np.uint64(0))  # the last stands for no piece: no hash is 0
        self.weights = np.array([self.score[p] for p in pieces] + [-NONE], np.int64)
        self.numbers = np.array([self.id[p] for p in pieces] + [0], np.uint32)
        self.slots = []
        rest = np.arange(len(h))
        for k in range(8):
            table = np.full(1 << 18, len(h), np.int32)
            at = self._slot(h[rest], k)
            table[at[::-1]] = rest[::-1]
            self.slots.append(table)
            rest = rest[table[at] != rest]
            if not len(rest):
                break
        else:
            raise ValueError("vocabulary too large for its tables")

    @staticmethod
    def _slot(h: np.ndarray, k: int) -> np.ndarray:
        return ((h ^ (h >> np.uint64(29 + k))) * np.uint64(0xBF58476D1CE4E5B9 + 2 * k)) >> np.uint64(46)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Places in `hashes` of hashes, the last place where there is no such piece."""
        none = len(self.hashes) - 1
        out = np.full(h.shape, none, np.int32)
        for k, table in enumerate(self.slots):
            at = table[self._slot(h, k)]
            np.copyto(out, at, where=self.hashes[at] == h)
        return out

    def ids(self, piece: str) -> list[int]:
        i = self.id.get(piece)
        return [i] if i is not None else [self.byte[b] for b in piece.encode()]

    def arcs(self, s: str, end: int) -> list[tuple[int, int]]:
        """(start, score) of the pieces of `s` that end at `end`, longest first."""
        got = [(a, self.score[p]) for a in range(max(0, end - self.longest), end) if (p := s[a:end]) in self.score]
        return got if got and got[-1][0] == end - 1 else [*got, (end - 1, self.unknown)]


def forward(arcs: list[list[tuple[int, int]]]) -> list[int]:
    """Best score of each prefix, given the arcs that end at each position."""
    best = [0]
    for own in arcs:
        best.append(max([best[a] + w for a, w in own]))
    return best


def n_best(v: Pieces, s: str, n: int) -> list[tuple[int, list[int]]]:
    """The `n` best segmentations of `s` as (score, ids), best first."""
    arcs = [v.arcs(s, end) for end in range(1, len(s) + 1)]
    best, out, serial = forward(arcs), [], 0
    heap: list = [(-best[-1], 0, len(s), 0, None)]  # estimate, serial, position, score behind it, pieces behind it
    while heap and len(out) < n:
        _, _, at, behind, path = heapq.heappop(heap)
        if not at:
            ids = []
            while path is not None:
                ids += v.ids(path[0])
                path = path[1]
            out.append((behind, ids))
            continue
        for a, w in arcs[at - 1]:
            serial += 1
            heapq.heappush(heap, (-(best[a] + w + behind), serial, a, w + behind, (s[a:at], path)))
    return out


def _two_best(v: Pieces, s: str) -> tuple[int, int, list[int]]:
    """Best score, what the second best lacks (NONE: no other), and the best ids."""
    one, two, back = [0], [-NONE], [0]
    score, longest = v.score, v.longest
    for end in range(1, len(s) + 1):
        x = y = -NONE
        frm = end - 1
        for a in range(max(0, end - longest), end):
            w = score.get(s[a:end])
            if w is None:
                if a < end - 1:
                    continue
                w = v.unknown
            if (c := one[a] + w) > x:
                x, y, frm = c, x, a
            elif c > y:
                y = c
            if (c := two[a] + w) > y:
                y = c
        one.append(x), two.append(y), back.append(frm)
    parts, at = [], len(s)
    while at:
        parts.append(s[back[at] : at])
        at = back[at]
    ids = [i for p in reversed(parts) for i in v.ids(p)]
    lack = one[-1] - two[-1]
    return one[-1], lack if two[-1] > -NONE // 2 else NONE, ids


def _two_best_many(v: Pieces, atoms: list[str]) -> dict[str, tuple[int, int, bytes]]:
    """`_two_best` of many strings of known characters, all of one length at a time."""
    out: dict[str, tuple[int, int, bytes]] = {}
    by_length: dict[int, list[str]] = {}
    for s in atoms:
        by_length.setdefault(len(s), []).append(s)
    for n, group in by_length.items():
        m = len(group)
        codes = np.frombuffer("".join(group).encode("utf-32-le"), np.uint32).reshape(m, n).T.astype(np.uint64) + np.uint64(1)
        one, two = np.zeros((n + 1, m), np.int64), np.full((n + 1, m), -NONE, np.int64)
        back, piece = np.zeros((n + 1, m), np.int64), np.zeros((n + 1, m), np.int32)
        h, cols = np.zeros((n, m), np.uint64), np.arange(m)
        for end in range(1, n + 1):
            lo = max(0, end - v.longest)
            h[lo:end] = h[lo:end] * np.uint64(BASE) + codes[end - 1]
            at = v.find(h[lo:end])
            w = v.weights[at]
            first, second = one[lo:end] + w, (two[lo:end] + w).max(0)
            k = first.argmax(0)
            one[end], back[end], piece[end] = first[k, cols], k + lo, at[k, cols]
            first[k, cols] = -2 * NONE
            two[end] = np.maximum(first.max(0), second)
        where = np.full(m, n)
        ids, held = np.zeros((n, m), np.uint32), np.zeros((n, m), bool)
        while (where > 0).any():  # back from the ends; finished strings stay at 0 and hold nothing more
            live = where > 0
            ids[where[live] - 1, cols[live]] = v.numbers[piece[where[live], cols[live]]]
            held[where[live] - 1, cols[live]] = True
            where = back[where, cols]
        flat = ids.T[held.T].astype("<u4").tobytes()
        stops = np.concatenate([[0], 4 * held.sum(0).cumsum()]).tolist()
        lack = np.where(two[n] > -NONE // 2, one[n] - two[n], NONE).tolist()
        for k, (s, best) in enumerate(zip(group, one[n].tolist(), strict=True)):
            out[s] = (best, lack[k], flat[stops[k] : stops[k + 1]])
    return out


class Segmenter(dict):
    """chunk -> (ids of the best as bytes, its score, what its second best lacks)."""

    def __init__(self, path: str, n: int):
        self.v, self.n = Pieces(path), n
        self.atoms: dict[str, tuple[int, int, bytes]] = {}
        self.older: dict[str, tuple[bytes, int, int]] = {}
        self.older_atoms: dict[str, tuple[int, int, bytes]] = {}
        self.lists: dict[str, list[tuple[int, bytes]]] = {}

    def atom(self, s: str) -> tuple[int, int, bytes]:
        if (got := self.atoms.get(s)) is None:
            score, lack, ids = _two_best(self.v, s)
            got = self.atoms[s] = (score, lack, np.array(ids, "<u4").tobytes())
        return got

    def atoms_of(self, key: str) -> list[str]:
        """A chunk's parts that no piece joins."""
        chunk, beside = MARK + key.replace(" ", MARK), self.v.beside
        cuts = [i for i, pair in enumerate(map(add, chunk, chunk[1:]), 1) if pair not in beside]
        if not cuts:
            return [chunk]
        return [chunk[a:b] for a, b in zip([0, *cuts], [*cuts, len(chunk)], strict=True)]

    def prepare(self, docs: list[list[str]]) -> None:
        """Fill the caches for the chunks of a batch of texts, in bulk."""
        if len(self) > CACHED:  # what is in use comes back from the older generation
            self.older = dict(self)
            self.clear()
        if len(self.atoms) > CACHED:
            self.older_atoms, self.atoms = self.atoms, {}
        known, older, missing = self.atoms, self.older, []
        for k in set().union(*docs) - self.keys():
            if (got := older.get(k)) is None:
                missing.append(k)
            else:
                self[k] = got
        new = {k: self.atoms_of(k) for k in missing}
        single, past, fresh = self.v.score, self.older_atoms, set()
        for parts in new.values():
            for a in parts:
                if a not in known:
                    if a in past:
                        known[a] = past[a]
                    else:
                        fresh.add(a)
        bulk = [a for a in fresh if len(a) <= WIDEST and all(map(single.__contains__, a))]
        known.update(_two_best_many(self.v, bulk))
        for a in fresh.difference(bulk):
            self.atom(a)
        for key, parts in new.items():
            if len(parts) == 1:
                score, lack, ids = known[parts[0]]
                self[key] = (ids, score, lack)
            elif len(parts) == 2:
                (s, l, x), (t, m, y) = known[parts[0]], known[parts[1]]
                self[key] = (x + y, s + t, l if l < m else m)
            else:
                own = [known[a] for a in parts]
                self[key] = (b"".join([x[2] for x in own]), sum([x[0] for x in own]), min([x[1] for x in own]))

    def __missing__(self, key: str) -> tuple[bytes, int, int]:
        self.prepare([[key]])
        return self[key]

    def alternatives(self, key: str) -> list[tuple[int, bytes]]:
        """(what it lacks, ids) of the chunk's best `n`."""
        if (got := self.lists.get(key)) is None:
            if len(self.lists) > CACHED // 4:
                self.lists.clear()
            found = n_best(self.v, MARK + key.replace(" ", MARK), self.n)
            got = self.lists[key] = [(found[0][0] - s, np.array(ids, "<u4").tobytes()) for s, ids in found]
        return got

    @staticmethod
    def chunks(text: str) -> list[str]:
        """Keys of a text's chunks, which begin at each run of spaces: what follows the
        first mark, spaces for further ones."""
        parts = text.split(" ")
        if "" not in parts:
            return parts
        out, run = [], 0
        for k, p in enumerate(parts):
            if p or (k == len(parts) - 1 and text):
                out.append(" " * run + p)
                run = 0
            else:
                run += 1
        return out

    def segment(self, text: str, chunks: list[str] | None = None) -> list[tuple[int, bytes]]:
        """The best `n` segmentations of a text as (score, ids as bytes), best first.
        `chunks`: those of the text, if at hand."""
        chunks = self.chunks(text) if chunks is None else chunks
        best, scores, lacks = map(list, zip(*map(self.__getitem__, chunks), strict=True)) if chunks else ([], [], [])
        total = sum(scores)
        lack, few = np.array(lacks, np.int64), self.n - 1
        near = np.flatnonzero(lack <= np.partition(lack, few - 1)[few - 1]) if len(lack) > few > 0 else np.arange(len(lack))
        # Candidates: sets of (chunk, choice) instead of the best, by what they lack together.
        combos: list[tuple[int, tuple]] = [(0, ())]
        for k in sorted(near.tolist(), key=lambda k: (lacks[k], k))[:few]:
            if lacks[k] >= NONE:
                break
            options = self.alternatives(chunks[k])
            combos = sorted([(d + e, (*c, (k, j)) if j else c) for d, c in combos for j, (e, _) in enumerate(options)])[: self.n]
        out = []
        for d, changes in combos:
            parts = best
            if changes:
                parts = best.copy()
                for k, j in changes:
                    parts[k] = self.alternatives(chunks[k])[j][1]
            out.append((total - d, b"".join(parts)))
        return out


def decode(v: Pieces, ids: list[int]) -> bytes:
    """UTF-8 text of pieces; the mark that encoding puts first goes."""
    return b"".join(map(v.spelt.__getitem__, ids)).removeprefix(b" ")


_segmenters: dict[tuple[str, int], Segmenter] = {}


def segmenter(path: str, n: int) -> Segmenter:
    claim("pieces", _segmenters.clear)
    if (path, n) not in _segmenters:
        _segmenters[path, n] = Segmenter(path, n)
    return _segmenters[path, n]


def vocabulary_path(name: str = VOCABULARY) -> str:
    from recql import _tokenizer_assets

    return _tokenizer_assets.path(name)


def segment_documents(docs: DataFrame, n: int = BEST, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, with_ids: bool = False) -> DataFrame:
    """For each row: id, n_pieces, score and ids_crc32 of the best segmentation,
    round_trip (its decoding is the text), and the scores, lengths and digests of the
    best `n`; with `with_ids` their ids too."""
    model = path or vocabulary_path()

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seg = segmenter(model, n)
        gc.freeze()  # the caches hold no cycles: later collections needn't walk them
        for b in batches(rows, 256):
            raw = texts(b.column(1))
            chunks = [seg.chunks(t.decode("utf-8", "replace")) for t in raw]
            seg.prepare(chunks)
            found = [seg.segment("", c) for c in chunks]
            first = [np.frombuffer(f[0][1], "<u4").tolist() for f in found]
            listed = lambda g, kind: pa.array([[g(s, i) for s, i in f] for f in found], pa.list_(kind))
            cols = {
                id_col: b.column(0), "n_pieces": pa.array(map(len, first), pa.int64()), "score": pa.array([f[0][0] for f in found], pa.int64()), "ids_crc32": pa.array([zlib.crc32(f[0][1]) for f in found], pa.int64()),
                "round_trip": pa.array([decode(seg.v, i) == t for i, t in zip(first, raw, strict=True)], pa.bool_()),
                "nbest_scores": listed(lambda s, i: s, pa.int64()), "nbest_pieces": listed(lambda s, i: len(i) // 4, pa.int64()), "nbest_crc32": listed(lambda s, i: zlib.crc32(i), pa.int64()),
            }
            if with_ids:
                cols["nbest_ids"] = listed(lambda s, i: np.frombuffer(i, "<u4").tolist(), pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays(list(cols.values()), names=list(cols))

    schema = f"`{id_col}` long, n_pieces long, score long, ids_crc32 long, round_trip boolean, nbest_scores array<long>, nbest_pieces array<long>, nbest_crc32 array<long>" + ", nbest_ids array<array<long>>" * with_ids
    return narrow(docs, id_col, text_col).mapInArrow(run, schema)


def decode_documents(segmented: DataFrame, ids_col: str, id_col: str = "doc_id", path: str | None = None) -> DataFrame:
    """(id, text) of a column of piece ids; a null column gives a null text."""
    model = path or vocabulary_path()

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = segmenter(model, BEST).v
        for b in rows:
            out = [None if i is None else decode(v, i).decode("utf-8", "replace") for i in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.string())], names=[id_col, "text"])

    return segmented.select(id_col, ids_col).mapInArrow(run, f"`{id_col}` long, text string")
