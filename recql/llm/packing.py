"""Packing documents into sequences by a configuration linear program.

The lengths of all pieces are counted into a histogram, at most one entry for each
length up to the sequence length. A configuration is a multiset of lengths that fits
one sequence; the program asks for the fewest configurations that cover the
histogram. It is solved on the driver by multiplicative weights (`fractional_cover`):
prices of lengths and amounts of configurations chase each other, a knapsack recursion
finds the configurations that the prices make worth offering, and the prices bound the
optimum from below. Amounts are rounded in a few ways; what is left over is placed by
best fit decreasing, on (pattern, multiplicity) runs instead of single bins, and the
plan of fewest sequences is taken, best fit alone among them. All this depends on the
number of lengths, not of documents.

Pieces then find their place by arithmetic alone: a piece's rank among pieces of its
length says which run, bin and slot it has. Ranks are counted in buckets of hashed ids,
as many as the square root of a length's pieces: so both a bucket and the list of a
length's buckets stay small when a third of all pieces have one length.

Results for odd input: null texts count as empty; an empty text is its end id alone;
texts of any length are cut into whole pieces; rows that repeat an id are placed
each; an empty table packs into no sequence.
"""

from __future__ import annotations

import bisect
import math
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..storage import materialise
from .common import batches, claim, narrow, texts

CAPACITY, END_ID, TOKENIZER = 2048, 0, "word_bpe_49k.json"
#: Rounds of pricing and steps of the weights between them, size of a step, how near the best a configuration must come to be offered, and at what share of its largest use.
ROUNDS, STEPS, ETA, SLACK, NEWCOMER = 25, 400, 0.25, 0.05, 0.05
#: Entries of each of the two generations of a worker's word cache.
CACHED = 300_000


def tokenizer_path(name: str = TOKENIZER) -> str:
    from recql import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordIds(dict):
    """Ids of white-space separated chunks as little-endian bytes, computed once each.

    The tokenizer never joins characters across white space, so the ids of a text are
    those of its chunks in turn. Chunks of Latin-1 characters, for which normalising
    is lower-casing, go straight to the merge model; others through the tokenizer."""

    #: Fixed value: the split pattern of the vocabulary file.
    SPLIT = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.merge = self.tokenizer.model.tokenize
        self.parts: dict[str, bytes] = {}
        self.older: dict[bytes, bytes] = {}
        self.older_parts: dict[str, bytes] = {}
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
        hidden = [b for b in range(256) if b not in set(shown)]
        self.shown = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(hidden)}

    def part(self, s: str) -> bytes:
        if (v := self.parts.get(s)) is None:
            if len(self.parts) > CACHED:
                self.older_parts, self.parts = self.parts, {}
            if (v := self.older_parts.get(s)) is None:
                spelled = s if s.isascii() and s.isprintable() else s.encode().decode("latin-1").translate(self.shown)
                v = b"".join([t.id.to_bytes(4, "little") for t in self.merge(spelled)])
            self.parts[s] = v
        return v

    def __missing__(self, chunk: bytes) -> bytes:
        if len(self) > CACHED:  # what is in use comes back from the older generation
            self.older = dict(self)
            self.clear()
        if (v := self.older.get(chunk)) is not None:
            self[chunk] = v
            return v
        s = chunk.decode("utf-8", "replace")
        if max(s) < "Ā" and "<|" not in s:
            s = s.lower()
            # Most chunks are letters, perhaps with one mark after them: the pattern would cut them just so.
            if s.isalpha():
                v = self.part(s)
            elif s[:-1].isalpha() and not s[-1].isnumeric() and not s[-1].isspace():
                v = self.part(s[:-1]) + self.part(s[-1])
            else:
                v = b"".join(map(self.part, self.SPLIT.findall(s)))
        else:
            v = b"".join(i.to_bytes(4, "little") for i in self.tokenizer.encode(s, add_special_tokens=False).ids)
        self[chunk] = v
        return v

    def of(self, text: bytes) -> bytes:
        return b"".join(map(self.__getitem__, text.split()))


_word_ids: dict[str, WordIds] = {}


def word_ids(path: str) -> WordIds:
    """One cache for each worker process and vocabulary."""
    claim("packing", _word_ids.clear)
    if path not in _word_ids:
        _word_ids[path] = WordIds(path)
    return _word_ids[path]


def _cut(path: str, capacity: int, end_id: int, with_ids: bool):
    end, width = end_id.to_bytes(4, "little"), 4 * capacity

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = word_ids(path)
        for b in batches(rows):
            doc, piece, start, length, crc, ids = [], [], [], [], [], []
            for d, t in zip(b.column(0).to_pylist(), texts(b.column(1)), strict=True):
                raw = known.of(t) + end
                for k, i in enumerate(range(0, len(raw), width)):
                    part = raw[i : i + width]
                    doc.append(d), piece.append(k), start.append(i // 4), length.append(len(part) // 4), crc.append(zlib.crc32(part))
                    if with_ids:
                        ids.append(np.frombuffer(part, "<u4").astype(np.int32))
            cols = {"doc_id": pa.array(doc, pa.int64()), "piece": pa.array(piece, pa.int32()), "start": pa.array(start, pa.int64()), "length": pa.array(length, pa.int64()), "ids_crc32": pa.array(crc, pa.int64())}
            if with_ids:
                cols["ids"] = pa.array(ids, pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays(list(cols.values()), names=list(cols))

    return run


def cut_pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """Token pieces of at most `capacity` ids; `with_ids` keeps the ids themselves."""
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * with_ids
    return narrow(docs, id_col, text_col).mapInArrow(_cut(path or tokenizer_path(), capacity, end_id, with_ids), schema)


Pattern = tuple[tuple[int, int], ...]
Runs = list[tuple[Pattern, int]]


def dearest(price: np.ndarray, capacity: int, slack: float = 0.0) -> list[Pattern]:
    """Configurations of largest total price, the best first: of those that hold a
    given length, the dearest, if within `slack` of the best of all. price[l] is that
    of one length l (zero: not offered). Unbounded knapsack, each step over all
    lengths at once."""
    offered = np.flatnonzero(price[: capacity + 1] > 0)
    offered = offered[offered > 0]
    value, pick = np.zeros(capacity + 1), np.zeros(capacity + 1, np.int64)
    upto = np.searchsorted(offered, np.arange(capacity + 1), "right")
    cost = price[offered]
    for room in range(1, capacity + 1):
        value[room] = value[room - 1]
        if n := upto[room]:
            v = cost[:n] + value[room - offered[:n]]
            if v[k := int(v.argmax())] > value[room]:
                value[room], pick[room] = v[k], offered[k]
    total = cost + value[capacity - offered]
    out = []
    for k in np.argsort(-total, kind="stable"):
        if total[k] < (1 - slack) * total.max() or total[k] <= 0:
            break
        got, room = {int(offered[k]): 1}, capacity - int(offered[k])
        while room > 0:
            if l := int(pick[room]):
                got[l] = got.get(l, 0) + 1
            room -= l or 1
        out.append(tuple(sorted(got.items(), reverse=True)))
    return out


def worth(pattern: Pattern, price: np.ndarray) -> float:
    return float(sum(price[l] * a for l, a in pattern))


@dataclass
class Cover:
    """Amounts of configurations whose sum is `total`, and the least sum that any cover can have."""

    amounts: dict[Pattern, float]
    total: float
    bound: float
    averaged: dict[Pattern, float] = field(default_factory=dict)


def fractional_cover(need: np.ndarray, capacity: int, start: Runs, rounds: int = ROUNDS, steps: int = STEPS) -> Cover:
    """The covering program by multiplicative weights. Every length has a weight, its
    price, which grows exponentially while less of it is covered than is needed and
    falls while more is; every configuration has an amount, which grows while its
    lengths' prices exceed the one sequence that it costs and falls while they do not.
    Each step looks one step ahead (the last change counts twice), and the later steps
    of a round are averaged. After each round the knapsack adds the dearest
    configurations and bounds the program from below: prices divided by the dearest
    configuration are a solution of the dual. It ends when that bound, rounded up,
    is reached."""
    rows = np.flatnonzero(need)
    n, at = need[rows].astype(float), np.full(capacity + 1, -1)
    at[rows] = np.arange(len(rows))
    known: dict[Pattern, int] = {}
    amount = np.zeros(0)
    alone = n / (capacity // rows)  # sequences that a length takes by itself

    def offer(patterns: list[Pattern], share: float) -> None:
        nonlocal amount
        new = [p for p in dict.fromkeys(patterns) if p not in known]
        known.update({p: len(known) + i for i, p in enumerate(new)})
        amount = np.append(amount, [share * min(need[l] / a for l, a in p) for p in new])

    offer([p for p, _ in start], 0.0)
    for p, m in start:
        amount[known[p]] += m
    weight = rows / capacity
    best = Cover({p: float(x) for p, x in zip(known, amount, strict=True)}, float(amount.sum()), float((rows * n).sum() / capacity))
    mean_weight = weight
    for _ in range(rounds):
        for w in (weight, mean_weight):
            price = np.zeros(capacity + 1)
            price[rows] = w
            found = dearest(price, capacity, SLACK)
            best.bound = max(best.bound, float((w * n).sum() / worth(found[0], price)))
            offer(found, NEWCOMER)
        if np.ceil(best.total - 1e-6) <= np.ceil(best.bound - 1e-6):
            break
        col = np.repeat(np.arange(len(known)), [len(p) for p in known])
        row = np.array([at[l] for p in known for l, _ in p])
        held = np.array([a for p in known for _, a in p], float)
        share = held / n[row]
        covered = lambda x: np.bincount(row, share * x[col], len(rows))  # noqa: B023, E731
        gained = lambda y: np.bincount(col, held * y[row], len(known))  # noqa: B023, E731
        log_x, log_y = np.log(np.maximum(amount, 1e-9)), np.log(np.maximum(weight, 1e-12))
        cover, gain = covered(amount), gained(weight)
        sum_x, sum_y = np.zeros(len(known)), np.zeros(len(rows))
        for t in range(steps):
            now_cover, now_gain = covered(amount), gained(weight)
            log_x = np.maximum(log_x + np.clip(ETA * (2 * now_gain - gain - 1), -1, 1), -25)
            log_y = np.maximum(log_y - np.clip(ETA * (2 * now_cover - cover - 1), -1, 1), -40)
            cover, gain = now_cover, now_gain
            amount, weight = np.exp(log_x), np.exp(log_y)
            if t >= steps // 2:
                sum_x, sum_y = sum_x + amount, sum_y + weight
        mean, mean_weight = sum_x / (steps - steps // 2), sum_y / (steps - steps // 2)
        best.averaged = {p: float(x) for p, x in zip(known, mean, strict=True)}
        for x in (amount, mean):  # what is not covered in full is topped up by itself
            total = float(x.sum() + (np.maximum(0, 1 - covered(x)) * alone).sum())
            if total < best.total:
                best.total, best.amounts = total, {p: float(v) for p, v in zip(known, x, strict=True)}
    return best


def best_fit(need: np.ndarray, capacity: int, begun: Runs = ()) -> Runs:
    """Best fit decreasing of `need` into begun and new sequences, whole runs of equal ones at a time."""
    open_: dict[int, list[tuple[dict[int, int], int]]] = {}  # room left -> (pattern so far, multiplicity)
    rooms: list[int] = []

    def push(room: int, pattern: dict[int, int], m: int) -> None:
        if m > 0:
            if room not in open_:
                bisect.insort(rooms, room)
                open_[room] = []
            open_[room].append((pattern, m))

    for p, m in begun:
        push(capacity - sum(l * a for l, a in p), dict(p), m)
    for l in np.flatnonzero(need)[::-1].tolist():
        n = int(need[l])
        while n:
            at = bisect.bisect_left(rooms, l)
            if at == len(rooms):
                room, pattern, m = capacity, {}, n
            else:
                room = rooms[at]
                pattern, m = open_[room].pop()
                if not open_[room]:
                    del open_[room], rooms[at]
            per = room // l
            filled = min(m, n // per)
            last = min(n - filled * per, per) if filled < m else 0
            push(room - per * l, pattern | {l: pattern.get(l, 0) + per}, filled)
            if last:
                push(room - last * l, pattern | {l: pattern.get(l, 0) + last}, 1)
            if pattern:
                push(room, pattern, m - filled - (last > 0))
            n -= filled * per + last
    return [(tuple(sorted(p.items(), reverse=True)), m) for stack in open_.values() for p, m in stack]


def rounded(amounts: dict[Pattern, float], need: np.ndarray, capacity: int, rule) -> Runs:
    """Whole numbers of the configurations, the largest amounts first, none beyond need; the rest by best fit."""
    left, runs = need.copy(), []
    for p, x in sorted(amounts.items(), key=lambda i: (-i[1], i[0])):
        m = min([int(rule(x)), *(int(left[l]) // a for l, a in p)])
        if m > 0:
            runs.append((p, m))
            for l, a in p:
                left[l] -= a * m
    return best_fit(left, capacity, runs)


def plan_sequences(counts: dict[int, int], capacity: int = CAPACITY, rounds: int = ROUNDS) -> tuple[Runs, float]:
    """(pattern, number of sequences) runs that hold each length as often as counted,
    never more sequences than best fit decreasing takes, and the least number that any
    plan could have."""
    need = np.zeros(capacity + 1, np.int64)
    for l, n in counts.items():
        need[l] += n
    if not need.any():
        return [], 0.0
    used = lambda runs: sum(m for _, m in runs)
    best = best_fit(need, capacity)
    cover = fractional_cover(need, capacity, best, rounds)
    for amounts in (cover.amounts, cover.averaged):
        for rule in (lambda x: np.floor(x + 1e-6), np.rint, lambda x: np.ceil(x - 1e-3)):
            if used(best) > np.ceil(cover.bound - 1e-6):
                best = min(best, rounded(amounts, need, capacity, rule), key=used)
    return best, cover.bound


def solve(counts: dict[int, int], capacity: int = CAPACITY, rounds: int = ROUNDS) -> Runs:
    """The runs of `plan_sequences` alone."""
    return plan_sequences(counts, capacity, rounds)[0]


def places(runs: list[tuple[Pattern, int]]) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, last rank, sequences of the run, its first sequence, offset) rows."""
    rank: dict[int, int] = {}
    out, base = [], 0
    for p, m in runs:
        at = 0
        for l, a in p:
            r = rank.get(l, 0)
            out.append((l, r, r + a * m, m, base, at))
            rank[l] = r + a * m
            at += a * l
        base += m
    return out


def _place(plan: dict[int, tuple[np.ndarray, ...]]):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in rows:
            length = b.column("length").to_numpy(zero_copy_only=False)
            rank = b.column("_rank").to_numpy(zero_copy_only=False)
            seq, off = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            for l in np.unique(length):
                sel = np.flatnonzero(length == l)
                first, m, base, at = plan[int(l)]
                k = np.searchsorted(first, rank[sel], "right") - 1
                slot, inside = np.divmod(rank[sel] - first[k], m[k])
                seq[sel], off[sel] = base[k] + inside, at[k] + slot * l
            keep = b.drop_columns(["_rank"])
            yield pa.RecordBatch.from_arrays([*keep.columns, pa.array(seq), pa.array(off)], names=[*keep.schema.names, "sequence_id", "offset"])

    return run


def pack(pieces: DataFrame, capacity: int = CAPACITY, rounds: int = ROUNDS) -> DataFrame:
    """`pieces` with `sequence_id` and `offset`. `pieces` is a written table: it is read three times."""
    spark = pieces.sparkSession
    hist = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    rows = places(solve(hist, capacity, rounds))
    plan: dict[int, tuple[np.ndarray, ...]] = {}
    for l in {r[0] for r in rows}:
        own = np.array([r[1:] for r in rows if r[0] == l], np.int64)
        plan[l] = (own[:, 0], own[:, 2], own[:, 3], own[:, 4])
    counts = spark.createDataFrame([(l, math.isqrt(n) + 1) for l, n in hist.items()], "length long, _buckets long")
    dealt = pieces.join(F.broadcast(counts), "length").withColumn("_bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.col("_buckets"))).drop("_buckets")
    per = dealt.groupBy("length", "_bucket").agg(F.count("*").alias("_n"))
    before = F.coalesce(F.sum("_n").over(Window.partitionBy("length").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = materialise(per.select("length", "_bucket", before.alias("_before")), "starts")
    local = F.row_number().over(Window.partitionBy("length", "_bucket").orderBy("doc_id", "piece", "ids_crc32")) - 1
    ranked = dealt.withColumn("_local", local).join(starts, ["length", "_bucket"]).withColumn("_rank", (F.col("_before") + F.col("_local")).cast("long"))
    ranked = ranked.select(*pieces.columns, "_rank")
    schema = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in pieces.schema) + ", sequence_id long, offset long"
    return ranked.mapInArrow(_place(plan), schema)


def pack_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path: str | None = None, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """Every document cut and placed; see `cut_pieces` and `pack`."""
    return pack(materialise(cut_pieces(docs, id_col, text_col, path, capacity, end_id, with_ids), "pieces"), capacity)


def sequences(packed: DataFrame) -> DataFrame:
    """The sequences themselves, from a packing made `with_ids`: sequence_id, length, ids."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "ids")))  # a sequence holds at most `capacity` pieces
    return packed.groupBy("sequence_id").agg(F.sum("length").alias("length"), F.flatten(F.transform(parts, lambda p: p["ids"])).alias("ids"))
