"""Class-based bigram language model: exchange clustering, smoothed scores.

Types. Every word of the training texts has a class of its own choosing, however rare.
The HEAD most frequent words are looked up in a broadcast of bounded size; all others,
the tail, meet their counts and classes in joins, whose keys are rare words only and
come once a text, so no key is hot.

Classes. Exchange clustering maximises the likelihood of class bigrams. The CORE most
frequent types are exchanged on the driver over their bigram counts, a CORE x CORE
table whatever the corpus. Then the other words of the head, and after them the tail,
enter the classes: each goes where the likelihood of the class bigrams gains most
by it, given how often each class stands before and after it in all training texts. In
between, ROUNDS distributed sweeps exchange the head: each moves half of the types, every
one to where the likelihood gains most if it alone moved, and stays if the likelihood
of all class bigrams has risen. Company is summed by type or word across the cluster.

Score. log10 of P(class | class before) * P(word | class), the first smoothed towards
class frequencies, the second additively, and both together towards P(word), which
keeps words whose few occurrences say little about their class from costing more than
they are worth; texts begin after an end. Words that were not seen are one event in the
class that holds most words seen once. So the probabilities of all words, the end and
that event sum to one after any class.

Counts cover all training documents. Texts are coded once into a written table that all
later passes read.

Results for odd input: a null or empty text is its end token; rows with a null id are
held out of training by the caller's rule or learnt from like others; rows that repeat
are scored each; with no training rows, counts are 0 and every probability is the
smoothing's; texts and words of any length are scored whole; equally good classes go to
the smaller number, equally frequent words to the head in order of their bytes.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from ..storage import materialise
from .common import batches, claim, texts, words_of

#: Words in the broadcast, types exchanged on the driver, classes, sweeps there and across the cluster.
HEAD, CORE, CLASSES, SWEEPS, ROUNDS = 1 << 16, 1024, 48, 6, 2
#: Weight of the class frequencies in a transition, of a word in its class and among all words, and share of the class model in a word's probability.
PULL, ADD, MIX = 8.0, 1.0, 0.75
#: The end token's entry in the counts; no word holds white space.
END = b"\n"
FLUSH = 1_000_000


def _count_words(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: Counter = Counter()

    def flush() -> Iterator[pa.RecordBatch]:
        items = list(seen.items())
        for i in range(0, len(items), 100_000):
            part = items[i : i + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in part], pa.binary()), pa.array([n for _, n in part], pa.int64())], names=["w", "c"])
        seen.clear()

    for b in batches(rows):
        for t in texts(b.column(0)):
            seen.update(words_of(t))
        seen[END] += b.num_rows
        if len(seen) > FLUSH:
            yield from flush()
    yield from flush()


class _Head:
    """The head's words in a worker: word -> type."""

    held: tuple[object, dict[bytes, int]] | None = None

    @classmethod
    def drop(cls) -> None:
        cls.held = None

    @classmethod
    def of(cls, shared) -> dict[bytes, int]:
        claim("head", cls.drop)
        if cls.held is None or cls.held[0] is not shared.value:
            cls.held = (shared.value, {w: i for i, w in enumerate(shared.value.to_pylist(), 1)})
        return cls.held[1]


def _code(shared):
    """Types of the words; the k-th distinct word of a text that is not in the head is -1 - k."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        get = _Head.of(shared).get
        for b in batches(rows):
            types, tails = [], []
            for t in texts(b.column(1)):
                words = words_of(t)
                found = list(map(get, words))
                tail: dict[bytes, int] = {}
                if None in found:
                    found = [-1 - tail.setdefault(w, len(tail)) if f is None else f for w, f in zip(words, found, strict=True)]
                types.append(np.array(found, np.int32))
                tails.append(list(tail))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(types, pa.list_(pa.int32())), pa.array(tails, pa.list_(pa.binary()))], names=["_id", "_learn", "types", "tail"])

    return run


def _flat(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values and offsets of a list column."""
    offsets = col.offsets.to_numpy()
    return col.flatten().to_numpy(zero_copy_only=False), offsets - offsets[0]


def _in_line(flat: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The types of many texts in one array, an end before, between and after them, and each type's place there."""
    at = np.repeat(np.arange(1, len(offsets)), np.diff(offsets)) + np.arange(len(flat))
    out = np.zeros(len(flat) + len(offsets), np.int64)
    out[at] = flat
    return out, at


def _class_of(s: np.ndarray, of: np.ndarray) -> np.ndarray:
    """Classes of types in line; -1 for those that have none, the tail among them."""
    return np.where(s >= 0, of[np.maximum(s, 0)], -1)


def _pairs(size: int, translate):
    """Counts of neighbouring codes from 0 to `size` in the training texts' sequences."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size * size, np.int64)
        for b in batches(rows, 2048):
            s = translate(b.column(0))
            a, b_ = s[:-1], s[1:]
            ok = (a >= 0) & (a < size) & (b_ >= 0) & (b_ < size)
            total += np.bincount(a[ok] * size + b_[ok], minlength=size * size)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at // size), pa.array(at % size), pa.array(total[at])], names=["a", "b", "n"])

    return run


def _pair_table(rows: DataFrame, size: int, translate) -> np.ndarray:
    """Dense table of pair counts; at most size * size rows come to the driver."""
    got = rows.mapInArrow(_pairs(size, translate), "a long, b long, n long").groupBy("a", "b").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros((size, size))
    out[got["a"].to_numpy(), got["b"].to_numpy()] = got["n"].to_numpy()
    return out


def _xlogx(x: np.ndarray) -> np.ndarray:
    return x * np.log(np.maximum(x, 1e-300))


def likelihood(moves: np.ndarray) -> float:
    """Log likelihood of class bigrams, but for what no choice of classes changes."""
    return float(_xlogx(moves).sum() - _xlogx(moves.sum(1)).sum() - _xlogx(moves.sum(0)).sum())


def gains(table: np.ndarray, after: np.ndarray, before: np.ndarray, self_: float) -> np.ndarray:
    """What the likelihood gains, up to the same constant for all, by putting a type into
    each class. `table`: class bigrams without the type; `after`, `before`: how often
    each class follows and precedes it; `self_`: how often it follows itself. Bigrams of
    the type with other classes are in those classes' sums wherever it goes."""
    rows, cols, diag = table.sum(1) + before, table.sum(0) + after, table.diagonal()
    row = _xlogx(table + after) - _xlogx(table)
    col = _xlogx(table + before[:, None]) - _xlogx(table)
    gain = row.sum(1) - row.diagonal() + col.sum(0) - col.diagonal() + _xlogx(diag + after + before + self_) - _xlogx(diag)
    gain -= _xlogx(rows + after.sum() + self_) - _xlogx(rows)
    return gain - (_xlogx(cols + before.sum() + self_) - _xlogx(cols))


def best_class(table: np.ndarray, after: np.ndarray, before: np.ndarray, self_: float, own: int) -> int:
    """Where a type of class `own` goes, given the class bigrams with it in there."""
    if not after.any() and not before.any():
        return own
    table = table.copy()
    table[own] -= after
    table[:, own] -= before
    table[own, own] -= self_
    gain = gains(table, after, before, self_)
    best = int(gain.argmax())
    return best if gain[best] > gain[own] + 1e-9 * abs(gain[own]) else own


def exchange(counts: np.ndarray, classes: int, sweeps: int = SWEEPS) -> np.ndarray:
    """Class of each type by exchange clustering of its bigram counts: type by type,
    each goes where the likelihood of class bigrams is largest, until none moves."""
    n = len(counts)
    own = np.arange(n) % classes
    member = np.eye(classes)[own]
    table = member.T @ counts @ member
    for _ in range(sweeps):
        moved = 0
        for w in range(n):
            after, before, self_ = counts[w] @ member, counts[:, w] @ member, counts[w, w]
            k = own[w]
            after[k] -= self_
            before[k] -= self_
            best = best_class(table, after, before, self_, k)
            if best != k:
                for c, sign in ((k, -1), (best, 1)):
                    table[c] += sign * after
                    table[:, c] += sign * before
                    table[c, c] += sign * self_
                member[w], own[w] = 0, best
                member[w, best] = 1
                moved += 1
        if not moved:
            break
    return own


def entering(table: np.ndarray, item: np.ndarray, feature: np.ndarray, n: np.ndarray, items: int) -> np.ndarray:
    """Class of each of many items that are in no class yet: `gains` for all at once, from
    their company (item, feature, count), sorted by item. Feature c is class c before
    the item, classes + c the class after it, 2 * classes the item itself."""
    classes = len(table)
    rows, cols, diag = table.sum(1), table.sum(0), table.diagonal()
    grow = lambda x, by: _xlogx(x + by) - _xlogx(x)
    gain = np.zeros((items, classes))
    before, after = np.zeros((items, classes)), np.zeros((items, classes))
    self_ = np.bincount(item, n * (feature == 2 * classes), items)
    for side, held, by_class in ((feature < classes, before, table), ((feature >= classes) & (feature < 2 * classes), after, table.T)):
        i, c, k = item[side], feature[side] % classes, n[side].astype(float)
        held[i, c] = k
        if len(i):
            starts = np.flatnonzero(np.append(True, i[1:] != i[:-1]))
            for lo in range(0, len(starts), 4096):  # in slices, for memory
                some = starts[lo : lo + 4096]
                end = starts[lo + 4096] if lo + 4096 < len(starts) else len(i)
                gain[i[some]] += np.add.reduceat(grow(by_class[c[some[0] : end]], k[some[0] : end, None]), some - some[0], axis=0)
    gain += grow(diag, before + after + self_[:, None]) - grow(diag, before) - grow(diag, after)
    gain -= grow(rows + before, after.sum(1, keepdims=True) + self_[:, None]) + grow(cols + after, before.sum(1, keepdims=True) + self_[:, None])
    return gain.argmax(1).astype(np.int32)


_COMPANY = np.dtype([("f", "<u2"), ("n", "<u4")])


def _packed(item: np.ndarray, feature: np.ndarray, width: int) -> tuple[np.ndarray, pa.Array]:
    """Items, and for each its counted features in bytes."""
    code, n = np.unique(item.astype(np.int64) * width + feature, return_counts=True)
    items, first = np.unique(code // width, return_index=True)
    packed = np.empty(len(code), _COMPANY)
    packed["f"], packed["n"] = code % width, n
    offsets = np.append(first, len(code)).astype(np.int32) * _COMPANY.itemsize
    return items, pa.BinaryArray.from_buffers(pa.binary(), len(items), [None, pa.py_buffer(offsets.tobytes()), pa.py_buffer(packed.tobytes())])


def _features(s: np.ndarray, of: np.ndarray, classes: int) -> tuple[np.ndarray, np.ndarray]:
    """(place in line, feature) of each type's company in classes, and of types that follow themselves."""
    c = _class_of(s, of)
    same = np.flatnonzero((s[1:] == s[:-1]) & (s[1:] > 0))
    differ = s[1:] != s[:-1]
    before, after = np.flatnonzero(differ & (c[:-1] >= 0)) + 1, np.flatnonzero(differ & (c[1:] >= 0))
    place = np.concatenate([before, after, same])
    return place, np.concatenate([c[before - 1], classes + c[after + 1], np.full(len(same), 2 * classes)])


def _head_company(shared, classes: int, wanted):
    """(type, packed): the company of the types in the head for which `wanted` holds."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, held, size = shared.value, [], 0

        def flush() -> pa.RecordBatch:
            types, packed = _packed(*map(np.concatenate, zip(*held, strict=True)), 2 * classes + 1)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(types), packed], names=["key", "packed"])

        for b in batches(rows, 2048):
            s, _ = _in_line(*_flat(b.column(0)))
            place, feature = _features(s, of, classes)
            ok = (s[place] >= 0) & wanted(np.maximum(s[place], 0))
            held.append((s[place[ok]], feature[ok]))
            size += len(held[-1][0])
            if size > 4_000_000:
                yield flush()
                size = 0
        if held:
            yield flush()

    return run


def _tail_company(shared, classes: int):
    """(word, packed): the company of the words beyond the head."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches(rows, 2048):
            flat, offsets = _flat(b.column(0))
            words, starts = b.column(1).flatten(), b.column(1).offsets.to_numpy()
            s, at = _in_line(flat, offsets)
            number = np.full(len(s), -1, np.int64)  # of the tail word in this batch
            number[at] = np.where(flat < 0, np.repeat(starts[:-1] - starts[0], np.diff(offsets)) - 1 - flat, -1)
            line = np.where(number >= 0, -1 - number, s)  # distinct texts' words must not look alike
            place, feature = _features(line, shared.value, classes)
            ok = number[place] >= 0
            items, packed = _packed(number[place[ok]], feature[ok], 2 * classes + 1)
            yield pa.RecordBatch.from_arrays([words.take(pa.array(items)), packed], names=["key", "packed"])

    return run


def _by_key(rows: Iterator[pa.RecordBatch]) -> Iterator[tuple[list, np.ndarray, np.ndarray, np.ndarray]]:
    """Keys and their summed company (item, feature, count), from rows sorted by key, some keys at a time."""
    rest: list[tuple[object, bytes]] = []
    for b in chain(batches(rows, 20_000), [None]):
        if b is not None:
            rest += zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)
        last = len(rest)
        while b is not None and last and rest[last - 1][0] == rest[-1][0]:
            last -= 1
        some, rest = rest[:last], rest[last:]
        if not some:
            continue
        number: dict[object, int] = {}
        at = np.array([number.setdefault(k, len(number)) for k, _ in some])
        data = np.frombuffer(b"".join([p for _, p in some]), _COMPANY)
        at = np.repeat(at, [len(p) // _COMPANY.itemsize for _, p in some])
        width = int(data["f"].max(initial=0)) + 1
        code, inverse = np.unique(at * width + data["f"], return_inverse=True)
        n = np.bincount(inverse, data["n"], len(code))
        yield list(number), code // width, code % width, n


def _enter(table: np.ndarray, kind):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for keys, item, feature, n in _by_key(rows):
            yield pa.RecordBatch.from_arrays([pa.array(keys, kind), pa.array(entering(table, item, feature, n, len(keys)), pa.int32())], names=["key", "class"])

    return run


def _move(table: np.ndarray, shared):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        classes = len(table)
        for keys, item, feature, n in _by_key(rows):
            company = np.zeros((len(keys), 2 * classes + 1))
            company[item, feature] = n
            best = [best_class(table, c[classes:-1], c[:classes], c[-1], shared.value[k]) for k, c in zip(keys, company, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(best, pa.int32())], names=["key", "class"])

    return run


def _chosen(company: DataFrame, choose, kind: str) -> DataFrame:
    """(key, class), company brought together by key in sorted runs, so that no task holds more than some keys."""
    return company.repartition("key").sortWithinPartitions("key").mapInArrow(choose, f"key {kind}, class int")


def _with(of: np.ndarray, chosen: DataFrame) -> np.ndarray:
    got = chosen.toArrow()  # at most one row for each type of the head
    out = of.copy()
    out[got["key"].to_numpy()] = got["class"].to_numpy()
    return out


def cluster(trained: DataFrame, n_types: int, core_size: int = CORE, classes: int = CLASSES, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """Class of each type of the head, and the class bigrams among them, from the coded training texts."""
    spark = trained.sparkSession
    core = min(core_size, n_types)
    classes = min(classes, core)
    line = lambda col: _in_line(*_flat(col))[0]
    types = trained.select("types")
    counts = _pair_table(types, core, line)
    of = np.full(n_types, -1, np.int32)
    of[:core] = exchange(counts, classes)

    def moves_of(of: np.ndarray) -> np.ndarray:
        shared = spark.sparkContext.broadcast(of)
        return _pair_table(types, classes, lambda col: _class_of(line(col), shared.value))

    member = np.eye(classes)[of[:core]]
    moves = member.T @ counts @ member
    if n_types > core:
        shared = spark.sparkContext.broadcast(of)
        company = types.mapInArrow(_head_company(shared, classes, lambda t: t >= core), "key long, packed binary")
        of = _with(of, _chosen(company, _enter(moves, pa.int64()), "long"))
        of = np.where(of < 0, np.arange(n_types) % classes, of).astype(np.int32)  # beside nothing that has a class
        moves = moves_of(of)
    for k in range(rounds):
        shared = spark.sparkContext.broadcast(of)
        half = lambda t, k=k: (t * 2654435761 >> 7) % 2 == k % 2
        company = types.mapInArrow(_head_company(shared, classes, lambda t, half=half: half(t)), "key long, packed binary")
        new = _with(of, _chosen(company, _move(moves, shared), "long"))
        new_moves = moves_of(new)
        if likelihood(new_moves) > likelihood(moves):
            of, moves = new, new_moves
    return of, moves


def _class_texts(shared, trained: int, distinct: int):
    """Each text's counts, and its tokens as count * classes + class, the end left out."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        known = np.log10((m["count"] + 1.0) / (trained + distinct + 1.0))
        for b in batches(rows, 1024):
            out: tuple[list, ...] = ([], [], [], [])
            for types, tail in zip(b.column(3), b.column(4), strict=True):
                t = types.values.to_numpy(zero_copy_only=False) if len(types) else np.zeros(0, np.int32)
                head = np.maximum(t, 0)
                c, cls, base = m["count"][head], m["class"][head], known[head]
                if tail.is_valid and len(tail):
                    own = np.sort(tail.values.to_numpy(zero_copy_only=False)) % (m["most"] * m["classes"])  # one for each k from 0
                    own_c, own_class = own // m["classes"], own % m["classes"]
                    at = np.flatnonzero(t < 0)
                    k = -1 - t[at]
                    c[at], cls[at] = own_c[k], own_class[k]
                    base[at] = np.log10((own_c[k] + 1.0) / (trained + distinct + 1.0))
                for column, value in zip(out, (len(t) + 1, int((c > 0).sum()) + int(m["count"][0] > 0), float(base.sum() + known[0]), c.astype(np.int64) * m["classes"] + cls), strict=True):
                    column.append(value)
            kinds = [pa.int64(), pa.int64(), pa.float64(), pa.list_(pa.int64())]
            yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), *[pa.array(v, k) for v, k in zip(out, kinds, strict=True)]], names=["_id", "_learn", "n_tokens", "n_known", "base_score", "tokens"])

    return run


def word_given(before: np.ndarray, cls: np.ndarray, count: np.ndarray, model: dict) -> np.ndarray:
    """P(word | class before) of words given by class and count."""
    add, mix = model["add"], model["mix"]
    by_class = model["move"][before, cls] * (count + add) / model["per_class"][cls]
    return mix * by_class + (1 - mix) * (count + add) / (model["trained"] + add * (model["distinct"] + 1))


def _score(model: dict):
    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches(rows, 2048):
            flat, offsets = _flat(b.column(4))
            code, at = _in_line(flat, offsets)
            ends = np.ones(len(code), bool)
            ends[at] = False
            code[ends] = model["end"]
            cls, count = code % len(model["move"]), code // len(model["move"])
            logs = np.append(0.0, np.cumsum(np.log10(word_given(cls[:-1], cls[1:], count[1:], model))))
            stop = np.flatnonzero(ends)
            yield pa.RecordBatch.from_arrays([*b.columns[:4], pa.array(logs[stop[1:]] - logs[stop[:-1]])], names=["_id", "n_tokens", "n_known", "base_score", "score"])

    return run


def transitions(moves: np.ndarray, per_class: np.ndarray) -> np.ndarray:
    """P(class | class before) from counts, smoothed towards the classes' frequencies."""
    freq = (per_class + 1) / (per_class + 1).sum()
    return (moves + PULL * freq) / (moves.sum(1, keepdims=True) + PULL)


def score_texts(docs: DataFrame, may_learn: Column, id_col: str = "doc_id", text_col: str = "text", head_size: int = HEAD, core_size: int = CORE, classes: int = CLASSES, rounds: int = ROUNDS, add: float = ADD, mix: float = MIX) -> DataFrame:
    """Learn from the rows where `may_learn` holds and score all rows: id, n_tokens,
    n_known, train_tokens, base_score (add-one unigrams) and score (the model's log10
    probability of the text). `head_size`: how many words are looked up in a broadcast
    instead of a join; their classes alone are exchanged after they have entered."""
    spark = docs.sparkSession
    ship(spark)
    rows = docs.select(F.col(id_col).cast("long").alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_text"), F.coalesce(may_learn, F.lit(False)).alias("_learn"))
    vocab = materialise(rows.where("_learn").select("_text").mapInArrow(_count_words, "w binary, c long").groupBy("w").agg(F.sum("c").alias("c")), "vocabulary")
    n_all, n_distinct = vocab.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    words = vocab.where(F.col("w") != F.lit(END))
    top = words.orderBy(F.desc("c"), "w").limit(head_size).toArrow().combine_chunks()
    in_head = top["w"].combine_chunks() if len(top) else pa.array([], pa.binary())
    coded = materialise(rows.mapInArrow(_code(spark.sparkContext.broadcast(in_head)), "_id long, _learn boolean, types array<int>, tail array<binary>").withColumn("_row", F.monotonically_increasing_id()), "coded")
    trained = coded.where("_learn").select("types", "tail")
    of, moves = cluster(trained, 1 + len(in_head), core_size, classes, rounds)
    classes = len(moves)

    # The tail enters the classes that the head has made.
    company = trained.where("size(tail) > 0").mapInArrow(_tail_company(spark.sparkContext.broadcast(of), classes), "key binary, packed binary")
    entered = _chosen(company, _enter(moves, pa.binary()), "binary")
    last = (int(top["c"][-1].as_py()), top["w"][-1].as_py()) if len(top) else (0, b"")
    beyond = (F.col("c") < last[0]) | ((F.col("c") == last[0]) & (F.col("w") > F.lit(last[1]))) if len(top) else F.lit(True)
    tail = words.where(beyond).join(entered, F.col("w") == F.col("key"), "left").select("w", "c", F.coalesce("class", F.lit(0)).alias("class"))
    tail = materialise(tail, "tail-classes")

    count = np.zeros(len(of))
    count[1:] = top["c"].to_numpy() if len(top) else []
    sums = {r["class"]: r for r in tail.groupBy("class").agg(F.sum("c").alias("c"), F.count("*").alias("v"), F.count(F.when(F.col("c") == 1, 1)).alias("once"), F.max("c").alias("most")).collect()}
    most = 1 + max([r["most"] for r in sums.values()], default=0)
    of_tail = lambda name: np.array([sums[k][name] if k in sums else 0 for k in range(classes)], float)
    count[0] = n_all - count.sum() - of_tail("c").sum()
    once = of_tail("once") + np.bincount(of[count == 1], minlength=classes)
    unseen = int(once.argmax())
    frequency = np.bincount(of, count, classes) + of_tail("c")
    per_class = frequency + add * (np.bincount(of, minlength=classes) + of_tail("v") + (np.arange(classes) == unseen))
    shared = spark.sparkContext.broadcast({"class": of, "count": count, "unseen": unseen, "classes": classes, "most": most})

    # A text's tail words come back to it as numbers, brought together before they are collected: a list of one for each would be far longer.
    code = (F.col("k").cast("long") * most + F.coalesce("c", F.lit(0))) * classes + F.coalesce("class", F.lit(unseen))
    found = coded.select("_row", F.posexplode("tail").alias("k", "w")).join(tail, "w", "left").select("_row", code.alias("code"))
    met = found.repartition("_row").groupBy("_row").agg(F.collect_list("code").alias("own"))
    joined = coded.drop("tail").join(met, "_row", "left").select("_row", "_id", "_learn", "types", "own")
    classed = materialise(joined.mapInArrow(_class_texts(shared, n_all, n_distinct), "_id long, _learn boolean, n_tokens long, n_known long, base_score double, tokens array<long>"), "classed")
    end = int(of[0])

    def in_classes(col: pa.Array) -> np.ndarray:
        flat, offsets = _flat(col)
        out, at = _in_line(flat % classes, offsets)
        ends = np.ones(len(out), bool)
        ends[at] = False
        out[ends] = end
        return out

    move = transitions(_pair_table(classed.where("_learn").select("tokens"), classes, in_classes), frequency)
    model = {"move": move, "per_class": per_class, "trained": n_all, "distinct": n_distinct, "end": int(count[0]) * classes + end, "add": add, "mix": mix}
    out = classed.select("_id", "n_tokens", "n_known", "base_score", "tokens").mapInArrow(_score(model), "_id long, n_tokens long, n_known long, base_score double, score double")
    return out.select(F.col("_id").alias(id_col), "n_tokens", "n_known", F.lit(n_all).cast("long").alias("train_tokens"), "base_score", "score")
