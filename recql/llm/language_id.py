"""Language identification, words first.

A word that the model knows is scored by its relative frequency in each language.
Another word backs off to its longest character n-grams that are known: the mean of
their log frequencies, over n-grams of one length, shorter ones only where no longer
one is known. A text's score is the sum over its words, turned into probabilities.

The model is fitted on a bounded sample of labelled documents (FIT_DOCS of each
language, fewer where that would be more than MOST_FIT in all; those of the smallest
hash) and keeps the MOST_WORDS words and MOST_GRAMS n-grams that the sample has most
often, of those seen LEAST_WORD and LEAST_GRAM times. It holds the languages in which
each was seen, so its size does not grow with the product of both; it is broadcast.
Any number of languages takes part. Scoring reads whole texts.

Results for odd input: `und` with score 0 for null texts and texts without letters
(combining marks alone are none); of languages equally likely the first by name; rows with a null language teach nothing; a chunk between white space is cut at what
is no letter; words of any length count with all their n-grams, read in slices; rows that repeat are scored each; with
nothing to learn from, every text is `und`.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..storage import materialise
from .common import batches, claim, narrow, texts

FIT_DOCS, MOST_FIT, MOST_WORDS, MOST_GRAMS, LEAST_WORD, LEAST_GRAM = 1500, 300_000, 150_000, 150_000, 2, 3
LENGTHS = (5, 4, 3, 2, 1)
#: Letters of a word whose n-grams are held at once.
SLICE = 4096
#: Letters of a word that is looked up without slicing.
SHORT = 64
#: Evidence of this many words at most weighs in full: long texts do not reach certainty by length alone.
FULL_EVIDENCE = 60
#: Chunks and floats that a worker's cache holds at most.
CACHED, CACHED_FLOATS = 500_000, 16_000_000
#: Probability mass that counts as one unseen occurrence.
UNSEEN = 0.1
_NO_LETTER = regex.compile(r"[^\p{L}\p{M}]+")


def words(chunk: bytes) -> list[str]:
    """A chunk's runs of letters in lower case."""
    s = chunk.decode("utf-8", "replace").lower()
    return [s] if s.isalpha() else [w for w in _NO_LETTER.split(s) if any(map(str.isalpha, w))]


def grams(word: str, n: int) -> Iterator[list[str]]:
    """All n-grams of a word with its ends marked, in slices."""
    w = f"\x02{word}\x03" if n > 1 else word
    last = len(w) - n + 1
    for i in range(0, last, SLICE):
        yield [w[j : j + n] for j in range(i, min(i + SLICE, last))]


def _count(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    chunks: dict[str, Counter] = {}
    for b in batches(rows):
        for t, lang in zip(texts(b.column(0)), b.column(1).to_pylist(), strict=True):
            chunks.setdefault(lang, Counter()).update(t.split())
    for lang, seen in chunks.items():
        counted: Counter = Counter()
        for c, k in seen.items():
            for w in words(c):
                counted[w] += k
        out: Counter = Counter()
        for w, k in counted.items():
            out[w, 0] += k
            for n in LENGTHS:
                for part in grams(w, n):
                    for g in part:
                        out[g, n] += k
        items = list(out.items())
        for i in range(0, len(items), 50_000):
            part = items[i : i + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(part), pa.string()), pa.array([k[0] for k, _ in part], pa.string()), pa.array([k[1] for k, _ in part], pa.int32()), pa.array([v for _, v in part], pa.int64())], names=["lang", "gram", "kind", "n"])


def _sample(rows: DataFrame, fit_docs: int, most_fit: int) -> DataFrame:
    """(_id, _text, lang) of at most `fit_docs` distinct rows a language. Hashes below a limit
    that leaves somewhat more than that come first, so that no task holds a language's rows."""
    keyed = rows.select("_id", "_text", "lang", F.xxhash64("_id", "_text").alias("_h"))
    sizes = materialise(keyed.groupBy("lang").agg(F.count("*").alias("_n")), "lang-sizes")
    each = max(1, min(fit_docs, most_fit // max(1, sizes.count())))
    below = (2 * each + 100) / F.col("_n") * float(2**64) - float(2**63)
    near = keyed.join(F.broadcast(sizes), "lang").where(F.col("_h").cast("double") < below)
    ids = near.groupBy("lang", "_h", "_id").agg(F.count("*").alias("_n"))
    picked = materialise(ids.withColumn("_r", F.row_number().over(Window.partitionBy("lang").orderBy("_h", "_id"))).where(F.col("_r") <= each).select("lang", "_h", "_id"), "lang-sample")
    return near.drop("_n").join(F.broadcast(picked), ["lang", "_h", "_id"], "left_semi").groupBy("lang", "_h", "_id").agg(F.first("_text").alias("_text"))


def learn(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", may_learn: Column | None = None, fit_docs: int = FIT_DOCS, most_fit: int = MOST_FIT, most_words: int = MOST_WORDS, most_grams: int = MOST_GRAMS) -> dict | None:
    rows = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    if may_learn is not None:
        rows = rows.where(may_learn)
    sample = _sample(rows.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), F.col(lang_col).cast("string").alias("lang")), fit_docs, most_fit)
    counts = materialise(sample.select("_text", "lang").mapInArrow(_count, "lang string, gram string, kind int, n long").groupBy("lang", "gram", "kind").agg(F.sum("n").alias("n")), "lang-counts")
    totals: dict[int, dict[str, int]] = {}
    for r in counts.groupBy("lang", "kind").agg(F.sum("n").alias("n")).collect():  # a row for each language and length
        totals.setdefault(r["kind"], {})[r["lang"]] = r["n"]
    langs = sorted({lang for t in totals.values() for lang in t})
    if not langs:
        return None

    def top(rows: DataFrame, most: int) -> pa.Table:
        best = rows.groupBy("kind", "gram").agg(F.sum("n").alias("_all")).orderBy(F.desc("_all"), "kind", "gram").limit(most)
        return counts.join(best, ["kind", "gram"]).select("kind", "gram", "lang", "n").toArrow()

    found = pa.concat_tables([top(counts.where((F.col("kind") == 0) & (F.col("n") >= LEAST_WORD)), most_words), top(counts.where((F.col("kind") > 0) & (F.col("n") >= LEAST_GRAM)), most_grams)])
    return build(langs, totals, list(zip(*[found[c].to_pylist() for c in ("kind", "gram", "lang", "n")], strict=True)))


def build(langs: list[str], totals: dict[int, dict[str, int]], counts: list[tuple[int, str, str, int]]) -> dict:
    """The model of counts (kind, gram, lang, n): for each kind the log frequency of what a
    language has not, and for each gram what the languages that have it add to that."""
    at = {lang: i for i, lang in enumerate(langs)}
    tables = {}
    for kind in sorted({c[0] for c in counts}):
        rows: dict[str, list[tuple[int, int]]] = {}
        for k, gram, lang, n in counts:
            if k == kind:
                rows.setdefault(gram, []).append((at[lang], n))
        size = np.array([totals.get(kind, {}).get(lang, 0) for lang in langs], np.float64) + UNSEEN * (len(rows) + 1)
        ends = np.cumsum([0, *map(len, rows.values())])
        which = np.array([i for r in rows.values() for i, _ in r], np.int32)
        adds = np.log(np.array([n for r in rows.values() for _, n in r], np.float64) + UNSEEN) - np.log(UNSEEN)
        tables[kind] = ({g: i for i, g in enumerate(rows)}, (np.log(UNSEEN) - np.log(size)).astype(np.float32), ends, which, adds.astype(np.float32))
    return {"langs": langs, "tables": tables}


class Scorer(dict):
    """chunk -> row of `matrix`, the sum over its words, and of `words_in`, their number; row 0 is for chunks without letters."""

    def __init__(self, model: dict):
        self.tables, self.n = model["tables"], len(model["langs"])
        self.most = max(1, min(CACHED, CACHED_FLOATS // self.n))
        self.dense: dict[int, np.ndarray] = {}  # of few languages, what each gram adds, spelled out
        if sum(len(t[0]) for t in self.tables.values()) * self.n <= CACHED_FLOATS:
            for kind, (index, _, ends, which, adds) in self.tables.items():
                self.dense[kind] = np.zeros((len(index), self.n), np.float32)
                self.dense[kind][np.repeat(np.arange(len(index)), np.diff(ends)), which] = adds
        # For words of usual length: where a gram stands, and its log frequencies.
        self.short = [(n, self.tables[n][0].get, self.dense[n] + self.tables[n][1]) for n in (0, *LENGTHS) if n in self.dense]
        self.reset()

    def reset(self) -> None:
        self.clear()
        self.matrix, self.words_in, self.used = np.zeros((min(1024, self.most + 1), self.n), np.float32), np.zeros(min(1024, self.most + 1), np.int64), 1

    def vector(self, word: str) -> np.ndarray:
        """Log frequencies of a word, or of its n-grams, by language."""
        if self.short and len(word) <= SHORT:
            marked = f"\x02{word}\x03"
            for n, get, logs in self.short:
                if n > 1:
                    at = [i for i in map(get, [marked[j : j + n] for j in range(len(marked) - n + 1)]) if i is not None]
                else:
                    at = [i for i in map(get, word if n else (word,)) if i is not None]
                if len(at) == 1:
                    return logs[at[0]]
                if at:
                    return np.add.reduce(logs[at], 0) / len(at)
            return np.zeros(self.n, np.float32)
        for n in (0, *LENGTHS):
            if n not in self.tables:
                continue
            index, unseen, ends, which, adds = self.tables[n]
            total, seen = 0.0, 0
            for part in [[word]] if n == 0 else grams(word, n):
                if at := [i for g in part if (i := index.get(g)) is not None]:
                    seen += len(at)
                    if n in self.dense:
                        total = total + self.dense[n][at].sum(0)
                    else:
                        held = np.concatenate([np.arange(ends[i], ends[i + 1]) for i in at])
                        total = total + np.bincount(which[held], adds[held], self.n)
            if seen:
                return (total / seen + unseen).astype(np.float32)
        return np.zeros(self.n, np.float32)

    def __missing__(self, chunk: bytes) -> int:
        found = words(chunk)
        if not found:
            self[chunk] = 0
            return 0
        at = self.used
        if at == len(self.matrix):
            self.matrix = np.concatenate([self.matrix, np.zeros_like(self.matrix)])
            self.words_in = np.concatenate([self.words_in, np.zeros_like(self.words_in)])
        self.words_in[at] = len(found)
        self.matrix[at] = self.vector(found[0]) if len(found) == 1 else np.sum([self.vector(word) for word in found], axis=0)
        self[chunk] = at
        self.used = at + 1
        return at

    def score(self, text: bytes) -> tuple[int, float]:
        """(language index or -1, its probability)."""
        chunks, n, s = text.split(), 0, np.zeros(self.n)
        step = max(1, min(65_536, self.most // 2))
        for i in range(0, len(chunks), step):
            if self.used > self.most - step + 1:
                self.reset()
            some = chunks[i : i + step]
            rows = np.fromiter(map(self.__getitem__, some), np.int64, len(some))
            n += int(self.words_in[rows].sum())
            s += self.matrix[rows].sum(0, dtype=np.float64)
        if not n:
            return -1, 0.0
        s *= min(n, FULL_EVIDENCE) / n
        p = np.exp(s - s.max())
        best = int(s.argmax())
        return best, float(p[best] / p.sum())


_scorers: list[tuple[dict, Scorer]] = []


def scorer_of(model: dict) -> Scorer:
    """The worker's scorer of this model; the model itself is held, so that its identity stays its own."""
    claim("languages", _scorers.clear)
    if not _scorers or _scorers[0][0] is not model:
        _scorers[:] = [(model, Scorer(model))]
    return _scorers[0][1]


def identify(docs: DataFrame, model: dict | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, lang_pred, score) for each row."""
    if model is None:
        return docs.select(F.col(id_col), F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer, langs = scorer_of(shared.value), [*shared.value["langs"], "und"]
        for b in batches(rows):
            got = [scorer.score(t) for t in texts(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([langs[i] for i, _ in got], pa.string()), pa.array([p for _, p in got], pa.float64())], names=[id_col, "lang_pred", "score"])

    return narrow(docs, id_col, text_col).mapInArrow(run, f"`{id_col}` long, lang_pred string, score double")
