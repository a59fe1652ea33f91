"""Quality classifier: votes of nearest labelled documents in a latent-semantic space.

A document is a sparse vector of hashed words, hashed word shapes (letter case and
the marks that end a word) and binned figures of the whole text (length, how often
words and lines repeat, mean word length). A bounded sample of labelled rows is
weighted by inverse document frequency and reduced by singular value decomposition;
its vectors and labels are broadcast, at most FIT_ROWS x DIMENSIONS floats. Every
document then gets its exact cosines with all of them, in blocks, and its score is
the mean label of the nearest, weighted by similarity.

Results for odd input: null and empty texts have vectors of their own (the bins of
an empty text) and are scored like others; without any labelled row of a known text
every score is 0.5; rows that repeat are scored each; null labels teach nothing; of
several labels of an id the largest counts, of its several texts the one of the
smallest SHA-256; labelled documents equally near share the votes that are left.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from ..storage import materialise
from .common import batches, claim, narrow, texts

WORDS, SHAPES, BINS = 4096, 512, 128
WIDTH = WORDS + SHAPES + BINS
#: Labelled rows to learn from, at most; dimensions of the latent space; neighbours that vote.
FIT_ROWS, DIMENSIONS, NEIGHBOURS = 4000, 64, 15
SHARPNESS = 12.0
#: Documents that are compared with all labelled ones at once.
VOTED = 128
#: Cosines this close are equal; neighbours that tie for the last votes share them.
TIE = 1e-6
CACHED = 500_000


class _Codes(dict):
    """word -> bucket of the word * SHAPES + bucket of its shape."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > CACHED:
            self.clear()
        body = word.rstrip(b"!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~")
        case = b"0" if not body else b"D" if body.isdigit() else b"U" if len(body) > 1 and body.isupper() else b"T" if body[:1].isupper() else b"l"
        shape = xxhash.xxh32_intdigest(case + word[len(body) :]) % SHAPES
        code = self[word] = (xxhash.xxh32_intdigest(body.lower()) % WORDS) * SHAPES + shape
        return code


_codes = _Codes()


def _bin(slot: int, x: float) -> int:
    return WORDS + SHAPES + 16 * slot + min(15, max(0, int(x)))


def features(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(indexes, values) of a text's sparse vector, before any weighting."""
    claim("quality", _codes.clear)
    words = text.split()
    n = len(words)
    code = np.fromiter(map(_codes.__getitem__, words), np.int64, n)
    w = np.bincount(code // SHAPES, minlength=WORDS)
    s = np.bincount(code % SHAPES, minlength=SHAPES)
    same = float((code[1:] == code[:-1]).mean()) if n > 1 else 0.0
    lines = text.split(b"\n")
    distinct = len(np.unique(code)) / n if n else 0.0
    bins = [_bin(0, np.log2(n + 1)), _bin(1, 16 * distinct), _bin(2, 16 * same), _bin(3, 16 * (1 - len(set(lines)) / len(lines))), _bin(4, len(text) / n if n else 0), _bin(5, 2 * np.log2(1 + n / len(lines)))]
    wi, si = np.flatnonzero(w), np.flatnonzero(s)
    idx = np.concatenate([wi, WORDS + si, np.array(bins)])
    return idx, np.concatenate([np.log1p(w[wi]), s[si] / max(1, n), np.ones(len(bins))]).astype(np.float32)


def _dense(items: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    x = np.zeros((len(items), WIDTH), np.float32)
    for i, (idx, val) in enumerate(items):
        x[i, idx] = val
    return x


def _weigh(x: np.ndarray, idf: np.ndarray) -> np.ndarray:
    """Weighted rows, in place; the three parts of a vector have lengths of a fixed proportion."""
    x[:, :WORDS] *= idf
    for lo, hi, part in ((0, WORDS, 0.5), (WORDS, WORDS + SHAPES, 1.0), (WORDS + SHAPES, WIDTH, 1.0)):
        x[:, lo:hi] *= part / np.maximum(np.linalg.norm(x[:, lo:hi], axis=1, keepdims=True), 1e-12)
    return x


def _leading(x: np.ndarray, k: int) -> np.ndarray:
    """Leading right singular vectors, by power iteration on a block of seeded random vectors."""
    q = np.random.default_rng(7).standard_normal((x.shape[1], min(2 * k, *x.shape))).astype(np.float32)
    for _ in range(6):
        q = np.linalg.qr(x.T @ (x @ q))[0]
    _, _, v = np.linalg.svd(x @ q, full_matrices=False)
    return (q @ v.T)[:, :k]


def fit(rows: list[tuple[np.ndarray, np.ndarray, int]], dimensions: int = DIMENSIONS) -> dict:
    """Latent space and the labelled rows' unit vectors in it."""
    x = _dense([r[:2] for r in rows])
    idf = (np.log((1 + len(rows)) / (1 + (x[:, :WORDS] > 0).sum(0))) + 1).astype(np.float32)
    x = _weigh(x, idf)
    basis = _leading(x, min(dimensions, len(rows)))
    return {"idf": idf, "basis": basis, "known": _unit(x @ basis), "label": np.array([r[2] for r in rows], np.float64)}


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)


def vote(model: dict, x: np.ndarray, neighbours: int = NEIGHBOURS) -> np.ndarray:
    """Scores of latent vectors: exact cosines with all labelled ones, the nearest weigh in."""
    return np.concatenate([_vote(model, x[i : i + VOTED], neighbours) for i in range(0, len(x), VOTED)]) if len(x) else np.zeros(0)


def _vote(model: dict, x: np.ndarray, neighbours: int) -> np.ndarray:
    cos = _unit(x) @ model["known"].T
    k = min(neighbours, cos.shape[1])
    last = np.partition(cos, cos.shape[1] - k, axis=1)[:, cos.shape[1] - k, None]
    row, col = np.nonzero(cos >= last - TIE)
    near, weight = cos[row, col], np.exp(SHARPNESS * (cos[row, col].astype(np.float64) - 1))
    tied = near <= last[row, 0] + TIE
    ties = np.bincount(row, tied, len(x))
    share = np.maximum(k - np.bincount(row, ~tied, len(x)), 0) / np.maximum(ties, 1)  # of the votes left, for each that ties
    weight *= np.where(tied, share[row], 1.0)
    return np.clip(np.bincount(row, weight * model["label"][col], len(x)) / np.bincount(row, weight, len(x)), 0.0, 1.0)


def project(model: dict, items: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    return _weigh(_dense(items), model["idf"]) @ model["basis"]


def _featurise(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches(rows):
        f = [features(t) for t in texts(b.column(1))]
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array([x[0].astype(np.int32) for x in f], pa.list_(pa.int32())), pa.array([x[1] for x in f], pa.list_(pa.float32())), b.column(2)], names=["_id", "idx", "val", "_label"])


def learn(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", may_learn: Column | None = None, fit_rows: int = FIT_ROWS) -> dict | None:
    """Model from at most `fit_rows` labelled rows, those of the smallest id hash."""
    rows = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isNotNull())
    if may_learn is not None:
        rows = rows.where(may_learn)
    picked = rows.select(F.col(id_col).cast("long").alias("_id"), F.col(label_col).cast("int").alias("_label")).groupBy("_id").agg(F.max("_label").alias("_label")).orderBy(F.xxhash64("_id"), "_id").limit(fit_rows)
    with_text = narrow(docs, id_col, text_col).join(F.broadcast(materialise(picked, "labelled")), "_id")
    with_text = with_text.groupBy("_id", "_label").agg(F.min_by("_text", F.sha2("_text", 256)).alias("_text")).select("_id", "_text", "_label")  # one text an id
    got = with_text.mapInArrow(_featurise, "_id long, idx array<int>, val array<float>, _label int").orderBy(F.xxhash64("_id"), "_id").collect()
    data = [(np.array(r["idx"]), np.array(r["val"], np.float32), r["_label"]) for r in got]
    return fit(data) if data else None


def score_quality(docs: DataFrame, model: dict | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, score) for each row."""
    if model is None:
        return docs.select(F.col(id_col), F.lit(0.5).alias("score"))
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches(rows):
            x = project(shared.value, [features(t) for t in texts(b.column(1))])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(vote(shared.value, x), pa.float64())], names=[id_col, "score"])

    return narrow(docs, id_col, text_col).mapInArrow(run, f"`{id_col}` long, score double")


def keep_good(docs: DataFrame, model: dict | None, least: float, text_col: str = "text") -> DataFrame:
    """The rows of `docs` whose text scores `least` or more; filtered where they are read, without a shuffle."""
    if model is None:
        return docs
    ship(docs.sparkSession)
    shared, at = docs.sparkSession.sparkContext.broadcast(model), docs.columns.index(text_col)

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches(rows):
            good = vote(shared.value, project(shared.value, [features(t or b"") for t in texts(b.column(at))])) >= least
            yield b.filter(pa.array(good))

    return docs.mapInArrow(run, docs.schema)
