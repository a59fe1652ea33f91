"""Reading tables, Arrow plumbing and word handling shared by the operators."""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship

#: ASCII white space as the contracts state it: space and 0x09 to 0x0D; bytes.split() cuts at just these.
SPACE = r"[\x20\x09-\x0D]"


#: Rows (an id and a digest in hex, about 100 bytes) that `keep_rows` sends to all tasks.
BROADCAST_ROWS = 300_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_or_empty(col: str):
    return F.coalesce(F.col(col), F.lit(""))


def narrow(docs: DataFrame, id_col: str, text_col: str, *more: str) -> DataFrame:
    """Just id and text under fixed names, whatever else the table holds."""
    ship(docs.sparkSession)
    return docs.select(F.col(id_col).cast("long").alias("_id"), text_or_empty(text_col).alias("_text"), *[F.col(c) for c in more])


def keep_rows(docs: DataFrame, gone: DataFrame, repeated: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """`docs` without the rows of `gone`, and with one row each for those of `repeated`;
    both hold ids and texts, as (_row_id, _row_sha) with SHA-256 in lowercase hex. Of
    repeated rows that differ elsewhere, the one whose other columns come first as JSON
    stays. A text is hashed only where its id is named. No text is shuffled while the rows
    to go number BROADCAST_ROWS at most; beyond that, texts and rows meet in a merge join."""
    text = F.sha2(text_or_empty(text_col), 256)
    small = gone.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS
    gone = F.broadcast(gone) if small else gone.hint("merge")

    def named(some: DataFrame) -> Column:
        return docs[id_col].eqNullSafe(some["_row_id"]) & text.startswith(some["_row_sha"])

    kept = docs.join(gone, named(gone), "left_anti")
    if repeated.isEmpty():
        return kept.select(docs.columns)
    once = kept.join(repeated, named(repeated), "left_anti").select(docs.columns)
    others = [F.col(f"`{c}`") for c in docs.columns if c not in (id_col, text_col)]
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    order = F.to_json(F.struct(F.lit(0), *others))
    one = kept.join(repeated, named(repeated), "left_semi").groupBy(F.col(id_col).alias("_row_id"), text.alias("_row_sha")).agg(F.min_by(row, order).alias("_row"))
    return once.unionByName(one.select("_row.*"))


def texts(column: pa.ChunkedArray | pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column without making str objects."""
    return column.cast(pa.large_binary()).to_pylist()


def batches(rows: Iterator[pa.RecordBatch], size: int = 512) -> Iterator[pa.RecordBatch]:
    """Smaller batches, so that long texts never pile up in a worker."""
    for b in rows:
        for i in range(0, b.num_rows, size):
            yield b.slice(i, size)


_claimed: dict[str, object] = {}


def claim(owner: str, clear) -> None:
    """Worker processes serve many stages: before an operator fills its cache, those of
    others are emptied by the `clear` that they gave."""
    if others := [n for n in _claimed if n != owner]:
        for name in others:
            _claimed.pop(name)()
        gc.collect()
        with contextlib.suppress(OSError, AttributeError):  # hand the freed pages back, where the C library can
            ctypes.CDLL(None).malloc_trim(0)
    _claimed[owner] = clear


def words_of(text: bytes) -> list[bytes]:
    """Words after lower-casing A-Z; bytes.lower touches ASCII letters only."""
    return text.lower().split()


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))


def mix(x: np.ndarray) -> np.ndarray:
    """Finalising 64-bit mix (shifts and odd multipliers), in place."""
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def shingle_set(text: bytes, width: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles of a text; a text with
    fewer words than `width` is one shingle, one without words has none."""
    h = word_hashes(words_of(text))
    n = len(h)
    if not n:
        return h
    k = min(width, n)
    acc = np.full(n - k + 1, k, np.uint64)
    for i in range(k):
        acc = mix(acc * np.uint64(0x9E3779B97F4A7C15) + h[i : n - k + 1 + i])
    return np.unique(acc)
