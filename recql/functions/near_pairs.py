"""Pairs of vectors with a cosine of at least a threshold: every pair is compared, block by block.

Rows are dealt to blocks by their id, and each two blocks meet in one group, so a row is
sent once for each block. There a matrix product finds the pairs that come near the
threshold, and just these are decided in the order of addition of `columns.cosine`, so
the pairs are those of that expression, odd values included: a vector that is null, zero
or holds a null is near none, a cosine that is not a number is above any threshold."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..shipping import ship
from ..storage import materialise

#: Vectors of a block, about; a task holds two blocks.
ROWS = 4096
#: Rows of a block that are multiplied at once.
STRIP = 512
#: Much more than a cosine's rounding error in either order of addition.
MARGIN = 1e-9
#: Squared lengths outside of these may lose digits; pairs with them are all decided in full.
PLAIN = (1e-140, 1e140)
_PAIRS = "src long, dst long"


def _dot(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Row by row, added from the first component to the last."""
    s = np.zeros(len(x))
    for k in range(x.shape[1]):
        s += x[:, k] * y[:, k]
    return s


def _near(a: np.ndarray, x: np.ndarray, b: np.ndarray, y: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Ids of near pairs, one of (a, x) and one of (b, y), smaller first; equal ids are no pair."""
    aa, bb = _dot(x, x), _dot(y, y)
    odd_a, odd_b = ~((aa > PLAIN[0]) & (aa < PLAIN[1])), ~((bb > PLAIN[0]) & (bb < PLAIN[1]))
    low, high = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for at in range(0, len(a), STRIP):
        s = slice(at, at + STRIP)
        about = (x[s] @ y.T) / (np.sqrt(aa[s])[:, None] * np.sqrt(bb)[None, :])
        i, j = np.nonzero(~(about < threshold - MARGIN) | odd_a[s][:, None] | odd_b[None, :])
        i += at
        for cut in range(0, len(i), 1_000_000):
            p, q = i[cut : cut + 1_000_000], j[cut : cut + 1_000_000]
            norm = np.sqrt(aa[p] * bb[q])
            cosine = _dot(x[p], y[q]) / norm
            good = ((norm > 0) | np.isnan(norm)) & ((cosine >= threshold) | np.isnan(cosine)) & (a[p] != b[q])
            low.append(np.minimum(a[p], b[q])[good])
            high.append(np.maximum(a[p], b[q])[good])
    return np.concatenate(low), np.concatenate(high)


def _pairs_of_group(rows: pa.Table, threshold: float) -> pa.Table:
    """Near pairs of the two blocks of a group, or within its one block."""
    ids, mine = rows["id"].to_numpy(), rows["mine"].to_numpy()
    lists = rows["x"].combine_chunks()
    lists = lists if isinstance(lists, pa.ListArray) else pa.concat_arrays(lists.chunks)
    x = lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False).reshape(len(ids), -1)
    i, j = rows["i"][0].as_py(), rows["j"][0].as_py()
    left, right = mine == i, mine == j
    with np.errstate(all="ignore"):
        low, high = _near(ids[left], x[left], ids[right], x[right], threshold)
    if i == j:  # each pair was met from both sides
        both = np.unique(np.stack([low, high]), axis=1)
        low, high = both[0], both[1]
    return pa.table({"src": pa.array(low, pa.int64()), "dst": pa.array(high, pa.int64())})


def near_pairs(vectors: DataFrame, vec_id: str, vector: str, threshold: float, rows: int = ROWS) -> DataFrame:
    """(src, dst), src < dst: rows whose vectors have a cosine of at least `threshold`. Vectors of
    other lengths are not compared. Of repeated ids a pair may come more than once."""
    spark = vectors.sparkSession
    ship(spark)
    v = vectors.select(F.col(vec_id).cast("long").alias("id"), F.col(vector).alias("x")).where("id is not null and size(x) > 0 and not exists(x, c -> c is null)")
    blocks = -(-v.count() // rows) or 1
    groups = blocks * (blocks + 1) // 2
    v = v.withColumn("n", F.size("x")).withColumn("mine", F.pmod(F.xxhash64("id"), F.lit(blocks)))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))
    sent = v.withColumn("other", other).select("n", F.least("mine", "other").alias("i"), F.greatest("mine", "other").alias("j"), "mine", "id", "x")
    met = sent.repartition(min(groups, 4000), "n", "i", "j").groupBy("n", "i", "j")
    return materialise(met.applyInArrow(lambda t: _pairs_of_group(t, threshold), _PAIRS), "near")
