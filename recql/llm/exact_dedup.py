"""Exact duplicates by progressive refinement, in DataFrame operations only.

Rows are told apart by text length, then, where a length occurs twice, by a hash of a
prefix, then, where length and prefix occur twice, by a full SHA-256. Each step is
one pass over the texts that reads the survivors of the step before from a
broadcast. Lengths always fit one: texts of n distinct lengths hold n * n / 2 bytes,
so 100 TB have 14 million of them at most. Prefix groups need not; beyond
`broadcast_groups` of them every text of a surviving length is hashed at the scan,
which costs less than sending texts to where their groups are. Only keys and counts
are shuffled, never texts, and each grouping sums map-side first, so a group that
holds a third of all rows costs a few rows for each task.

Results for odd input: a null text counts as empty; null ids group like any other
row and never win over an id; rows that repeat an id are counted and reported one
by one, and of those that `drop_copies` keeps, one stays if their texts are equal and
each if they are not; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import materialise
from .common import keep_rows, text_or_empty

#: Characters in the prefix hash.
PREFIX = 256
#: Surviving (length, prefix) groups that may be broadcast: 16 bytes each.
BROADCAST_GROUPS = 500_000


def _refined(docs: DataFrame, id_col: str, text_col: str, keep: str, carry: dict[str, Column], prefix: int, broadcast_groups: int) -> tuple[DataFrame, DataFrame]:
    """(_id, _len, _full, carried columns) for each row, `_full` null where the text cannot
    be a copy, and (_len, _full, _keep, _size) for each group of copies."""
    text = text_or_empty(text_col)
    keyed = docs.select(F.col(id_col).alias("_id"), F.octet_length(text).alias("_len"), text.alias("_text"), *[c.alias(f"_c_{n}") for n, c in carry.items()])
    lens = materialise(keyed.groupBy("_len").agg(F.count("*").alias("_n")).where("_n > 1").select("_len", F.lit(True).alias("_twice")), "lengths")
    long = keyed.join(F.broadcast(lens), "_len", "left").withColumn("_pre", F.when(F.col("_twice"), F.xxhash64(F.substring("_text", 1, prefix))))
    alive = materialise(long.where("_twice").groupBy("_len", "_pre").agg(F.count("*").alias("_n")).where("_n > 1").select("_len", "_pre", F.lit(True).alias("_alive")), "prefix-groups")
    if alive.count() <= broadcast_groups:
        long = long.join(F.broadcast(alive), ["_len", "_pre"], "left")
    else:
        long = long.withColumn("_alive", F.col("_twice"))
    full = long.withColumn("_full", F.when(F.col("_alive"), F.unhex(F.sha2(F.col("_text"), 256)))).select("_id", "_len", "_full", *[f"_c_{n}" for n in carry])
    best = F.max("_id") if keep == "max" else F.min("_id")
    groups = full.where(F.col("_full").isNotNull()).groupBy("_len", "_full").agg(best.alias("_keep"), F.count("*").alias("_size")).where("_size > 1")
    return full, materialise(groups, "copies")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "max", carry: dict[str, Column] | None = None, prefix: int = PREFIX, broadcast_groups: int = BROADCAST_GROUPS) -> DataFrame:
    """One row per row of `docs`: id, `keep_id`, `group_size`, `kept`, and the
    columns of `carry`, computed where the text is read."""
    full, groups = _refined(docs, id_col, text_col, keep, carry or {}, prefix, broadcast_groups)
    out = full.join(groups, ["_len", "_full"], "left")
    keep_id = F.when(F.col("_size").isNotNull(), F.col("_keep")).otherwise(F.col("_id"))
    return out.select(
        F.col("_id").alias(id_col), keep_id.alias("keep_id"), F.coalesce("_size", F.lit(1)).cast("long").alias("group_size"), F.col("_id").eqNullSafe(keep_id).alias("kept"), *[F.col(f"_c_{n}").alias(n) for n in (carry or {})]
    )


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "max", prefix: int = PREFIX, broadcast_groups: int = BROADCAST_GROUPS) -> DataFrame:
    """One row of `docs` for each distinct text: that of the largest (or smallest) id."""
    full, groups = _refined(docs, id_col, text_col, keep, {}, prefix, broadcast_groups)
    rows = full.where(F.col("_full").isNotNull()).groupBy("_id", "_len", "_full").agg(F.count("*").alias("_times")).join(groups, ["_len", "_full"])
    named = materialise(rows.select(F.col("_id").alias("_row_id"), F.lower(F.hex("_full")).alias("_row_sha"), F.col("_id").eqNullSafe(F.col("_keep")).alias("_stays"), "_times"), "copy-rows")
    gone, repeated = named.where(~F.col("_stays")), named.where("_stays and _times > 1")
    return keep_rows(docs, gone.select("_row_id", "_row_sha"), repeated.select("_row_id", "_row_sha"), id_col, text_col)
