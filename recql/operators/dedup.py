"""Removing repeated tuples, and difference with what is known."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..shipping import ship

#: Tuples that a task holds while it removes repetitions.
HELD = 1_000_000


def _distinct_in_task(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[pa.RecordBatch] = []
    n = 0
    for b in rows:
        held.append(b)
        n += b.num_rows
        if n >= HELD:
            yield from _unique(held)
            held, n = [], 0
    if held:
        yield from _unique(held)


def _unique(held: list[pa.RecordBatch]) -> list[pa.RecordBatch]:
    t = pa.Table.from_batches(held)
    return t.group_by(t.column_names).aggregate([]).select(t.column_names).cast(t.schema).to_batches()


def dedup_local(df: DataFrame) -> DataFrame:
    """Drop repetitions inside each task before anything is sent. Spark's own partial
    aggregate would send by all columns; here the placement stays free."""
    ship(df.sparkSession)
    return df.mapInArrow(_distinct_in_task, df.schema)


def counted_dedup(df: DataFrame):
    """`dedup_local`, with accumulators of the rows before and after it; they only guide
    how later rounds run, so a task that is run again does no harm."""
    ship(df.sparkSession)
    before, after = (df.sparkSession.sparkContext.accumulator(0) for _ in range(2))

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def seen() -> Iterator[pa.RecordBatch]:
            for b in rows:
                before.add(b.num_rows)
                yield b

        for b in _distinct_in_task(seen()):
            after.add(b.num_rows)
            yield b

    return df.mapInArrow(run, df.schema), (before, after)


def dedup_placed(df: DataFrame) -> DataFrame:
    """Drop repetitions of placed tuples; no shuffle where equal tuples are together."""
    return df.dropDuplicates()


def dedup(df: DataFrame, how: str = "hash") -> DataFrame:
    """Distinct rows, by hash aggregate or by sorting and comparing neighbours."""
    if how == "hash":
        return df.dropDuplicates()
    if how == "sort":
        w = Window.partitionBy(*df.columns).orderBy(*df.columns)
        return df.withColumn("_n", F.row_number().over(w)).where("_n = 1").drop("_n")
    raise ValueError(f"no way {how!r} of removing repetitions")


def difference(new: DataFrame, full: DataFrame, how: str = "hash") -> DataFrame:
    """Rows of `new` that `full` lacks. "sort": merge of sorted runs; "hash": probing;
    "tagged": one aggregate over both."""
    cols = new.columns
    if how == "tagged":
        both = new.withColumn("_old", F.lit(0)).unionByName(full.withColumn("_old", F.lit(1)))
        return both.groupBy(*cols).agg(F.max("_old").alias("_old")).where("_old = 0").select(cols)
    hint = {"sort": "merge", "hash": "shuffle_hash"}[how]
    return new.join(full.hint(hint), cols, "left_anti")


def merge(full: DataFrame, delta: DataFrame, keep_sorted: bool = False) -> DataFrame:
    """Disjoint union; `keep_sorted` keeps each partition's runs in order."""
    out = full.unionByName(delta)
    return out.sortWithinPartitions(*out.columns) if keep_sorted else out
