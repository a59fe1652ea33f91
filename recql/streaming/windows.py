"""Windowed counts, sessions, late data, keyed state and joins on streams."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery

from ..storage import scratch_path


def read_events(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    """An unbounded reader over event files, with the schema of what is there."""
    schema = spark.read.parquet(path).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(f"{path[:-1]}[{path[-1]}]")  # as a pattern, a single file will do
    # Event times need a zone; files may hold them without.
    return stream.withColumns({f.name: F.col(f.name).cast("timestamp") for f in schema if f.dataType.simpleString() == "timestamp_ntz"})


def window_counts(stream: DataFrame, size: str, slide: str | None = None, late: str = "10 minutes", by: list[str] | None = None, ts: str = "ts") -> DataFrame:
    """Rows and summed value of each tumbling or sliding window."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    out = stream.withWatermark(ts, late).groupBy(w.alias("w"), *(by or [])).agg(F.count("*").alias("n"))
    return out.select(F.col("w.start").alias("window_start"), *(by or []), "n")


def sessions(stream: DataFrame, gap: str, late: str = "10 minutes", user: str = "user_id", ts: str = "ts") -> DataFrame:
    """Sessions of a user: events no further than `gap` apart."""
    out = stream.withWatermark(ts, late).groupBy(F.session_window(ts, gap).alias("w"), user).agg(F.count("*").alias("n"))
    return out.select(user, F.col("w.start").alias("session_start"), "n")


def stream_dedup(stream: DataFrame, keys: list[str], late: str = "1 hour", ts: str = "ts") -> DataFrame:
    """First row of a key within the watermark."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def stream_interval_join(left: DataFrame, right: DataFrame, by: str, seconds: int, late: str = "1 hour") -> DataFrame:
    """Pairs of two streams with columns (by, lts) and (by, rts): rts in [lts, lts + seconds]."""
    l, r = left.withWatermark("lts", late), right.withColumnRenamed(by, "_by").withWatermark("rts", late)
    return l.join(r, (F.col(by) == F.col("_by")) & (F.col("rts") >= F.col("lts")) & (F.col("rts") <= F.col("lts") + F.expr(f"interval {seconds} seconds"))).drop("_by")


def stateful_min(stream: DataFrame, key: str, value: str) -> DataFrame:
    """(key, value) whenever a key's smallest value so far improves."""

    def step(k: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        old = state.get[0] if state.exists else None
        low = min(int(p[value].min()) for p in parts)
        if old is None or low < old:
            state.update((low,))
            yield pd.DataFrame({key: [k[0]], value: [low]})

    return stream.select(key, value).groupBy(key).applyInPandasWithState(step, f"{key} long, {value} long", f"{value} long", "update", "NoTimeout")


def drain(result: DataFrame, mode: str = "complete", name: str = "stream") -> DataFrame:
    """Run a streaming plan over what there is and give its result as a table: the last
    whole one in complete mode, all rows put out in the other modes."""
    spark = result.sparkSession
    out = scratch_path(spark, name)
    written: list[int] = []

    def keep(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{out}/batch={batch}")
        written.append(batch)

    q = result.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{out}-checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    if not written:
        return spark.createDataFrame([], result.schema)
    reader = spark.read.schema(result.schema)
    return reader.parquet(f"{out}/batch={written[-1]}") if mode == "complete" else reader.parquet(*[f"{out}/batch={b}" for b in written])


def late_report(query: StreamingQuery) -> int:
    """Rows that came after the watermark and were dropped, over all batches so far."""
    return sum(int(o.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for o in (p["stateOperators"] if isinstance(p, dict) else [vars(s) for s in p.stateOperators]))
