"""Joins: build once and probe often, salted for heavy keys, by range, by time, by order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window
from pyspark.storagelevel import StorageLevel


class BudgetError(RuntimeError):
    """More rows than the caller allowed."""


class StaticIndex:
    """The side of a recurring join that never changes: placed once by its key and kept,
    so that probes from co-located tuples shuffle nothing on this side."""

    def __init__(self, df: DataFrame, keys: list[str], partitions: int, reuse: bool = True):
        self.keys, self.partitions, self.reuse = keys, partitions, reuse
        self.df = df.repartition(partitions, *keys)
        if reuse:
            self.df = self.df.persist(StorageLevel.MEMORY_AND_DISK)

    def probe(self, delta: DataFrame, on: list[str], side: str = "static") -> DataFrame:
        """`side`: which input a task builds its hash table from; "broadcast_delta" sends a
        small delta to all tasks instead, the static side stays where it is; "broadcast"
        sends the static side."""
        if side == "broadcast_delta":
            return self.df.join(F.broadcast(delta), on)
        if side == "broadcast":
            return delta.join(F.broadcast(self.df), on)
        return delta.join(self.df.hint("shuffle_hash"), on)

    def release(self) -> None:
        if self.reuse:
            self.df.unpersist()


class SkewedIndex:
    """A `StaticIndex` whose heavy keys are dealt over sub-buckets: their rows lie apart,
    spread evenly, and probes with such a key are repeated for each of its sub-buckets
    and sent there. All other probes stay local. Without a heavy key it is the index itself."""

    #: More heavy keys than this are not told apart one by one; they are then as good as evenly spread.
    MOST_HEAVY = 2000

    def __init__(self, index: StaticIndex, heavy_rows: int):
        self.index, self.keys, self.reuse = index, index.keys, index.reuse
        key = [F.col(k) for k in self.keys]
        counts = index.df.groupBy(*key).agg(F.count("*").alias("_n")).where(F.col("_n") >= heavy_rows)
        found = counts.orderBy(F.desc("_n"), *self.keys).limit(self.MOST_HEAVY).select(*key, F.ceil(F.col("_n") * 2 / heavy_rows).cast("int").alias("_subs"))
        rows = found.collect()
        self.heavy = index.df.sparkSession.createDataFrame(rows, found.schema) if rows else None
        if self.heavy is not None:
            dealt = index.df.join(F.broadcast(self.heavy), self.keys).withColumn("_salt", F.pmod(F.xxhash64(*index.df.columns), F.col("_subs")).cast("int")).drop("_subs")
            self.light = index.df.join(F.broadcast(self.heavy), self.keys, "left_anti").persist(StorageLevel.MEMORY_AND_DISK)
            self.dealt = dealt.repartition(index.partitions, *self.keys, "_salt").persist(StorageLevel.MEMORY_AND_DISK)

    def probe(self, delta: DataFrame, on: list[str], side: str = "static") -> DataFrame:
        if self.heavy is None or side != "static":
            return self.index.probe(delta, on, side)
        heavy = F.broadcast(self.heavy)
        light = delta.join(heavy, on, "left_anti").join(self.light.hint("shuffle_hash"), on)
        repeated = delta.join(heavy, on).withColumn("_salt", F.explode(F.sequence(F.lit(0), F.col("_subs") - 1))).drop("_subs")
        spread = repeated.repartition(self.index.partitions, *on, "_salt").join(self.dealt.hint("shuffle_hash"), [*on, "_salt"]).drop("_salt")
        return light.unionByName(spread.select(light.columns))

    def release(self) -> None:
        self.index.release()
        if self.heavy is not None:
            self.light.unpersist(), self.dealt.unpersist()


def hash_join(left: DataFrame, right: DataFrame, on: list[str], build: str = "right") -> DataFrame:
    """Equi-join by hash tables of the named side."""
    return left.join(right.hint("shuffle_hash"), on) if build == "right" else left.hint("shuffle_hash").join(right, on)


def merge_join(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    return left.join(right.hint("merge"), on)


def broadcast_join(big: DataFrame, small: DataFrame, on: list[str], how: str = "inner", most_rows: int = 2_000_000) -> DataFrame:
    """Join with the small side sent to all tasks, if a look at most `most_rows` rows into
    it shows that it is small; by shuffle otherwise."""
    small_enough = small.limit(most_rows + 1).count() <= most_rows
    return big.join(F.broadcast(small) if small_enough else small, on, how)


def chain_join(parts: list[tuple[DataFrame, list[str]]], keep: list[str]) -> DataFrame:
    """Left-deep joins on shared columns; columns that nothing later needs go at once."""
    frames = [df.toDF(*names) for df, names in parts]
    out = frames[0]
    for i, f in enumerate(frames[1:], 1):
        shared = [c for c in f.columns if c in out.columns]
        if not shared:
            raise ValueError("parts of a chain share a column with what stands before")
        later = {c for g in frames[i + 1 :] for c in g.columns} | set(keep)
        out = out.join(f, shared)
        out = out.select(*[c for c in out.columns if c in later])
    return out.select(*keep)


def theta_join(left: DataFrame, right: DataFrame, condition: Column, budget: int) -> DataFrame:
    """Join on any condition, by pairing all rows; refused if the pairs exceed `budget`."""
    pairs = left.count() * right.count()
    if pairs > budget:
        raise BudgetError(f"{pairs} pairs, {budget} allowed")
    return left.join(right, condition)


def semi(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    return left.join(right, on, "left_semi")


def anti(left: DataFrame, right: DataFrame, on: list[str]) -> DataFrame:
    return left.join(right, on, "left_anti")


def outer(left: DataFrame, right: DataFrame, on: list[str], how: str = "full") -> DataFrame:
    return left.join(right, on, how)


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, bucket: float) -> DataFrame:
    """Pairs of a point and a range (low and high included) that holds it: an equi-join
    on buckets of the value, then the exact test."""
    p = points.withColumn("_b", F.floor(F.col(value) / bucket))
    r = ranges.withColumn("_b", F.explode(F.sequence(F.floor(F.col(low) / bucket), F.floor(F.col(high) / bucket))))
    return p.join(r, "_b").where(F.col(value).between(F.col(low), F.col(high))).drop("_b")


def asof(left: DataFrame, right: DataFrame, by: list[str], ts: str, payload: list[str], order: list[str] | None = None) -> DataFrame:
    """Each row of `left` with `payload` of the last row of `right` of the same `by` at or
    before it: one window over both, no join. Equal times: `order` columns of the right side decide."""
    tie = order or []
    r = right.select(*by, ts, *tie, F.struct(*payload).alias("_p"), F.lit(0).alias("_side"))
    l = left.withColumn("_row", F.struct(*left.columns)).select(*by, ts, *[F.lit(None).cast(right.schema[c].dataType).alias(c) for c in tie], F.lit(None).cast(r.schema["_p"].dataType).alias("_p"), F.lit(1).alias("_side"), "_row")
    both = r.withColumn("_row", F.lit(None).cast(l.schema["_row"].dataType)).unionByName(l)
    w = Window.partitionBy(*by).orderBy(ts, "_side", *tie).rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("_last", F.last("_p", ignorenulls=True).over(w)).where("_side = 1")
    return found.select("_row.*", *[F.col(f"_last.{c}").alias(c) for c in payload])


def interval_join(left: DataFrame, right: DataFrame, by: list[str], left_ts: str, right_ts: str, seconds: int) -> DataFrame:
    """Pairs of the same `by` with right_ts in [left_ts, left_ts + seconds]: equi-join on
    time buckets of that width and their neighbours, then the exact test."""
    at = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    width = seconds * 1_000_000
    l = left.withColumn("_b", F.explode(F.array(F.floor(at(left_ts) / width), F.floor(at(left_ts) / width) + 1)))
    r = right.withColumn("_b", F.floor(at(right_ts) / width))
    return l.join(r, [*by, "_b"]).where((at(right_ts) >= at(left_ts)) & (at(right_ts) <= at(left_ts) + width)).drop("_b")


def heavy_keys(df: DataFrame, key: str, threshold: int, rows_per_bucket: int, most: int = 10_000) -> dict[object, int]:
    """Keys with more rows than `threshold` and their numbers of sub-buckets. At most
    rows / threshold keys are so heavy; more than `most` are refused, not dropped."""
    rows = df.groupBy(key).agg(F.count("*").alias("n")).where(F.col("n") > threshold).limit(most + 1).collect()
    if len(rows) > most:
        raise BudgetError(f"over {most} heavy keys; raise the threshold")
    return {r[key]: -(-r["n"] // rows_per_bucket) for r in rows}


def _buckets(key: str, sub_buckets: dict[object, int]) -> Column:
    if not sub_buckets:
        return F.lit(1)
    table = F.create_map(*[F.lit(x) for k, n in sub_buckets.items() for x in (k, n)])
    return F.coalesce(F.try_element_at(table, F.col(key)), F.lit(1))


def salt_column(key: str, sub_buckets: dict[object, int], over: list[str] | None = None) -> Column:
    """Sub-bucket of a row of a heavy key, from a hash of its columns; 0 for other keys."""
    return F.pmod(F.xxhash64(*(over or ["*"])), _buckets(key, sub_buckets)).cast("int")


def salted_join(left: DataFrame, right: DataFrame, key: str, sub_buckets: dict[object, int]) -> DataFrame:
    """Equi-join in which the left rows of each heavy key are dealt to sub-buckets, and
    only that key's right rows are repeated for each of them."""
    l = left.withColumn("_salt", salt_column(key, sub_buckets, left.columns))
    r = right.withColumn("_salt", F.explode(F.sequence(F.lit(0), _buckets(key, sub_buckets) - 1)))
    return l.join(r, [key, "_salt"]).drop("_salt")
