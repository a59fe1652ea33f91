"""Placement of tuples by key and the all-to-all exchange of derived tuples.

An exchange is prepared in one of two ways, both inside the tasks and without any
shuffle: sorting a task's tuples by destination, or counting them for each destination,
summing the counts up to offsets, and scattering each tuple to its position. After a
scatter the destination of a tuple is read off its position and the offsets. Two
transports move prepared tuples: an ordinary shuffle, or a round trip through storage.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructField, StructType
from pyspark.sql.window import Window

from ..functions.columns import radix_rank
from ..session import default_partitions
from ..shipping import ship
from ..storage import scratch_path

#: Tuples whose places are worked out at once.
SCATTERED = 1 << 20
HashFn = str | Callable[[list[Column], int], Column]


@dataclass(frozen=True)
class ExchangeOptions:
    """prep: "sorted" or "two_pass"; transport: "direct" or "staged". What is None comes from
    the session's recql.exchange.* settings, or else is sorted, direct and the session's partitions."""

    prep: str | None = None
    transport: str | None = None
    partitions: int | None = None

    @classmethod
    def of(cls, spark, given: ExchangeOptions | None = None) -> ExchangeOptions:
        """`given`, completed from the session's settings."""
        o = given or cls()
        get = lambda k, d: spark.conf.get(f"recql.exchange.{k}", d)
        out = cls(o.prep or get("prep", "sorted"), o.transport or get("transport", "direct"), o.partitions or int(get("partitions", str(default_partitions(spark)))))
        if out.prep not in ("sorted", "two_pass"):
            raise ValueError(f"no preparation {out.prep!r}")
        if out.transport not in ("direct", "staged"):
            raise ValueError(f"no transport {out.transport!r}")
        return out


def rank_column(keys: list[str], partitions: int, hash_fn: HashFn = "radix") -> Column:
    """Destination rank of a tuple by its key columns."""
    cols = [F.col(k) for k in keys]
    if callable(hash_fn):
        return hash_fn(cols, partitions).cast("int")
    if hash_fn == "spark":
        return F.pmod(F.hash(*cols), F.lit(partitions)).cast("int")
    if len(keys) == 1:
        return radix_rank(cols[0], partitions)
    return radix_rank(F.xxhash64(*cols), partitions)


def place(df: DataFrame, keys: list[str], partitions: int, hash_fn: HashFn = "spark", sub_buckets: dict[object, int] | None = None) -> DataFrame:
    """Co-locate equal keys. With `sub_buckets`, each heavy value of a single key is dealt
    over that many partitions (see `joins.salted_join` for the other side)."""
    if sub_buckets:
        from .joins import salt_column

        return df.withColumn("_salt", salt_column(keys[0], sub_buckets)).repartition(partitions, *keys, "_salt")
    if hash_fn == "spark":
        return df.repartition(partitions, *keys)
    return df.withColumn("_rank", rank_column(keys, partitions, hash_fn)).repartitionById(partitions, "_rank").drop("_rank")


def place_uniform(df: DataFrame, partitions: int) -> DataFrame:
    """Equal shares for all partitions, whatever the keys: balanced, but no join is local."""
    return df.repartition(partitions)


@dataclass
class Prepared:
    """Tuples with their origin and destination, and the counts both ways."""

    data: DataFrame
    partitions: int

    @property
    def send(self) -> DataFrame:
        """(map_rank, dest_rank, n, displ): counts and exclusive prefix sums of each origin's buffer."""
        n = self.data.groupBy("map_rank", "dest_rank").agg(F.count("*").alias("n"))
        return n.withColumn("displ", _before("map_rank", "dest_rank"))

    @property
    def recv(self) -> DataFrame:
        """(dest_rank, map_rank, n, displ): the transposed counts, displacements in each receiver's buffer."""
        n = self.data.groupBy("dest_rank", "map_rank").agg(F.count("*").alias("n"))
        return n.withColumn("displ", _before("dest_rank", "map_rank"))

    def local_fraction(self) -> DataFrame:
        """One row: tuples, tuples that stay where they are, and their share."""
        same = F.sum((F.col("map_rank") == F.col("dest_rank")).cast("long"))
        return self.data.agg(F.count("*").alias("tuples"), F.coalesce(same, F.lit(0)).alias("local")).withColumn("fraction", F.when(F.col("tuples") > 0, F.col("local") / F.col("tuples")))

    def balance(self) -> DataFrame:
        """(dest_rank, n) and each receiver's load over the mean of all ranks."""
        n = self.data.groupBy("dest_rank").agg(F.count("*").alias("n"))
        total = self.data.agg(F.count("*").alias("_t"))
        return n.crossJoin(F.broadcast(total)).select("dest_rank", "n", (F.col("n") * self.partitions / F.col("_t")).alias("load"))


def _before(owner: str, order: str) -> Column:
    w = Window.partitionBy(owner).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    return F.coalesce(F.sum("n").over(w), F.lit(0)).cast("long")


def prepare_sorted(df: DataFrame, keys: list[str], partitions: int, origin: Column | None = None, hash_fn: HashFn = "radix") -> Prepared:
    """Rank each tuple and sort every origin's tuples by destination; `origin` defaults
    to the physical partition."""
    ranked = df.withColumn("map_rank", (F.spark_partition_id() if origin is None else origin).cast("int")).withColumn("dest_rank", rank_column(keys, partitions, hash_fn))
    return Prepared(ranked.sortWithinPartitions("map_rank", "dest_rank"), partitions)


def _scatter(partitions: int, positions: bool):
    """A task's tuples in the order of their destinations: counted, offsets summed up, scattered."""

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in rows if b.num_rows]
        if not held:
            return
        t = pa.Table.from_batches(held).combine_chunks()
        origin, dest = (t[c].to_numpy().astype(np.int64) for c in ("map_rank", "dest_rank"))
        # First pass: how many tuples of each origin go to each destination. A task holds few origins, mostly one.
        origins, own = np.unique(origin, return_inverse=True)
        slot = own * partitions + dest
        counts = np.bincount(slot, minlength=len(origins) * partitions)
        offsets = np.concatenate([[0], np.cumsum(counts)[:-1]])
        # Second pass: the offset, and how many of the same origin and destination came before.
        place = np.empty(len(slot), np.int64)
        free = offsets.copy()
        for lo in range(0, len(slot), SCATTERED):
            some = slot[lo : lo + SCATTERED]
            in_run = np.argsort(some, kind="stable")
            ordered = some[in_run]
            starts = np.flatnonzero(np.append(True, ordered[1:] != ordered[:-1]))
            sizes = np.diff(np.append(starts, len(ordered)))
            before = np.arange(len(ordered)) - np.repeat(starts, sizes)
            place[lo + in_run] = free[ordered] + before
            free[ordered[starts]] += sizes
        source = np.empty(len(slot), np.int64)
        source[place] = np.arange(len(slot))
        out = t.drop_columns(["map_rank", "dest_rank"]).take(pa.array(source))
        first = np.repeat(offsets.reshape(len(origins), partitions)[:, 0], counts.reshape(len(origins), partitions).sum(1))
        position = np.arange(len(slot))
        # Where a tuple goes is what its position says.
        to = np.searchsorted(np.cumsum(counts), position, "right") % partitions
        if positions:
            out = out.append_column("map_rank", pa.array(np.repeat(origins, counts.reshape(len(origins), partitions).sum(1)).astype(np.int32)))
            out = out.append_column("dest_rank", pa.array(to.astype(np.int32))).append_column("position", pa.array(position - first))
        yield from out.to_batches(max_chunksize=65_536)

    return run


def prepare_two_pass(df: DataFrame, keys: list[str], partitions: int, origin: Column | None = None, hash_fn: HashFn = "radix") -> Prepared:
    """Count each origin's tuples for each destination, then scatter them: `position` is
    a tuple's place in its origin's buffer, and `dest_rank` follows from it. A task holds
    its tuples while it does so; nothing is shuffled or sorted. An `origin` other than the
    physical partition is a stand-in for where tuples lie, so they are brought there first."""
    ship(df.sparkSession)
    ranked = df.withColumn("map_rank", (F.spark_partition_id() if origin is None else origin).cast("int"))
    if origin is not None:
        ranked = ranked.repartitionById(partitions, "map_rank")
    ranked = ranked.withColumn("dest_rank", rank_column(keys, partitions, hash_fn))
    schema = StructType([*df.schema.fields, StructField("map_rank", IntegerType()), StructField("dest_rank", IntegerType()), StructField("position", LongType())])
    return Prepared(ranked.mapInArrow(_scatter(partitions, True), schema), partitions)


def arrange(df: DataFrame, keys: list[str], partitions: int) -> DataFrame:
    """Every task's tuples scattered into the order of Spark's own hash partitions."""
    ship(df.sparkSession)
    ranked = df.withColumn("map_rank", F.lit(0)).withColumn("dest_rank", rank_column(keys, partitions, "spark"))
    return ranked.mapInArrow(_scatter(partitions, False), df.schema)


def move(prepared: Prepared, transport: str = "direct", keep: list[str] | None = None) -> DataFrame:
    """Bring each tuple to its destination: rank r becomes partition r."""
    data = prepared.data
    cols = keep or [c for c in data.columns if c not in ("map_rank", "dest_rank", "position")]
    if transport == "direct":
        return data.select(*cols, "dest_rank").repartitionById(prepared.partitions, "dest_rank").select(cols)
    if transport == "staged":
        return read_by_rank(data.sparkSession, write_by_rank(data.select(*cols, "dest_rank")), prepared.partitions).select(cols)
    raise ValueError(f"no transport {transport!r}")


def write_by_rank(df: DataFrame, path: str | None = None, rank: str = "dest_rank") -> str:
    """Stage tuples in storage, a folder for each rank."""
    path = path or scratch_path(df.sparkSession, "staged")
    df.write.partitionBy(rank).parquet(path)
    return path


def read_by_rank(spark, path: str, partitions: int, rank: str = "dest_rank") -> DataFrame:
    return spark.read.parquet(path).withColumn(rank, F.col(rank).cast("int")).repartitionById(partitions, rank)


def exchange(df: DataFrame, keys: list[str], options: ExchangeOptions | None = None) -> DataFrame:
    """Place derived tuples by `keys`: the one shuffle of a round. "two_pass" scatters each
    task's tuples by destination beforehand, "sorted" leaves that to the shuffle, which
    sorts. Staged transport writes them first, so that the shuffle starts from storage."""
    o = ExchangeOptions.of(df.sparkSession, options)
    if o.prep == "two_pass":
        df = arrange(df, keys, o.partitions)
    if o.transport == "staged":
        path = scratch_path(df.sparkSession, "staged")
        df.write.parquet(path)
        df = df.sparkSession.read.schema(df.schema).parquet(path)
    return df.repartition(o.partitions, *keys)
