"""Session settings that a fixpoint loop needs, put back when it ends, and its checkpoints."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

from .storage import drop_path, scratch_root

#: Inside the loop the placement of relations is fixed by us: adaptive re-planning would
#: forget it, and a subset of the grouping keys must count as co-located.
LOOP = {"spark.sql.adaptive.enabled": "false", "spark.sql.requireAllClusterKeysForCoPartition": "false", "spark.sql.autoBroadcastJoinThreshold": "-1"}


@contextmanager
def settings(spark: SparkSession, values: dict[str, str]) -> Iterator[None]:
    old = {k: spark.conf.get(k, None) for k in values}
    try:
        for k, v in values.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in old.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def default_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(f"{scratch_root(spark)}/recql-checkpoints")


def _sized(df: DataFrame) -> DataFrame:
    """A checkpoint whose estimated size is beyond a long as one of unknown size, its placement kept.

    Spark estimates a join as the product of its sides and hands that on through a checkpoint. Where
    each round joins what earlier rounds left, the digits of the estimate double with every round, and
    multiplying them takes the driver longer than all else."""
    plan = df._jdf.queryExecution().logical()
    if plan.getClass().getSimpleName() != "LogicalRDD" or plan.stats().sizeInBytes() < 2**63:
        return df
    jvm, session = df.sparkSession.sparkContext._jvm, df._jdf.sparkSession()
    none = jvm.scala.Option.apply(None)
    bare = jvm.org.apache.spark.sql.execution.LogicalRDD(plan.output(), plan.rdd(), plan.outputPartitioning(), plan.outputOrdering(), plan.isStreaming(), plan.stream(), session, none, none)
    return DataFrame(jvm.org.apache.spark.sql.classic.Dataset.ofRows(session, bare), df.sparkSession)


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: a short plan that keeps its placement and survives lost executors."""
    ensure_checkpoint_dir(df.sparkSession)
    return _sized(df.checkpoint(eager=True))


def drop_cut(df: DataFrame) -> None:
    """Delete a checkpoint that nothing reads any more. Left alone if `df` is none."""
    plan = df._jdf.queryExecution().logical()
    while plan.getClass().getSimpleName() == "Project":
        plan = plan.child()
    if plan.getClass().getSimpleName() == "LogicalRDD":
        file = plan.rdd().getCheckpointFile()
        if file.isDefined():
            drop_path(df.sparkSession, file.get())


def cut_lazily(df: DataFrame) -> DataFrame:
    """`cut` by the first action, whose result the caller needs anyway."""
    ensure_checkpoint_dir(df.sparkSession)
    return _sized(df.checkpoint(eager=False))


def cut_and_count(df: DataFrame) -> tuple[DataFrame, int]:
    """`cut`, and the number of rows from the same pass: one job fewer than counting afterwards."""
    out = cut_lazily(df)
    return out, out.count()
