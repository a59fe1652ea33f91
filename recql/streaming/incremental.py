"""Fixpoints kept up to date while edges arrive."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..components import components
from ..session import cut
from ..sources.workloads import symmetric
from ..storage import scratch_path


class IncrementalFixpoint:
    """Closure or components of all edges seen so far. A batch is the delta: what it
    joins to on both sides of what is known gives the next one, and so on. State is
    written as numbered versions, for a closure just what a batch adds; a line in `batches` commits one, so a batch that is
    delivered again, or whose version was half written, changes nothing. Edges are only
    added: deletions need a new run."""

    def __init__(self, spark: SparkSession, kind: str, state_dir: str):
        if kind not in ("closure", "components"):
            raise ValueError(f"no incremental {kind!r}")
        self.spark, self.kind, self.dir = spark, kind, state_dir
        self.schema = "src long, dst long" if kind == "closure" else "node long, component long"

    def _committed(self) -> tuple[int, int]:
        """(last batch, its version), -1 before the first."""
        try:
            row = self.spark.read.schema("batch long, version long").parquet(f"{self.dir}/batches").agg(F.max(F.struct("batch", "version"))).first()[0]
        except Exception as e:  # noqa: BLE001
            if "PATH_NOT_FOUND" not in str(e):
                raise
            row = None
        return (row[0], row[1]) if row else (-1, -1)

    def state(self) -> DataFrame:
        _, version = self._committed()
        if version < 0:
            return self.spark.createDataFrame([], self.schema)
        versions = range(version + 1) if self.kind == "closure" else [version]
        return self.spark.read.schema(self.schema).parquet(*[f"{self.dir}/version={v}" for v in versions])

    def foreach_batch(self, df: DataFrame, batch_id: int) -> None:
        last, version = self._committed()
        if batch_id <= last:
            return
        old = self.state()
        new = df.select("src", "dst").where("src is not null and dst is not null").distinct()
        out = self._closure(old, new) if self.kind == "closure" else self._components(old, new)
        out.write.mode("overwrite").parquet(f"{self.dir}/version={version + 1}")
        self.spark.createDataFrame([(batch_id, version + 1)], "batch long, version long").coalesce(1).write.mode("append").parquet(f"{self.dir}/batches")

    @staticmethod
    def _closure(known: DataFrame, new: DataFrame) -> DataFrame:
        """The pairs that `new` edges add. What is known is read, never written again."""
        full, added = known, None
        delta = cut(new.join(known, ["src", "dst"], "left_anti"))
        on = lambda a, b: a.select("src", F.col("dst").alias("m")).join(b.select(F.col("src").alias("m"), "dst"), "m").select("src", "dst")
        while added is None or not delta.isEmpty():
            derived = on(delta, full).union(on(full, delta)).union(on(delta, delta)).distinct()
            full, added = full.union(delta), delta if added is None else added.union(delta)
            delta = cut(derived.join(full, ["src", "dst"], "left_anti"))
        return added

    @staticmethod
    def _components(old: DataFrame, new: DataFrame) -> DataFrame:
        ends = symmetric(new).select(F.col("src").alias("node")).distinct()
        labels = cut(old.union(ends.join(old, "node", "left_anti").select("node", F.col("node").alias("component"))))
        of = lambda name: labels.select(F.col("node").alias(name), F.col("component").alias(f"c_{name}"))
        merged = components(new.join(of("src"), "src").join(of("dst"), "dst"), "c_src", "c_dst").select(F.col("node").alias("component"), F.col("component").alias("_to"))
        return labels.join(merged, "component", "left").select("node", F.coalesce("_to", "component").alias("component"))


def run_incremental(spark: SparkSession, edges_dir: str, kind: str, state_dir: str | None = None, files_per_batch: int = 1) -> DataFrame:
    """Drain a folder of edge files through an incremental fixpoint and give its state."""
    inc = IncrementalFixpoint(spark, kind, state_dir or scratch_path(spark, f"incremental-{kind}"))
    stream = spark.readStream.schema("src long, dst long").option("maxFilesPerTrigger", files_per_batch).parquet(edges_dir)
    q = stream.writeStream.foreachBatch(inc.foreach_batch).option("checkpointLocation", f"{inc.dir}/stream").trigger(availableNow=True).start()
    q.awaitTermination()
    return inc.state()
