"""Places for intermediate tables that outlive a lost executor.

Everything goes below the folder that the session names in ``spark.checkpoint.dir``;
a folder of our own is used only where that setting is missing (tests, local runs).
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: str | None = None
_made: list[str] = []


def scratch_root(spark: SparkSession) -> str:
    """Shared folder for intermediate tables."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    global _own
    if _own is None:
        _own = tempfile.mkdtemp(prefix="recql-")
        atexit.register(shutil.rmtree, _own, True)
    return f"file://{_own}"


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{scratch_root(spark)}/recql/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str = "t") -> DataFrame:
    """Write `df` below the shared folder and read it back: a short lineage that
    survives lost executors. The schema is given to the reader, so an empty frame
    comes back as it went."""
    path = scratch_path(df.sparkSession, name)
    _made.append(path)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def clean(spark: SparkSession) -> None:
    """Remove all that `materialise` wrote in this process; call it once results are written."""
    while _made:
        drop_path(spark, _made.pop())


def drop_path(spark: SparkSession, path: str) -> None:
    """Remove a scratch path through Spark's own file-system layer."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
