"""Readers and writers of relations and graphs; each task reads and writes its own part."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.columns import radix_mix


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: str | None = None) -> DataFrame:
    """A table's columns, filtered where it is read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if where:
        df = df.where(where)
    return df.select(*columns) if columns else df


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t", weighted: bool = False) -> DataFrame:
    """Text edges, one a line; lines that begin with # are comments."""
    schema = "src long, dst long" + ", w long" * weighted
    return spark.read.csv(path, sep=sep, comment="#", schema=schema)


def read_matrix_market(spark: SparkSession, path: str) -> DataFrame:
    """Edges of a coordinate file. The size line, the first without %, has three numbers
    of which the last counts the entries; it is told apart by its place in the file."""
    lines = spark.read.text(path).where(~F.col("value").startswith("%") & (F.trim("value") != "")).withColumn("_at", F.monotonically_increasing_id())
    first = lines.agg(F.min("_at")).first()[0]
    part = F.split(F.trim("value"), r"\s+")
    return lines.where(F.col("_at") != F.lit(first if first is not None else -1)).select(part[0].cast("long").alias("src"), part[1].cast("long").alias("dst"))


def read_relation(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None) -> DataFrame:
    """parquet, orc, csv, json or the name of a table (fmt "table")."""
    if fmt == "table":
        return spark.read.table(path)
    reader = spark.read.schema(schema) if schema else spark.read
    return reader.format(fmt).option("header", True).load(path) if fmt == "csv" else reader.format(fmt).load(path)


def write_relation(df: DataFrame, path: str, fmt: str = "parquet", partitions: int | None = None, bucket_by: tuple[int, list[str]] | None = None) -> None:
    """parquet, orc, csv, json, edges (tab-separated), table (bucketed if asked), view or noop."""
    if partitions:
        df = df.repartition(partitions)
    if fmt == "view":
        df.createOrReplaceTempView(path)
    elif fmt == "noop":
        df.write.format("noop").mode("overwrite").save()
    elif fmt == "table":
        w = df.write.mode("overwrite")
        if bucket_by:
            w = w.bucketBy(bucket_by[0], *bucket_by[1]).sortBy(*bucket_by[1])
        w.saveAsTable(path)
    elif fmt == "edges":
        df.write.mode("overwrite").csv(path, sep="\t")
    else:
        df.write.mode("overwrite").format(fmt).option("header", True).save(path)


def facts(spark: SparkSession, rows: list[tuple], schema: str = "src long, dst long") -> DataFrame:
    return spark.createDataFrame(rows, schema)


def generate_edges(spark: SparkSession, n: int, keys: int, seed: int = 1) -> DataFrame:
    """`n` edges between `keys` nodes, by integer arithmetic that any SQL engine repeats."""
    mixed = lambda c: F.pmod(radix_mix(c), F.lit(keys)).cast("long")
    return spark.range(n).select(mixed(F.col("id") + seed).alias("src"), mixed(F.col("id") + seed + n).alias("dst"))


def encode_ids(df: DataFrame, cols: list[str]) -> tuple[DataFrame, DataFrame]:
    """Integer ids for string columns, and the dictionary (id, value). Ids are 64-bit
    hashes; two values with one hash are an error, not a wrong answer."""
    from ..storage import materialise

    values = df.select(F.explode(F.array(*cols)).alias("value")).where("value is not null").distinct()
    dictionary = materialise(values.withColumn("id", F.xxhash64("value")).select("id", "value"), "dictionary")
    if not dictionary.groupBy("id").count().where("count > 1").limit(1).isEmpty():
        raise ValueError("two values share a hash")
    return df.withColumns({c: F.when(F.col(c).isNotNull(), F.xxhash64(c)) for c in cols}), dictionary


def decode_ids(df: DataFrame, dictionary: DataFrame, cols: list[str]) -> DataFrame:
    for c in cols:
        d = dictionary.select(F.col("id").alias(c), F.col("value").alias(f"_{c}"))
        df = df.join(d, c, "left").drop(c).withColumnRenamed(f"_{c}", c)
    return df
