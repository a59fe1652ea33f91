"""Edge relations on the given tables: src and dst are BIGINT, distinct and never null."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import html_links, url_host
from ..functions.near_pairs import near_pairs
from .relations import read_table


def _chain(df: DataFrame, by: list[str], order: list[str], node: str) -> DataFrame:
    nxt = F.lead(node).over(Window.partitionBy(*by).orderBy(*order))
    return df.select(F.col(node).alias("src"), nxt.alias("dst")).where("dst is not null")


def order_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each order to the same customer's next."""
    o = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate"])
    return _chain(o, ["o_custkey"], ["o_orderdate", "o_orderkey"], "o_orderkey")


def event_day_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read_table(spark, sf_dir, "events", ["event_id", "user_id", "ts"]).withColumn("day", F.to_date("ts"))
    return _chain(e, ["user_id", "day"], ["ts", "event_id"], "event_id")


def event_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _chain(read_table(spark, sf_dir, "events", ["event_id", "user_id", "ts"]), ["user_id"], ["ts", "event_id"], "event_id")


def part_next(spark: SparkSession, sf_dir: str, least: int, distinct: bool = True) -> DataFrame:
    """Part to the next line's part of the same order, for lines of that quantity at least; 0 takes all lines.
    Not `distinct`: a pair as often as it occurs, for users whom repeated edges don't harm, and without another exchange."""
    l = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity"])
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    nxt = l.withColumn("dst", F.lead("l_partkey").over(w)).where((F.col("l_quantity") >= least) & (F.col("dst") != F.col("l_partkey")))
    pairs = nxt.select(F.col("l_partkey").alias("src"), "dst")
    return pairs.distinct() if distinct else pairs


def geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Region to nation (+100) to supplier (+1000)."""
    n = read_table(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"])
    s = read_table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
    up = n.select(F.col("n_regionkey").cast("long").alias("src"), (F.col("n_nationkey") + 100).cast("long").alias("dst"))
    return up.union(s.select((F.col("s_nationkey") + 100).cast("long"), (F.col("s_suppkey") + 1000).cast("long")))


def line_pairs(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Both sides of the single-iteration join: (k, a) and (k, b) by order key."""
    l = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey"])
    return l.select(F.col("l_orderkey").alias("k"), F.col("l_partkey").alias("a")), l.select(F.col("l_orderkey").alias("k"), F.col("l_suppkey").alias("b"))


def conv_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = read_table(spark, sf_dir, "conversations", ["conv_id", "turn"]).distinct()
    return _chain(c.withColumn("node", F.col("conv_id") * 100 + F.col("turn")), ["conv_id"], ["turn"], "node")


def star_hub(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each user (+10,000) to the kinds of their events, each kind to the days (+1,000) it happened: a few hubs hold all paths."""
    e = read_table(spark, sf_dir, "events", ["user_id", "event_type", "ts"])
    kind = (F.ascii("event_type") + F.length("event_type")).cast("long")
    day = (F.dayofyear("ts") + 1000).cast("long")
    return e.select((F.col("user_id") + 10_000).alias("src"), kind.alias("dst")).union(e.select(kind, day)).distinct()


def part_next_weighted(spark: SparkSession, sf_dir: str, least: int) -> DataFrame:
    """Weight: size of the target part."""
    p = read_table(spark, sf_dir, "part", ["p_partkey", "p_size"])
    return part_next(spark, sf_dir, least).join(p, F.col("dst") == F.col("p_partkey")).select("src", "dst", F.col("p_size").cast("long").alias("w"))


def bip_order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    l = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_returnflag", "l_quantity"], "l_returnflag = 'R' and l_quantity >= 45")
    return l.select((F.col("l_orderkey") + 1_000_000).alias("src"), F.col("l_partkey").alias("dst")).distinct()


def doc_copy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Smallest document of a text to each other one. Texts meet by a 256-bit digest, so none is shuffled."""
    d = read_table(spark, sf_dir, "documents", ["doc_id", "text"], "text is not null").select("doc_id", F.unhex(F.sha2("text", 256)).alias("t"))
    low = d.groupBy("t").agg(F.min("doc_id").alias("src"), F.count("*").alias("n")).where("n > 1").drop("n")
    return d.join(low, "t").where("doc_id <> src").select("src", F.col("doc_id").alias("dst")).distinct()


def vec_near(spark: SparkSession, sf_dir: str, threshold: float) -> DataFrame:
    """Pairs of vectors with a cosine of at least `threshold`, smaller id first. Every pair is compared."""
    return near_pairs(read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"]), "vec_id", "embedding", threshold).distinct()


def page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host ("h:…") to link path ("p:…"), as strings."""
    p = read_table(spark, sf_dir, "pages", ["url", "html"])
    return p.select(F.concat(F.lit("h:"), url_host(F.col("url"))).alias("src"), F.explode(html_links(F.col("html"))).alias("_p")).select("src", F.concat(F.lit("p:"), "_p").alias("dst")).where("src is not null and dst is not null").distinct()


def trade_top2(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer nation to its two largest supplier nations by revenue, others than itself."""
    l = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_extendedprice", "l_discount"])
    o = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    c = read_table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"])
    s = read_table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
    flow = l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    cents = F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * 100).cast("long")  # whole cents: the order of addition can't matter
    total = flow.where("c_nationkey <> s_nationkey").groupBy("c_nationkey", "s_nationkey").agg(F.sum(cents).alias("r"))
    rank = F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("r"), "s_nationkey"))
    return total.withColumn("k", rank).where("k <= 2").select(F.col("c_nationkey").cast("long").alias("src"), F.col("s_nationkey").cast("long").alias("dst"))


def symmetric(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst").union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()
