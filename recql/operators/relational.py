"""Plain relational operators under uniform names."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def project(df: DataFrame, mapping: dict[str, str | Column]) -> DataFrame:
    """New columns from old ones' names or expressions."""
    return df.select(*[(F.col(c) if isinstance(c, str) else c).alias(n) for n, c in mapping.items()])


def restrict(df: DataFrame, pred: str | Column) -> DataFrame:
    return df.where(pred)


def aggregate(df: DataFrame, keys: list[str], aggs: dict[str, Column]) -> DataFrame:
    return df.groupBy(*keys).agg(*[a.alias(n) for n, a in aggs.items()])


def n_distinct(df: DataFrame, cols: list[str], approx: bool = False, rsd: float = 0.02) -> DataFrame:
    if approx:
        return df.agg(F.approx_count_distinct(F.struct(*cols) if len(cols) > 1 else F.col(cols[0]), rsd).alias("n"))
    return df.select(*cols).distinct().agg(F.count("*").alias("n"))


def cube(df: DataFrame, dims: list[str], aggs: dict[str, Column]) -> DataFrame:
    return df.cube(*dims).agg(*[a.alias(n) for n, a in aggs.items()])


def rollup(df: DataFrame, dims: list[str], aggs: dict[str, Column]) -> DataFrame:
    return df.rollup(*dims).agg(*[a.alias(n) for n, a in aggs.items()])


def grouping_sets(df: DataFrame, sets: list[list[str]], aggs: dict[str, Column]) -> DataFrame:
    dims = list(dict.fromkeys(c for s in sets for c in s))
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *dims).agg(*[a.alias(n) for n, a in aggs.items()])


def pivot(df: DataFrame, key: str, col: str, values: list, agg: Column) -> DataFrame:
    """The values are named, so no pass over the data looks for them."""
    return df.groupBy(key).pivot(col, values).agg(agg)


def rank_in(df: DataFrame, by: list[str], order: list[Column | str], fn: str = "row_number", name: str = "rank", tiles: int = 4) -> DataFrame:
    made = F.ntile(tiles) if fn == "ntile" else getattr(F, fn)()
    return df.withColumn(name, made.over(Window.partitionBy(*by).orderBy(*order)))


def neighbor(df: DataFrame, by: list[str], order: list[Column | str], col: str, k: int = 1, name: str = "neighbor") -> DataFrame:
    """The value `k` rows on; back for a negative `k`."""
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumn(name, F.lead(col, k).over(w) if k >= 0 else F.lag(col, -k).over(w))


def prefix_sum(df: DataFrame, by: list[str], order: list[Column | str], col: str, exclusive: bool = True, name: str = "prefix") -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1 if exclusive else 0)
    return df.withColumn(name, F.coalesce(F.sum(col).over(w), F.lit(0)))


def moving(df: DataFrame, by: list[str], order: list[Column | str], col: str, rows: int, agg=F.avg, name: str = "moving") -> DataFrame:
    return df.withColumn(name, agg(col).over(Window.partitionBy(*by).orderBy(*order).rowsBetween(-rows + 1, 0)))


def order(df: DataFrame, cols: list[Column | str], local: bool = False) -> DataFrame:
    return df.sortWithinPartitions(*cols) if local else df.orderBy(*cols)


def top_k(df: DataFrame, by_order: list[Column | str], k: int, by: list[str] | None = None) -> DataFrame:
    """The first `k` rows, of all or of each group; ties as the order says."""
    if not by:
        return df.orderBy(*by_order).limit(k)
    return rank_in(df, by, by_order, name="_k").where(F.col("_k") <= k).drop("_k")


def union(a: DataFrame, b: DataFrame, distinct: bool = True) -> DataFrame:
    both = a.unionByName(b)
    return both.distinct() if distinct else both


def intersect(a: DataFrame, b: DataFrame, bag: bool = False) -> DataFrame:
    return a.intersectAll(b) if bag else a.intersect(b)


def minus(a: DataFrame, b: DataFrame, bag: bool = False) -> DataFrame:
    return a.exceptAll(b) if bag else a.subtract(b)
