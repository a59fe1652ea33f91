"""User functions: partitioners, lattice joins, a table function, a local oracle."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Keys that a task joins at once.
HELD_KEYS = 500_000
_partitioners: dict[str, Callable[[list[Column], int], Column]] = {}
_lattices: dict[str, tuple[Callable, Callable]] = {}


def register_partitioner(name: str, fn: Callable[[pd.Series, int], pd.Series]) -> Callable[[list[Column], int], Column]:
    """A vectorised Python function of (keys, partitions) as a placement hash."""

    def column(cols: list[Column], partitions: int) -> Column:
        rank = F.pandas_udf(lambda s: fn(s, partitions).astype("int32"), "int")
        return rank(cols[0])

    _partitioners[name] = column
    return column


def partitioner(name: str) -> Callable[[list[Column], int], Column]:
    return _partitioners[name]


def register_lattice(name: str, join: Callable[[float, float], float], leq: Callable[[float, float], bool], samples: tuple = (0.0, 1.0, 2.0, 5.0)) -> None:
    """A user aggregate by its join and order. Refused unless, on samples, the join is
    commutative, associative, idempotent and an upper bound in the order."""
    for a in samples:
        for b in samples:
            ok = join(a, b) == join(b, a) and join(a, a) == a and leq(a, join(a, b)) and leq(b, join(a, b)) and all(join(join(a, b), c) == join(a, join(b, c)) for c in samples)
            if not ok:
                raise ValueError(f"{name} is no lattice join on {a}, {b}")
    _lattices[name] = (join, leq)


def lattice_aggregate(df: DataFrame, keys: list[str], value: str, name: str) -> DataFrame:
    """Join of all values of a key, ignoring nulls. Each task joins its own values first, so
    a hot key sends one value a task; then a key's values meet in one task and are folded
    there as they stream by, without a call for each group."""
    from ..shipping import ship

    ship(df.sparkSession)
    join = _lattices[name][0]
    picked = df.select(*keys, value).where(F.col(value).isNotNull())

    def fold(parts):
        held: dict = {}
        for p in parts:
            for *k, v in p.itertuples(index=False, name=None):
                k = tuple(None if x != x else x for x in k)  # a missing number reads as NaN
                held[k] = join(held[k], v) if k in held else v
            if len(held) > HELD_KEYS:  # the second pass joins what is sent twice
                yield pd.DataFrame([(*k, v) for k, v in held.items()], columns=[*keys, value])
                held = {}
        if held:
            yield pd.DataFrame([(*k, v) for k, v in held.items()], columns=[*keys, value])

    def fold_sorted(parts):
        last, held = None, None
        for p in parts:
            out = []
            for *k, v in p.itertuples(index=False, name=None):
                k = tuple(None if x != x else x for x in k)
                if k == last:
                    held = join(held, v)
                else:
                    if last is not None:
                        out.append((*last, held))
                    last, held = k, v
            if out:
                yield pd.DataFrame(out, columns=[*keys, value])
        if last is not None:
            yield pd.DataFrame([(*last, held)], columns=[*keys, value])

    once = picked.mapInPandas(fold, picked.schema)
    return once.repartition(*keys).sortWithinPartitions(*keys).mapInPandas(fold_sorted, picked.schema)


def closure_of(spark: SparkSession, edges: DataFrame, name: str = "closure_of", most_edges: int = 100_000) -> None:
    """Register a SQL table function of the nodes reached from a node, over a small
    graph's adjacency; refused beyond `most_edges`."""
    from pyspark.sql.functions import udtf

    rows = edges.select("src", "dst").limit(most_edges + 1).collect()
    if len(rows) > most_edges:
        raise ValueError(f"over {most_edges} edges")
    out: dict[int, list[int]] = {}
    for s, d in rows:
        out.setdefault(s, []).append(d)

    @udtf(returnType="node: long")
    class Closure:
        def eval(self, start: int):
            seen, todo = set(), list(out.get(start, []))
            while todo:
                x = todo.pop()
                if x not in seen:
                    seen.add(x)
                    todo += out.get(x, [])
            for x in sorted(seen):
                yield (x,)

    spark.udtf.register(name, Closure)


def components_local(edges: list[tuple[int, int]]) -> dict[int, int]:
    """Smallest node of each node's component by union-find; an oracle for tests."""
    up: dict[int, int] = {}

    def find(x: int) -> int:
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {x: find(x) for x in list(up)}
