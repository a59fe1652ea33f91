"""Connected components over an edge table in logarithmically many rounds.

Each round makes the graph smaller: every node goes to one of its neighbours or stays,
edges take the new names, and those that became loops go. Before it, every task merges
its own edges to stars. What is left of a graph, at last a bounded number of edges, one
task merges; then the rounds' moves are followed back. Node lists of a group are never
gathered.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shipping import ship
from .storage import materialise

_EDGE = "a long, b long"
#: Edges that one task merges at the end, in a few hundred MB; no more than these are ever finished in one task.
HELD = 2_000_000
#: Edges that a task holds at once before.
PART = 500_000
#: Rows of a batch that a task gives back.
_BATCH = 65_536


def _stars(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(root, node) of each node of the edges, roots included; a root is its component's smallest node."""
    nodes, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    up, x, y = np.arange(len(nodes)), ends[: len(a)], ends[len(a) :]
    while True:
        x, y = up[x], up[y]
        open_ = x != y
        if not open_.any():
            return nodes[up], nodes
        x, y = x[open_], y[open_]
        np.minimum.at(up, np.maximum(x, y), np.minimum(x, y))
        while not np.array_equal(further := up[up], up):
            up = further


def _given(root: np.ndarray, node: np.ndarray) -> Iterator[pa.RecordBatch]:
    for k in range(0, len(root), _BATCH):
        yield pa.RecordBatch.from_arrays([pa.array(root[k : k + _BATCH]), pa.array(node[k : k + _BATCH])], names=["a", "b"])


def _merge_local(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges of a task as (root, node) with root < node; flushed where many are left of a fixed count."""
    kept: list[tuple[np.ndarray, np.ndarray]] = []

    def merged() -> tuple[np.ndarray, np.ndarray]:
        root, node = _stars(np.concatenate([x[0] for x in kept]), np.concatenate([x[1] for x in kept]))
        return root[root != node], node[root != node]

    n = 0
    for batch in rows:
        kept.append((batch.column(0).to_numpy(), batch.column(1).to_numpy()))
        n += batch.num_rows
        if n > PART:
            kept = [merged()]
            n = len(kept[0][0])
            if n > PART // 2:
                yield from _given(*kept[0])
                kept, n = [], 0
    if kept:
        yield from _given(*merged())


def _merge_whole(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(root, node) for each end of the edges that one task reads, loops and one null included."""
    kept, null = [], False
    for batch in rows:
        a, b = batch.column(0), batch.column(1)
        if a.null_count or b.null_count:
            null = True
            a, b = pc.coalesce(a, b), pc.coalesce(b, a)
            a, b = a.drop_null(), b.drop_null()
        kept.append((a.to_numpy(), b.to_numpy()))
    if kept:
        yield from _given(*_stars(np.concatenate([x[0] for x in kept]), np.concatenate([x[1] for x in kept])))
    if null:
        yield pa.RecordBatch.from_arrays([pa.array([None], pa.int64())] * 2, names=["a", "b"])


def _whole(edges: DataFrame) -> DataFrame:
    """(node, component) by one task, for at most `HELD` edges."""
    ship(edges.sparkSession)
    return edges.coalesce(1).mapInArrow(_merge_whole, _EDGE).select(F.col("b").alias("node"), F.col("a").alias("component"))


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of an edge, the component being its smallest
    node. Null ends and loops are left out; repeated edges do no harm."""
    ship(edges.sparkSession)
    e = edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a is not null and b is not null and a <> b")
    moves: list[DataFrame] = []
    for k in range(max_rounds):
        e = materialise(e.mapInArrow(_merge_local, _EDGE).distinct(), "edges")
        if e.count() <= HELD:  # a bounded rest, however large the groups: one task merges it
            return _followed(moves, _whole(e))
        # Written first, so that both sides of the joins are plain exchanges, which Spark can split at a hub.
        moves.append(materialise(_moves(e, k), "moves"))
        first = e.join(moves[-1].toDF("a", "to"), "a").select(F.col("to").alias("a"), "b")
        e = first.join(moves[-1].toDF("b", "to"), "b").select("a", F.col("to").alias("b")).where("a <> b")
    raise RuntimeError(f"components not settled after {max_rounds} rounds")


def _moves(e: DataFrame, k: int) -> DataFrame:
    """(node, to): the smallest of a node and its neighbours; in odd rounds by a hash, which takes a share
    of the nodes away whatever their order along a chain. Hashes that meet do no harm: any neighbour will do."""
    both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b"))).toDF("node", "next")
    if k % 2 == 0:
        return both.groupBy("node").agg(F.min("next").alias("to")).select("node", F.least("node", "to").alias("to"))
    mixed = lambda c: F.xxhash64(F.lit(k), c)
    best = both.groupBy("node").agg(F.min_by("next", mixed("next")).alias("to"))
    return best.select("node", F.when(mixed("to") < mixed("node"), F.col("to")).otherwise(F.col("node")).alias("to"))


def _followed(moves: list[DataFrame], found: DataFrame) -> DataFrame:
    """The components of the first round's nodes from those of the last's."""
    for step in reversed(moves):
        found = materialise(found, "found")
        # A node whose component became a single node in that round is in no edge of the next.
        found = step.join(found.toDF("to", "component"), "to", "left").select("node", F.coalesce("component", "to").alias("component"))
    if len(moves) > 1:  # a move by hash may leave the smallest node
        found = materialise(found, "found")
        low = materialise(found.groupBy("component").agg(F.min("node").alias("low")), "low")
        found = found.join(low, "component").select("node", F.col("low").alias("component"))
    return found


def of_all_ends(edges: DataFrame) -> DataFrame:
    """(node, component) for every end of a written edge table (src, dst), loops and nulls included;
    a null is a component of its own, and an edge to it links nothing."""
    if dict(edges.dtypes) == {"src": "bigint", "dst": "bigint"} and edges.count() <= HELD:
        return _whole(edges)
    found = materialise(components(edges, "src", "dst"), "components")
    ends = edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct()
    return ends.join(found, "node", "left").select("node", F.coalesce("component", "node").alias("component"))
