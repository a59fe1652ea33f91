"""Baselines: each keeps the one property by which a compared engine differs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .library.graphs import CLOSURE, SAME_GENERATION
from .plans.fixpoint import FixpointResult, Options, run, with_options
from .session import LOOP, cut, settings
from .sources.workloads import symmetric


def naive(program: str, edb: dict[str, DataFrame], options: Options | None = None) -> FixpointResult:
    """Joins all that is known with the edges, every round again."""
    return run(program, edb, with_options(options, strategy="naive"))


def single_partition(program: str, edb: dict[str, DataFrame], options: Options | None = None) -> FixpointResult:
    """Semi-naive in one task: no exchange, no parallelism."""
    return run(program, edb, with_options(options, partitions=1))


def broadcast_static(program: str, edb: dict[str, DataFrame], options: Options | None = None) -> FixpointResult:
    """Edges sent to every task, deltas dealt out evenly: as on one shared-memory node."""
    return run(program, edb, with_options(options, static="broadcast", place="uniform"))


def staged_partitioned(program: str, edb: dict[str, DataFrame], options: Options | None = None) -> FixpointResult:
    """Partitioned, every exchange through storage."""
    return run(program, edb, with_options(options, transport="staged"))


def message_passing(program: str, edb: dict[str, DataFrame], options: Options | None = None) -> FixpointResult:
    """A distributed engine of another make: tuples scattered by count, every exchange through
    storage, repetitions travel, the static side is joined as it comes, placed anew each round."""
    return run(program, edb, with_options(options, prep="two_pass", transport="staged", local_dedup=False, static="rebuild", heavy_rows=None))


def rebuild_index(program: str, edb: dict[str, DataFrame], options: Options | None = None) -> FixpointResult:
    """The static side placed and hashed anew each round."""
    return run(program, edb, with_options(options, static="rebuild"))


def no_local_dedup(program: str, edb: dict[str, DataFrame], options: Options | None = None) -> FixpointResult:
    """Repetitions travel."""
    return run(program, edb, with_options(options, local_dedup=False))


def join_then_dedup(edges: DataFrame, max_hops: int = 64, row_budget: int = 5_000_000) -> tuple[DataFrame | None, str]:
    """Closure by joins alone: paths with their repetitions, distinct at the end. Gives
    (None, "OOM") once more rows are held than the budget."""
    e = edges.select("src", "dst")
    nxt = e.select(F.col("src").alias("dst"), F.col("dst").alias("nxt"))
    with settings(edges.sparkSession, LOOP):
        parts = [cut(e)]
        rows = parts[0].count()
        for _ in range(max_hops - 1):
            step = cut(parts[-1].join(nxt, "dst").select("src", F.col("nxt").alias("dst")))
            n = step.count()
            rows += n
            if rows > row_budget:
                return None, "OOM"
            if not n:
                break
            parts.append(step)
        else:
            return None, "OOM"
        out = parts[0]
        for p in parts[1:]:
            out = out.union(p)
        return out.distinct(), "ok"


def dataframe_loop(edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """Plain join, union and distinct in a loop, without placement, index or hints; raises if
    it is not whole after `max_rounds`."""
    e = edges.select("src", "dst")
    nxt = e.select(F.col("src").alias("dst"), F.col("dst").alias("nxt"))
    full = cut(e.distinct())
    n = full.count()
    for _ in range(max_rounds):
        full = cut(full.union(full.join(nxt, "dst").select("src", F.col("nxt").alias("dst"))).distinct())
        m = full.count()
        if m == n:
            return full
        n = m
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def dataframe_same_generation(edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """Same generation by plain joins, union and distinct in a loop, without placement, index or
    hints; raises if it is not whole after `max_rounds`."""
    e = edges.select("src", "dst")
    a, b = e.select(F.col("src").alias("u"), F.col("dst").alias("x")), e.select(F.col("src").alias("v"), F.col("dst").alias("y"))
    pair = lambda df: df.where("x <> y").select(F.col("x").alias("u"), F.col("y").alias("v"))
    full = cut(pair(a.join(b, F.col("u") == F.col("v"))).distinct())
    n = full.count()
    for _ in range(max_rounds):
        full = cut(full.union(pair(full.join(a, "u").join(b, "v"))).distinct())
        m = full.count()
        if m == n:
            return full
        n = m
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def recursive_cte(edges: DataFrame, view: str = "recql_cte_edges") -> DataFrame:
    """SQL recursion: all paths of an acyclic graph of fewer than 100 levels, distinct at the end."""
    edges.select("src", "dst").createOrReplaceTempView(view)
    return edges.sparkSession.sql(f"WITH RECURSIVE p(src, dst) AS (SELECT src, dst FROM {view} UNION ALL SELECT p.src, e.dst FROM p JOIN {view} e ON p.dst = e.src) SELECT DISTINCT src, dst FROM p")


def wcc_stratified(edges: DataFrame, options: Options | None = None) -> DataFrame:
    """(node, component): all labels of each node first, the smallest afterwards; quadratic state."""
    text = CLOSURE["left"] + " label(x, min(y)) :- path(x, y). label(x, min(y)) :- edge(x, _), y = x."
    return run(text, {"edge": symmetric(edges)}, options)["label"].toDF("node", "component")


ENGINES = {"semi_naive": lambda p, e, o=None: run(p, e, o), "naive": naive, "single_partition": single_partition, "broadcast_static": broadcast_static, "staged": staged_partitioned, "message_passing": message_passing, "rebuild_index": rebuild_index, "no_local_dedup": no_local_dedup}
PROGRAMS = {"closure": CLOSURE["left"], "same_generation": SAME_GENERATION}
