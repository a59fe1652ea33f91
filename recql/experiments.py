"""The experiments: engines against each other, preparations and transports, scaling.

    python -m recql.experiments SF_DIR [tc sg wcc iteration strong weak closure_scaling generation_scaling phases index]

Prints a table for each. Sizes and orders of engines are comparable with published
ones, seconds are not: this runs on one machine.
"""

from __future__ import annotations

import sys
import time

from pyspark.sql import SparkSession

from . import baselines as B
from . import metrics as M
from .library import graphs as G
from .library.single_iteration import from_range, single_iteration
from .operators.exchange import ExchangeOptions, rank_column
from .operators.joins import StaticIndex, merge_join
from .plans.fixpoint import Options
from .sources import workloads as W


def _table(title: str, head: list[str], rows: list[tuple]) -> None:
    print(f"\n{title}\n" + " | ".join(head))
    for r in rows:
        print(" | ".join(f"{x:.2f}" if isinstance(x, float) else str(x) for x in r), flush=True)


def tc(spark: SparkSession, d: str) -> None:
    graphs = {"part_q50": W.part_next(spark, d, 50), "event_day": W.event_day_chain(spark, d), "geo": W.geo_tree(spark, d)}
    rows = []
    for name, e in graphs.items():
        e = e.cache()
        e.count()
        for engine, fn in B.ENGINES.items():
            out, s = M.timed(lambda fn=fn, e=e: fn(G.CLOSURE["left"], {"edge": e})["path"].count())
            rows.append((name, engine, out, s))
        out, s = M.timed(lambda e=e: G.transitive_closure(e, "squaring").count())
        rows.append((name, "squaring", out, s))
        out, s = M.timed(lambda e=e: B.dataframe_loop(e).count())
        rows.append((name, "dataframe_loop", out, s))
        (got, status), s = M.timed(lambda e=e: B.join_then_dedup(e))
        rows.append((name, "join_then_dedup", got.count() if got else status, s))
    _table("transitive closure", ["graph", "engine", "pairs", "seconds"], rows)


def sg(spark: SparkSession, d: str) -> None:
    rows = []
    for name, e in {"geo": W.geo_tree(spark, d), "part_q50": W.part_next(spark, d, 50)}.items():
        for engine in ("semi_naive", "naive", "single_partition", "broadcast_static", "message_passing"):
            out, s = M.timed(lambda e=e, k=engine: B.ENGINES[k](G.SAME_GENERATION, {"edge": e})["gen"].count())
            rows.append((name, engine, out, s))
        out, s = M.timed(lambda e=e: G.same_generation(e, symmetric_half=True).count())
        rows.append((name, "symmetric half", out, s))
        out, s = M.timed(lambda e=e: B.dataframe_same_generation(e).count())
        rows.append((name, "dataframe_loop", out, s))
    _table("same generation", ["graph", "engine", "pairs", "seconds"], rows)


def _local_share(spark: SparkSession, edges, p: int) -> float:
    """Share of label messages that stay where they are: an edge whose ends have one rank."""
    same = G.symmetric(edges).select((rank_column(["src"], p) == rank_column(["dst"], p)).cast("int").alias("s"))
    return float(same.agg({"s": "avg"}).first()[0])


def wcc(spark: SparkSession, d: str) -> None:
    rows = []
    for name, e in {"part_q49": W.part_next(spark, d, 49), "bip_order_part": W.bip_order_part(spark, d), "doc_copy": W.doc_copy(spark, d)}.items():
        e = e.cache()
        e.count()
        for form, kw in (("labels", {}), ("shortcut", {"shortcut": True})):
            out, s = M.timed(lambda e=e, kw=kw: G.wcc(e, **kw).select("component").distinct().count())
            rows.append((name, form, out, s, ""))
        for p in (1, 2, 4, 8, 16):
            out, s = M.timed(lambda e=e, p=p: G.wcc(e, options=Options(partitions=p)).count())
            rows.append((name, f"labels, {p} partitions", out, s, _local_share(spark, e, p)))
    small = W.part_next(spark, d, 50)
    out, s = M.timed(lambda: B.wcc_stratified(small).select("component").distinct().count())
    rows.append(("part_q50", "all labels first", out, s, ""))
    out, s = M.timed(lambda: G.wcc(small).select("component").distinct().count())
    rows.append(("part_q50", "labels", out, s, ""))
    _table("components", ["graph", "form", "result", "seconds", "local share"], rows)


def iteration(spark: SparkSession, d: str) -> None:
    rows = []
    l, r = (x.cache() for x in W.line_pairs(spark, d))
    l.count(), r.count()
    for prep in ("sorted", "two_pass"):
        for transport in ("direct", "staged"):
            single_iteration(l, r, ExchangeOptions(prep, transport, 8), timed=True)
            it, s = M.timed(lambda p=prep, t=transport: single_iteration(l, r, ExchangeOptions(p, t, 8), timed=True))
            rows.append((prep, transport, s, *[it.phases.seconds[k] for k in ("communication before", "join", "buffer preparation", "communication after", "dedup")]))
    _table("one iteration", ["preparation", "transport", "seconds", "before", "join", "prepare", "after", "dedup"], rows)


def _four():
    return [(p, t) for p in ("sorted", "two_pass") for t in ("direct", "staged")]


def strong(spark: SparkSession, d: str) -> None:
    n, rows = 1_000_000, []
    l, r = (x.cache() for x in from_range(spark, n, n))
    l.count(), r.count()
    for prep, transport in _four():
        runs = {}
        for p in (1, 2, 4, 8, 16, 32):
            _, runs[p] = M.timed(lambda p=p, a=prep, t=transport: M.force(single_iteration(l, r, ExchangeOptions(a, t, p)).tuples))
        rows += [(prep, transport, *x) for x in M.strong_scaling(runs)]
    _table(f"strong scaling, {n} tuples", ["preparation", "transport", "partitions", "seconds", "self-speedup", "efficiency"], rows)


def weak(spark: SparkSession, d: str) -> None:
    rows, base = [], 250_000
    for prep, transport in _four():
        runs = {}
        for p in (1, 2, 4, 8):
            l, r = from_range(spark, base * p, base * p)
            _, runs[p] = M.timed(lambda p=p, l=l, r=r, a=prep, t=transport: M.force(single_iteration(l, r, ExchangeOptions(a, t, p)).tuples))
        rows += [(prep, transport, *x) for x in M.weak_scaling(runs)]
    _table(f"weak scaling, {base} tuples a partition", ["preparation", "transport", "partitions", "seconds", "efficiency"], rows)


def _over_partitions(text: str, goal: str, edges, most: int) -> list[tuple]:
    rows, p = [], 1
    while p <= most:
        for engine, fn in (("staged", B.staged_partitioned), ("direct", B.ENGINES["semi_naive"]), ("message_passing", B.message_passing)):
            out, s = M.timed(lambda fn=fn, p=p: fn(text, {"edge": edges}, Options(partitions=p))[goal].count())
            rows.append((p, engine, out, s))
        p *= 2
    return rows


def closure_scaling(spark: SparkSession, d: str) -> None:
    """Closure over 1 to 32 partitions against the engine of another make."""
    e = W.event_day_chain(spark, d).cache()
    e.count()
    _table("closure of event_day over partitions", ["partitions", "engine", "pairs", "seconds"], _over_partitions(G.CLOSURE["left"], "path", e, 32))


def generation_scaling(spark: SparkSession, d: str) -> None:
    e = W.geo_tree(spark, d).cache()
    e.count()
    _table("same generation of geo over partitions", ["partitions", "engine", "pairs", "seconds"], _over_partitions(G.SAME_GENERATION, "gen", e, 16))


def phases(spark: SparkSession, d: str) -> None:
    rows = []
    e = W.event_day_chain(spark, d).cache()
    for transport in ("staged", "direct"):
        for p in (1, 4, 8):
            r = G.closure_run(e, options=Options(partitions=p, transport=transport, phases=True))
            rows += [(transport, p, k, s) for k, s in r.phases.seconds.items()]
    _table("phases of a closure of event_day", ["transport", "partitions", "phase", "seconds"], rows)


def index(spark: SparkSession, d: str) -> None:
    """Eight probes of one static side: hash tables over a kept index, over one placed anew, and sorted runs."""
    static, probe = from_range(spark, 2_000_000, 500_000)
    static, probe = static.cache(), probe.limit(200_000).cache()
    static.count(), probe.count()
    rows = []
    for name, reuse in (("kept index, hash", True), ("placed anew, hash", False)):
        i = StaticIndex(static, ["k"], 8, reuse)
        _, s = M.timed(lambda i=i: [M.force(i.probe(probe, ["k"])) for _ in range(8)])
        rows.append((name, s))
        i.release()
    _, s = M.timed(lambda: [M.force(merge_join(probe, static, ["k"])) for _ in range(8)])
    rows.append(("sorted runs", s))
    _table("eight probes of 2,000,000 static tuples by 200,000", ["way", "seconds"], rows)


EXPERIMENTS = {"tc": tc, "sg": sg, "wcc": wcc, "iteration": iteration, "strong": strong, "weak": weak, "closure_scaling": closure_scaling, "generation_scaling": generation_scaling, "phases": phases, "index": index}


def main(args: list[str]) -> None:
    spark = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in args[1:] or EXPERIMENTS:
        t0 = time.time()
        EXPERIMENTS[name](spark, args[0])
        print(f"({name}: {time.time() - t0:.0f} s)")


if __name__ == "__main__":
    main(sys.argv[1:])
