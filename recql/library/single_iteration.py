"""One round in isolation: place both sides, join, drop the key, prepare, move, drop repetitions."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..metrics import PhaseTimer, force
from ..operators.dedup import dedup_local, dedup_placed
from ..operators.exchange import ExchangeOptions, Prepared, move, place, place_uniform, prepare_sorted, prepare_two_pass
from ..operators.joins import hash_join
from ..session import LOOP, cut, settings


@dataclass
class Iteration:
    tuples: DataFrame
    phases: PhaseTimer
    prepared: Prepared


def prepare(derived: DataFrame, keys: list[str], options: ExchangeOptions) -> Prepared:
    if options.prep == "sorted":
        return prepare_sorted(derived, keys, options.partitions)
    if options.prep == "two_pass":
        return prepare_two_pass(derived, keys, options.partitions)
    raise ValueError(f"no preparation {options.prep!r}")


def single_iteration(left: DataFrame, right: DataFrame, options: ExchangeOptions | None = None, key: str = "k", out_key: str = "a", local_dedup: bool = False, uniform: bool = False, timed: bool = False) -> Iteration:
    """Distinct (a, b) of the join of (k, a) and (k, b), placed by `out_key`. `timed`
    forces and times each phase; `uniform` deals the inputs out evenly instead of by key."""
    spark = left.sparkSession
    o = ExchangeOptions.of(spark, options)
    t = PhaseTimer()
    keep = cut if timed else (lambda d: d)
    with settings(spark, LOOP):
        with t.phase("communication before"):
            spread = (lambda d: place_uniform(d, o.partitions)) if uniform else (lambda d: place(d, [key], o.partitions))
            l, r = keep(spread(left)), keep(spread(right))
        with t.phase("join"):
            derived = hash_join(l, r, [key]).drop(key)
            derived = keep(dedup_local(derived) if local_dedup else derived)
        with t.phase("buffer preparation"):
            prepared = prepare(derived, [out_key], o)
            prepared = Prepared(cut(prepared.data), o.partitions)  # ranks by physical partition must not change between passes
        with t.phase("communication after"):
            moved = keep(move(prepared, o.transport, derived.columns))
        with t.phase("dedup"):
            out = cut(dedup_placed(moved)) if timed else dedup_placed(moved)
            if timed:
                force(out)
    return Iteration(out, t, prepared)


def from_range(spark, n: int, keys: int) -> tuple[DataFrame, DataFrame]:
    """Synthetic sides of about `n` tuples each."""
    from ..sources.relations import generate_edges

    e = generate_edges(spark, n, keys)
    return e.select(F.col("src").alias("k"), F.col("dst").alias("a")), e.select(F.col("dst").alias("k"), F.col("src").alias("b"))
