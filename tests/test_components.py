"""Components by rounds and by the bounded last step, against union-find."""

import random

import pytest

from recql import components as C
from recql.functions.registered import components_local


@pytest.mark.parametrize("held", [500_000, 10])
@pytest.mark.parametrize("shape", ["random", "chain", "hub", "none"])
def test_against_union_find(spark, monkeypatch, held, shape):
    monkeypatch.setattr(C, "HELD", held)
    r = random.Random(4)
    edges = {"random": [(r.randrange(200), r.randrange(200)) for _ in range(120)], "chain": [(i * 7 % 101, (i + 1) * 7 % 101) for i in range(100)], "hub": [(50, i) for i in range(100)], "none": []}[shape]
    edges = [(a, b) for a, b in edges if a != b]
    df = spark.createDataFrame([*edges, (1, None), (3, 3)], "x long, y long").repartition(3)
    got = {n: c for n, c in C.components(df, "x", "y").collect()}
    assert got == components_local(edges)


def long_orders(spark, path):
    """Lines of two orders: a chain of 40 parts and one of 5."""
    lines = [(1, k, 100 + k, 1, 50.0) for k in range(40)] + [(2, k, 500 + k, 1, 50.0) for k in range(5)]
    spark.createDataFrame(lines, "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long, l_quantity double").write.parquet(f"{path}/lineitem.parquet")
    return str(path)


def jobs_of(spark, path, name, want):
    """The jobs that a query takes to give `want` over the lines of `long_orders`."""
    from recql.catalogue import QUERIES

    where, sc = long_orders(spark, path), spark.sparkContext
    sc.setJobGroup(f"{path}", name)
    try:
        assert sorted(map(tuple, QUERIES[name](spark, where).collect())) == want
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    return len(sc.statusTracker().getJobIdsForGroup(f"{path}"))


def test_histogram_goes_by_one_task(spark, tmp_path):
    """Few edges take no rounds, no table but the edges', and no join with the nodes."""
    assert jobs_of(spark, tmp_path, "component_histogram", [(5, 1), (40, 1)]) <= 8


def test_sizes_go_by_one_task(spark, tmp_path):
    assert jobs_of(spark, tmp_path, "component_sizes", [(100, 40), (500, 5)]) <= 8


@pytest.mark.parametrize("name, want", [("component_topk", [(100, 40), (500, 5)]), ("component_histogram", [(5, 1), (40, 1)]), ("component_sizes", [(100, 40), (500, 5)])])
def test_long_chains_in_few_jobs(spark, tmp_path, name, want):
    """The number of jobs does not follow the longest way of a label."""
    from recql.catalogue import QUERIES

    where, sc = long_orders(spark, tmp_path), spark.sparkContext
    sc.setJobGroup(f"{tmp_path}", name)
    try:
        assert sorted(map(tuple, QUERIES[name](spark, where).collect())) == want
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    assert len(sc.statusTracker().getJobIdsForGroup(f"{tmp_path}")) <= 30


def test_shortcut_reads_the_edges_once(spark):
    """An edge relation may be a window over a large table: it is not made again for each use."""
    from recql.library import graphs as G

    read = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            read.add(b.num_rows)
            yield b

    chain = spark.createDataFrame([(i, i + 1) for i in range(6)], "src long, dst long")
    assert sorted(map(tuple, G.wcc(chain.mapInArrow(counted, "src long, dst long"), shortcut=True).collect())) == [(i, 0) for i in range(7)]
    assert read.value == 6


@pytest.mark.parametrize("held", [500, 0])
def test_loops_and_nulls_are_ends(spark, monkeypatch, held):
    """By one task and by rounds: a null is a component of its own and links nothing."""
    monkeypatch.setattr(C, "HELD", held or 2)
    edges = [(4, 3), (3, 9), (7, 7), (None, 5), (6, None), (2**60 + 1, 2**60), (2**60 + 1, 2**60), (None, None)]
    df = spark.createDataFrame(edges, "src long, dst long")
    want = [(3, 3), (4, 3), (5, 5), (6, 6), (7, 7), (9, 3), (None, None), (2**60, 2**60), (2**60 + 1, 2**60)]
    got = C.of_all_ends(df).collect()
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)


def test_rounds_shrink_the_graph(spark, monkeypatch):
    """All rounds together read a few times the first one's edges, along a sorted chain too whose edges lie in many tasks."""
    from recql.session import settings
    from recql.storage import materialise

    seen = []

    def counted(df, name="t"):
        out = materialise(df, name)
        seen.extend([out.count()] if name == "edges" else [])
        return out

    monkeypatch.setattr(C, "materialise", counted)
    monkeypatch.setattr(C, "HELD", 100)
    n, least = 1000, 10**15
    with settings(spark, {"spark.sql.adaptive.coalescePartitions.enabled": "false", "spark.sql.shuffle.partitions": "24"}):
        got = C.components(spark.range(n - 1).selectExpr(f"id + {least} as x", f"id + {least} + 1 as y").repartition(32), "x", "y")
        assert {tuple(r) for r in got.collect()} == {(least + i, least) for i in range(n)}
    assert sum(seen) <= 5 * n
