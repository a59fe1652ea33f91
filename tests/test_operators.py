"""Placement, exchange layouts, salted and time joins, sources, functions, measures."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from recql import metrics as M
from recql.functions import registered as U
from recql.functions.columns import MIX, cosine, radix_mix, radix_rank
from recql.library.single_iteration import from_range, single_iteration
from recql.operators import exchange as X
from recql.operators import joins as J
from recql.sources import relations as S


def pairs(df):
    return sorted(map(tuple, df.collect()))


def test_radix_mix_is_plain_arithmetic(spark):
    keys = [0, 1, -1, 65535, 65536, 2**40 + 7, -(2**62)]
    got = dict(pairs(spark.createDataFrame([(k,) for k in keys], "k long").select("k", radix_mix(F.col("k")))))
    assert got == {k: (k % 2**32) * MIX % 2**32 for k in keys}


def test_placement_example_on_two_ranks(spark):
    lookup = {2: 0, 1: 1, 4: 1, 3: 0, 5: 1, 6: 0}  # fixed values, like the edges and what lies on each rank
    table = F.create_map(*[F.lit(x) for kv in lookup.items() for x in kv])
    by = lambda cols, p: table[cols[0]]
    e = spark.createDataFrame([(1, 2), (2, 3), (2, 4), (4, 5), (4, 6)], "src int, dst int")
    ranked = e.select("src", "dst", X.rank_column(["src"], 2, by).alias("r"))
    assert sorted((r["src"], r["dst"]) for r in ranked.where("r = 0").collect()) == [(2, 3), (2, 4)]
    new = e.select(F.col("src").alias("x"), F.col("dst").alias("m")).join(e.select(F.col("src").alias("m"), F.col("dst").alias("y")), "m")
    prep = X.prepare_sorted(new, ["y"], 2, origin=X.rank_column(["m"], 2, by), hash_fn=by)
    per_rank = {r: sorted((a, b) for a, b, q in prep.data.select("x", "y", "map_rank").collect() if q == r) for r in (0, 1)}
    assert per_rank == {0: [(1, 3), (1, 4)], 1: [(2, 5), (2, 6)]}
    assert pairs(prep.send) == [(0, 0, 1, 0), (0, 1, 1, 1), (1, 0, 1, 0), (1, 1, 1, 1)]


def test_layouts_are_consistent(spark):
    df = spark.range(500).select((F.col("id") % 37).alias("k"), F.col("id").alias("v"))
    origin = radix_rank(F.col("v"), 5)
    a, b = X.prepare_sorted(df, ["k"], 5, origin), X.prepare_two_pass(df, ["k"], 5, origin)
    assert pairs(a.send) == pairs(b.send)
    assert sorted((d, m, n) for m, d, n, _ in pairs(a.send)) == [(d, m, n) for d, m, n, _ in pairs(a.recv)]
    for m in range(5):  # positions of an origin's buffer are a permutation, in order of destination
        rows = sorted((r["position"], r["dest_rank"]) for r in b.data.where(f"map_rank = {m}").collect())
        assert [p for p, _ in rows] == list(range(len(rows))) and [d for _, d in rows] == sorted(d for _, d in rows)
    assert a.local_fraction().first()["tuples"] == 500
    assert sum(r["n"] for r in a.balance().collect()) == 500


@pytest.mark.parametrize("prep", ["sorted", "two_pass"])
@pytest.mark.parametrize("transport", ["direct", "staged"])
def test_single_iteration(spark, prep, transport):
    l, r = from_range(spark, 2000, 100)
    want = pairs(l.join(r, "k").select("a", "b").distinct())
    it = single_iteration(l, r, X.ExchangeOptions(prep, transport, 4), timed=True)
    assert pairs(it.tuples) == want
    assert set(it.phases.seconds) == {"communication before", "join", "buffer preparation", "communication after", "dedup"}


def test_uniform_placement_and_options(spark):
    l, r = from_range(spark, 500, 50)
    assert pairs(single_iteration(l, r, X.ExchangeOptions(partitions=3), uniform=True, local_dedup=True).tuples) == pairs(l.join(r, "k").select("a", "b").distinct())
    spark.conf.set("recql.exchange.transport", "staged")
    assert X.ExchangeOptions.of(spark).transport == "staged"
    spark.conf.unset("recql.exchange.transport")
    moved = X.move(X.prepare_sorted(l, ["k"], 3))
    at = moved.withColumn("p", F.spark_partition_id()).withColumn("r", radix_rank(F.col("k"), 3))
    assert at.where("p <> r").count() == 0


def test_hub_with_sub_buckets(spark):
    hub = spark.createDataFrame([(0, i) for i in range(1, 3001)] + [(i, 0) for i in range(1, 50)], "k long, v long")
    other = spark.createDataFrame([(0, 7), (0, 8), (3, 9)], "k long, w long")
    heavy = J.heavy_keys(hub, "k", 1000, 500)
    assert heavy == {0: 6}
    salted = J.salted_join(hub, other, "k", heavy)
    assert salted.exceptAll(hub.join(other, "k")).isEmpty() and salted.count() == hub.join(other, "k").count()
    spread = X.place(hub, ["k"], 8, sub_buckets=heavy).where("k = 0").withColumn("p", F.spark_partition_id())
    assert spread.select("p").distinct().count() > 1


def test_time_and_range_joins(spark):
    t = lambda m: dt.datetime(2024, 1, 1, 0, m)
    left = spark.createDataFrame([(1, t(5), 10), (1, t(1), 11), (2, t(9), 12)], "u int, ts timestamp, i int")
    right = spark.createDataFrame([(1, t(2), 20), (1, t(5), 21), (1, t(5), 22), (2, t(10), 23)], "u int, ts timestamp, j int")
    got = J.asof(left, right.withColumn("o", F.col("j")), ["u"], "ts", ["j"], ["o"]).select("i", "j")
    assert sorted(map(tuple, got.collect())) == [(10, 22), (11, None), (12, None)]
    near = J.interval_join(left.withColumnRenamed("ts", "l"), right.withColumnRenamed("ts", "r"), ["u"], "l", "r", 120).select("i", "j")
    assert pairs(near) == [(10, 21), (10, 22), (11, 20), (12, 23)]
    pts = spark.createDataFrame([(1.0,), (4.0,), (7.5,)], "v double")
    bands = spark.createDataFrame([(0.5, 4.0, "a"), (7.5, 30.0, "b")], "lo double, hi double, n string")
    assert pairs(J.range_join(pts, bands, "v", "lo", "hi", 2.0).select("v", "n")) == [(1.0, "a"), (4.0, "a"), (7.5, "b")]
    with pytest.raises(J.BudgetError):
        J.theta_join(pts, bands, F.col("v") < F.col("lo"), 3)


def test_files(spark, tmp_path):
    e = spark.createDataFrame([(1, 2), (3, 4)], "src long, dst long")
    S.write_relation(e, f"{tmp_path}/edges", "edges")
    (tmp_path / "edges" / "part-x.csv").write_text("# a comment\n5\t6\n")
    assert pairs(S.read_edge_list(spark, f"{tmp_path}/edges")) == [(1, 2), (3, 4), (5, 6)]
    (tmp_path / "g.mtx").write_text("%%MatrixMarket matrix coordinate pattern general\n% note\n3 3 2\n1 2\n3 1\n")
    assert pairs(S.read_matrix_market(spark, f"{tmp_path}/g.mtx")) == [(1, 2), (3, 1)]
    for fmt in ("parquet", "orc", "json", "csv"):
        S.write_relation(e, f"{tmp_path}/{fmt}", fmt, partitions=2)
        assert pairs(S.read_relation(spark, f"{tmp_path}/{fmt}", fmt, "src long, dst long")) == [(1, 2), (3, 4)]
    S.write_relation(e, "v_edges", "view")
    S.write_relation(e, "", "noop")
    assert spark.table("v_edges").count() == 2
    path = X.write_by_rank(e.withColumn("dest_rank", F.lit(1)), f"{tmp_path}/staged")
    assert X.read_by_rank(spark, path, 2).withColumn("p", F.spark_partition_id()).where("p <> 1").isEmpty()


def test_id_dictionary(spark):
    df = spark.createDataFrame([("a", "b"), ("b", None)], "x string, y string")
    coded, d = S.encode_ids(df, ["x", "y"])
    assert S.decode_ids(coded, d, ["x", "y"]).select("x", "y").exceptAll(df).isEmpty()


def test_user_functions(spark):
    part = U.register_partitioner("mod3", lambda s, p: s % p)
    assert pairs(spark.range(6).select("id", X.rank_column(["id"], 3, part).alias("r"))) == [(i, i % 3) for i in range(6)]
    assert U.partitioner("mod3") is part
    U.register_lattice("greatest", max, lambda a, b: a <= b)
    df = spark.createDataFrame([(1, 2.0), (1, 5.0), (2, 1.0)], "k long, v double")
    assert pairs(U.lattice_aggregate(df, ["k"], "v", "greatest")) == [(1, 5.0), (2, 1.0)]
    with pytest.raises(ValueError, match="lattice"):
        U.register_lattice("plus", lambda a, b: a + b, lambda a, b: a <= b)
    U.closure_of(spark, spark.createDataFrame([(1, 2), (2, 3)], "src long, dst long"))
    assert sorted(r[0] for r in spark.sql("select * from closure_of(1)").collect()) == [2, 3]
    v = spark.createDataFrame([([1.0, 0.0], [1.0, 1.0]), ([0.0, 0.0], [1.0, 1.0])], "a array<double>, b array<double>")
    got = [r[0] for r in v.select(cosine(F.col("a"), F.col("b"))).collect()]
    assert abs(got[0] - 0.5**0.5) < 1e-12 and got[1] is None


def test_scaling_measures():
    assert M.speedup(6.0, 3.0) == 2.0
    assert M.strong_scaling({1: 8.0, 4: 2.0}) == [(1, 8.0, 1.0, 1.0), (4, 2.0, 4.0, 1.0)]
    assert M.weak_scaling({1: 2.0, 8: 4.0}) == [(1, 2.0, 1.0), (8, 4.0, 0.5)]


def test_scratch_is_cleaned(spark):
    from recql.storage import clean, materialise

    df = materialise(spark.range(3).toDF("x"), "gone")
    path = df.inputFiles()[0].removeprefix("file://")
    assert df.count() == 3
    clean(spark)
    import os

    assert not os.path.exists(path)


def test_scatter_prepares_without_shuffle_or_sort(spark):
    """Positions are a permutation by destination, and say where a tuple goes."""
    df = spark.range(5000, numPartitions=3).select((F.col("id") * 7 % 61).alias("k"), F.concat(F.lit("v"), F.col("id").cast("string")).alias("v"))
    p = X.prepare_two_pass(df, ["k"], 6)
    plan = p.data._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Sort" not in plan and "Window" not in plan
    rows = p.data.collect()
    assert {(r["k"], r["v"]) for r in rows} == {(r["k"], r["v"]) for r in df.collect()} and len(rows) == 5000
    want = {r["v"]: r["d"] for r in df.select("v", X.rank_column(["k"], 6).alias("d")).collect()}
    by = {}
    for r in rows:
        by.setdefault(r["map_rank"], []).append(r)
    assert len(by) == 3
    for own in by.values():
        own.sort(key=lambda r: r["position"])
        assert [r["position"] for r in own] == list(range(len(own)))
        assert [r["dest_rank"] for r in own] == sorted(r["dest_rank"] for r in own) == [want[r["v"]] for r in own]
    moved = X.move(p).withColumn("at", F.spark_partition_id()).collect()
    assert len(moved) == 5000 and all(r["at"] == want[r["v"]] for r in moved)


def test_scatter_in_small_steps(spark, monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(X, "SCATTERED", 7)
    dest = [3, 0, 2, 2, 1, 0, 3, 3, 0, 1, 2, 0, 0, 3, 1, 1, 2, 0, 3, 2]
    batch = pa.RecordBatch.from_arrays([pa.array(range(20), pa.int64()), pa.array([5] * 20, pa.int32()), pa.array(dest, pa.int32())], names=["v", "map_rank", "dest_rank"])
    out = pa.Table.from_batches(X._scatter(4, True)(iter([batch.slice(0, 9), batch.slice(9)])))
    assert out["v"].to_pylist() == sorted(range(20), key=lambda i: (dest[i], i)) and out["position"].to_pylist() == list(range(20))
    assert out["dest_rank"].to_pylist() == sorted(dest)


def test_exchange_options_of_the_session(spark):
    df = spark.range(100).select((F.col("id") % 9).alias("k"), F.col("id").alias("v"))
    spark.conf.set("recql.exchange.prep", "two_pass")
    spark.conf.set("recql.exchange.transport", "staged")
    try:
        assert X.ExchangeOptions.of(spark) == X.ExchangeOptions("two_pass", "staged", 4)
        assert X.ExchangeOptions.of(spark, X.ExchangeOptions(transport="direct", partitions=3)) == X.ExchangeOptions("two_pass", "direct", 3)
        moved = X.exchange(df, ["k"])
        plan = moved._jdf.queryExecution().executedPlan().toString()
        assert "Scan parquet" in plan and sorted(map(tuple, moved.collect())) == sorted(map(tuple, df.collect()))
    finally:
        spark.conf.unset("recql.exchange.prep")
        spark.conf.unset("recql.exchange.transport")
    plan = X.exchange(df, ["k"], X.ExchangeOptions("two_pass"))._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and plan.count("Exchange") == 1
    with pytest.raises(ValueError):
        X.ExchangeOptions.of(spark, X.ExchangeOptions("none"))


def test_heavy_keys_of_an_index_are_dealt_out(spark):
    static = spark.range(4000).select(F.when(F.col("id") < 3000, 1).otherwise(F.col("id") % 50).cast("long").alias("k"), F.col("id").alias("w"))
    delta = spark.range(60).select((F.col("id") % 4).alias("k"), F.col("id").alias("x"))
    plain = J.StaticIndex(static, ["k"], 8)
    index = J.SkewedIndex(J.StaticIndex(static, ["k"], 8), 500)
    assert index.heavy.count() == 1 and index.dealt.groupBy("_salt").count().count() == 13
    want, got = plain.probe(delta, ["k"]), index.probe(delta, ["k"])
    assert sorted(map(tuple, got.select("k", "x", "w").collect())) == sorted(map(tuple, want.select("k", "x", "w").collect()))
    most = lambda df: df.groupBy(F.spark_partition_id().alias("p")).count().agg(F.max("count")).first()[0]
    assert most(want) > 0.9 * want.count() and most(got) < 0.5 * got.count()
    assert J.SkewedIndex(J.StaticIndex(static, ["k"], 8), 10_000).heavy is None
    index.release(), plain.release()
