"""Worked examples, invariants of the rounds, edge cases, plans and restart."""

import itertools

import pytest
from pyspark.sql import functions as F

from recql import baselines as B
from recql.lang.analysis import ProgramError
from recql.library import graphs as G
from recql.metrics import count_exchanges, set_equal
from recql.operators.dedup import dedup, dedup_placed, difference
from recql.operators.joins import StaticIndex
from recql.plans.fixpoint import DivergenceError, Options, run
from recql.session import LOOP, cut, settings

#: A small worked example and the rounds it takes.
EXAMPLE = [(1, 2), (2, 3), (2, 4), (4, 5), (4, 6)]


def edges(spark, rows):
    return spark.createDataFrame(rows, "src long, dst long")


def pairs(df):
    return sorted(map(tuple, df.collect()))


def closure_of(rows):
    out = set(rows)
    while more := {(a, d) for a, b in out for c, d in rows if b == c} - out:
        out |= more
    return sorted(out)


def test_closure_example_round_by_round(spark):
    r = G.closure_run(edges(spark, EXAMPLE), options=Options(detail=True))
    assert [x["delta"] for x in r.rounds] == [5, 4, 2, 0] and r.rounds[-1]["full"] == 11
    assert pairs(r["path"]) == closure_of(EXAMPLE)
    assert sum(x["delta"] for x in r.rounds) == r["path"].count() == r["path"].distinct().count()
    assert r.rounds_table(spark).count() == 4


def test_same_generation_example(spark):
    assert pairs(G.same_generation(edges(spark, EXAMPLE))) == [(3, 4), (4, 3), (5, 6), (6, 5)]
    assert pairs(G.same_generation(edges(spark, EXAMPLE), symmetric_half=True)) == [(3, 4), (4, 3), (5, 6), (6, 5)]


def test_components_example(spark):
    r = run("label(n, min(z)) :- seed(n, z). " + G.COMPONENTS, {"edge": edges(spark, [(1, 2), (2, 3), (4, 5), (5, 6)]), "seed": edges(spark, [(i, i) for i in range(1, 7)])})
    assert pairs(r["label"]) == [(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (6, 4)]
    assert [x["delta"] for x in r.rounds] == [6, 4, 2, 0]


def test_direction_matters(spark):
    e = edges(spark, [(3, 1), (3, 2)])
    assert pairs(G.wcc(e)) == [(1, 1), (2, 1), (3, 1)]
    assert pairs(G.min_label_directed(e)) == [(1, 1), (2, 2), (3, 3)]
    assert pairs(G.wcc(e, shortcut=True)) == pairs(G.wcc(e))


CASES = {"empty": [], "one": [(1, 2)], "loop": [(1, 1)], "repeated": [(1, 2), (1, 2)], "cycle": [(1, 2), (2, 3), (3, 1)], "negative": [(-5, 2), (2, -7)], "apart": [(1, 2), (8, 9)]}


@pytest.mark.parametrize("name", CASES)
def test_edge_cases(spark, name):
    rows = CASES[name]
    assert pairs(G.transitive_closure(edges(spark, rows))) == closure_of(rows)
    from recql.functions.registered import components_local

    assert dict(pairs(G.wcc(edges(spark, rows)))) == components_local(rows)


GRAPH = [(i, (i * 7 + k) % 23) for i, k in itertools.product(range(0, 20, 2), (1, 5))]
VARIANTS = {
    "naive": Options(strategy="naive"), "sort": Options(diff="sort", keep_sorted=True), "tagged": Options(diff="tagged"), "one partition": Options(partitions=1), "seven": Options(partitions=7), "staged": Options(transport="staged"),
    "broadcast": Options(static="broadcast", place="uniform"), "rebuilt": Options(static="rebuild"), "no dedup": Options(local_dedup=False), "small deltas": Options(broadcast_delta=1000), "compact": Options(compact_every=1), "early": Options(distinct_early=True),
}


@pytest.mark.parametrize("name", VARIANTS)
def test_variants_agree(spark, name):
    assert pairs(G.transitive_closure(edges(spark, GRAPH), options=VARIANTS[name])) == closure_of(GRAPH)


def test_forms_agree(spark):
    e = edges(spark, GRAPH)
    want = closure_of(GRAPH)
    assert pairs(G.transitive_closure(e, "right")) == pairs(G.transitive_closure(e, "squaring")) == want
    assert pairs(B.dataframe_loop(e)) == want
    assert pairs(B.join_then_dedup(edges(spark, EXAMPLE))[0]) == closure_of(EXAMPLE)
    assert B.join_then_dedup(edges(spark, [(1, 2), (2, 1)]), max_hops=10) == (None, "OOM")


def test_long_chain_in_few_rounds(spark):
    rows = [(i, i + 1) for i in range(150)]
    r = G.closure_run(edges(spark, rows), "squaring")
    assert r["path"].count() == 150 * 151 // 2 and len(r.rounds) <= 10
    assert G.wcc(edges(spark, rows), shortcut=True).select("component").distinct().count() == 1


def test_maximum_on_a_cycle_diverges(spark):
    with pytest.raises(DivergenceError):
        G.longest_path(edges(spark, [(1, 2), (2, 1)]), bound=6)


def test_row_budget_and_bad_facts(spark):
    assert G.closure_run(edges(spark, GRAPH), options=Options(row_budget=25)).status == "OOM"
    with pytest.raises(ProgramError, match="null"):
        G.transitive_closure(edges(spark, [(1, None)]))
    with pytest.raises(ProgramError, match="no type"):
        run("a(x) :- b(x).", {"b": spark.createDataFrame([([1],)], "x array<int>")})


def test_strings_constants_negation_mutual(spark):
    link = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "c")], "s string, t string")
    r = run('odd(x, y) :- link(x, y). odd(x, z) :- even(x, y), link(y, z). even(x, z) :- odd(x, y), link(y, z). self(x) :- link(x, x). from_a(y) :- odd("a", y). rest(x) :- link(x, _), !self(x). n(count(x)) :- link(x, _).', {"link": link})
    assert pairs(r["self"]) == [("c",)] and pairs(r["from_a"]) == [("b",), ("c",)] and pairs(r["rest"]) == [("a",), ("b",)] and pairs(r["n"]) == [(3,)]
    r.register("t_")
    assert spark.sql("select count(*) from t_odd").first()[0] == r["odd"].count()


def test_aggregates(spark):
    w = spark.createDataFrame([(1, 2, 5), (1, 3, 1), (3, 2, 1), (2, 4, 2), (4, 1, 1)], "src long, dst long, w long")
    assert pairs(G.sssp(w, 1)) == [(1, 0), (2, 2), (3, 1), (4, 4)]
    assert pairs(G.sssp(w, 1, max_hops=1)) == [(1, 0), (2, 5), (3, 1)]
    e = edges(spark, EXAMPLE)
    assert pairs(G.descendant_count(e)) == [(1, 5), (2, 4), (4, 2)]
    assert pairs(G.subtree_sum(e, edges(spark, [(3, 10), (5, 1), (6, 2)]))) == [(1, 13), (2, 13), (3, 10), (4, 3), (5, 1), (6, 2)]
    assert pairs(G.longest_path(e)) == [(2, 1), (3, 2), (4, 2), (5, 3), (6, 3)]
    assert abs(G.pagerank(e, iterations=5).agg(F.sum("rank")).first()[0] - 1) < 1e-12
    assert pairs(G.reachable(e, [4])) == [(4, 5), (4, 6)] and pairs(G.reachable(e, [1], 2)) == [(1, 2, 1), (1, 3, 2), (1, 4, 2)]


def test_triangles(spark):
    rows = [(1, 2), (2, 3), (3, 1), (3, 4), (4, 1), (5, 5), (2, 1)]
    want = [(1, 2, 3), (1, 3, 4)]
    assert pairs(G.triangles(edges(spark, rows))) == pairs(G.triangles(edges(spark, rows), "binary")) == want


def test_restart(spark, tmp_path):
    chain = edges(spark, [(i, i + 1) for i in range(8)])
    o = Options(checkpoint_dir=f"file://{tmp_path}/c", checkpoint_every=1)
    first = run(G.CLOSURE["left"], {"edge": chain}, Options(checkpoint_dir=o.checkpoint_dir, stop_after=4))
    assert first.status == "stopped"
    again = run(G.CLOSURE["left"], {"edge": chain}, o, resume=True)
    assert again.rounds[0]["round"] == 5 and again["path"].count() == 36
    low = {"edge": edges(spark, [(1, 2), (2, 3), (3, 4), (4, 5)]), "seed": edges(spark, [(i, i) for i in range(1, 6)])}
    text = "label(n, min(z)) :- seed(n, z). " + G.COMPONENTS
    run(text, low, Options(checkpoint_dir=o.checkpoint_dir, stop_after=3))
    assert pairs(run(text, low, o, resume=True)["label"]) == [(i, 1) for i in range(1, 6)]


def test_one_exchange_a_round(spark):
    with settings(spark, LOOP):
        index = StaticIndex(edges(spark, GRAPH).toDF("m", "dst"), ["m"], 4)
        full = cut(edges(spark, GRAPH).distinct().repartition(4, "dst"))
        new = index.probe(full.withColumnRenamed("dst", "m"), ["m"]).select("src", "dst")
        assert count_exchanges(new) == 0
        delta = difference(dedup_placed(new.repartition(4, "dst")), full)
        assert count_exchanges(delta) == 1
        low = cut(full.groupBy("dst").agg(F.min("src").alias("v")))
        step = index.probe(low.withColumnRenamed("dst", "m"), ["m"]).groupBy("dst").agg(F.min("v").alias("v"))
        assert count_exchanges(step.join(low.select("dst", F.col("v").alias("o")).hint("shuffle_hash"), "dst", "left")) == 1
        index.release()
    assert spark.conf.get("spark.sql.adaptive.enabled") == "true"


def test_parallel_components(spark):
    text = "a(x, y) :- e(x, y). a(x, z) :- a(x, y), e(y, z). b(x, y) :- f(x, y). b(x, z) :- b(x, y), f(y, z)."
    r = run(text, {"e": edges(spark, EXAMPLE), "f": edges(spark, [(7, 8), (8, 9)])}, Options(parallel_components=True))
    assert pairs(r["a"]) == closure_of(EXAMPLE) and pairs(r["b"]) == [(7, 8), (7, 9), (8, 9)]


def test_set_operators(spark):
    e = edges(spark, [(1, 2), (1, 2), (3, 4)])
    assert set_equal(dedup(e, "sort"), dedup(e, "hash")) and dedup(e, "sort").count() == 2
    for how in ("sort", "hash", "tagged"):
        assert pairs(difference(dedup(e), edges(spark, [(3, 4)]), how)) == [(1, 2)]


def test_loops_that_are_not_whole_raise(spark):
    from recql import baselines, catalogue

    chain = spark.createDataFrame([(i, i + 1) for i in range(6)], "src long, dst long")
    assert baselines.dataframe_loop(chain).count() == 21
    with pytest.raises(RuntimeError):
        baselines.dataframe_loop(chain, max_rounds=2)
    with pytest.raises(RuntimeError):
        catalogue._whole(baselines.join_then_dedup(chain, max_hops=2))


def test_rows_written_grow_with_the_logarithm_of_the_rounds(spark):
    """A chain of equal deltas: each tuple is rewritten a few times, not once in four rounds."""
    n, rounds = 40, 20
    chains = edges(spark, [(1000 * i + k, 1000 * i + k + 1) for i in range(n) for k in range(rounds)])
    src = chains.where("src % 1000 = 0").select(F.col("src").alias("s")).distinct()
    r = run("path(x, y) :- start(x), edge(x, y). path(x, z) :- path(x, y), edge(y, z).", {"edge": chains, "start": src})
    full = n * rounds
    assert r["path"].count() == full
    assert r.written["path"] <= full * 4  # all of it in every round would be 10 times


def test_labels_are_not_rewritten_each_round(spark):
    chain = edges(spark, [(i, i + 1) for i in range(12)] + [(1000 + i, 2000 + i) for i in range(400)])
    r = run("both(x, y) :- edge(x, y). both(x, y) :- edge(y, x). label(n, min(n)) :- both(n, _). label(y, min(z)) :- label(x, z), both(x, y).", {"edge": chain})
    assert r["label"].count() == 813 and r["label"].where("c0 < 100 and c1 <> 0").count() == 0
    improved = sum(x["delta"] for x in r.rounds)
    assert r.written["label"] <= 3 * improved  # 12 rounds of 813 labels would be 9,756
    assert all(x["full"] == 813 for x in r.rounds)


def test_restart_writes_parts_once(spark, tmp_path):
    chain = edges(spark, [(i, i + 1) for i in range(12)])
    o = Options(checkpoint_dir=f"file://{tmp_path}/c")
    part = run(G.CLOSURE["left"], {"edge": chain}, Options(checkpoint_dir=o.checkpoint_dir, stop_after=7))
    assert part.status == "stopped" and part.written["saved"] <= 3 * part["path"].count()
    again = run(G.CLOSURE["left"], {"edge": chain}, o, resume=True)
    assert again.rounds[0]["round"] == 8 and again["path"].count() == 78 == again["path"].distinct().count()


def test_two_pass_in_the_loop(spark):
    want = closure_of(GRAPH)
    assert pairs(G.transitive_closure(edges(spark, GRAPH), options=Options(prep="two_pass"))) == want
    spark.conf.set("recql.exchange.transport", "staged")
    spark.conf.set("recql.exchange.prep", "two_pass")
    try:
        seen = []
        from recql.plans import fixpoint

        kept, fixpoint.exchange = fixpoint.exchange, lambda df, keys, x: seen.append(x) or kept(df, keys, x)
        assert pairs(G.transitive_closure(edges(spark, GRAPH))) == want
        assert {(x.prep, x.transport) for x in seen} == {("two_pass", "staged")}
    finally:
        fixpoint.exchange = kept
        spark.conf.unset("recql.exchange.transport")
        spark.conf.unset("recql.exchange.prep")


def test_hub_in_the_loop(spark):
    """Many nodes before and behind one hub, which is dealt over several tasks."""
    rows = [(i, 0) for i in range(1, 40)] + [(0, 100 + i) for i in range(60)] + [(100, 200), (200, 201)]
    e = edges(spark, rows)
    assert pairs(G.transitive_closure(e, options=Options(heavy_rows=20))) == closure_of(rows)
    assert pairs(G.same_generation(e, options=Options(heavy_rows=20))) == pairs(G.same_generation(e))


def test_estimated_sizes_stay_bounded(spark):
    """Checkpoints of checkpoints joined again and again: the estimate of the driver must not grow, the placement must stay."""
    with settings(spark, LOOP):
        a = cut(spark.range(20).withColumnRenamed("id", "k").withColumn("v", F.col("k")).repartition(4, "k"))
        for _ in range(6):
            best = a
            for _ in range(3):
                best = best.join(a.select("k", F.col("v").alias("_old")).hint("shuffle_hash"), "k", "left").where("_old <= v").drop("_old")
            a = cut(best)
        assert a._jdf.queryExecution().logical().stats().sizeInBytes() < 2**63
        assert count_exchanges(a.join(a.select("k", F.col("v").alias("w")).hint("shuffle_hash"), "k")) == 0
        assert pairs(a) == [(i, i) for i in range(20)]


def test_labels_read_the_edges_once(spark):
    """An edge relation may be a window over a large table: it is not made again for the seed, the index and the checks."""
    read = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            read.add(b.num_rows)
            yield b

    chain = [(i, i + 1) for i in range(6)]
    assert pairs(G.wcc(edges(spark, chain).mapInArrow(counted, "src long, dst long"))) == [(i, 0) for i in range(7)]
    assert read.value == len(chain)


@pytest.mark.parametrize("fn, want", [("min", [(1, 0), (2, 3), (3, 7)]), ("max", [(1, 9), (2, 3), (3, 8)])])
def test_improvements_against_all_parts(spark, fn, want):
    """A candidate goes on only if it is better than the best of all parts; each key counts once."""
    from recql.plans.fixpoint import AggState

    with settings(spark, LOOP):
        s = AggState(["k"], "v", fn, Options())
        news = [s.absorb(spark.createDataFrame(rows, "k long, v long")) for rows in ([(1, 5), (2, 3)], [(1, 0 if fn == "min" else 9), (3, 8)], [(1, 4), (1, 6), (3, 7), (2, 3)])]
        assert news == ([2, 2, 1] if fn == "min" else [2, 2, 0])
        assert s.rows == 3 and pairs(s.full()) == [(k, 8 if (k, fn) == (3, "max") else v) for k, v in want]


def test_estimate_of_a_program_result(spark):
    """A program as written by a user, with labels that travel far: what it leaves is of no endless estimate."""
    rows = [(i, i + 1) for i in range(12)]
    text = "both(x, y) :- edge(x, y). both(x, y) :- edge(y, x). label(n, min(n)) :- both(n, _). label(y, min(z)) :- label(x, z), both(x, y)."
    label = run(text, {"edge": edges(spark, rows)})["label"]
    assert pairs(label) == [(i, 0) for i in range(13)]
    assert label._jdf.queryExecution().optimizedPlan().stats().sizeInBytes() < 2**63
