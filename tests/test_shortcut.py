"""Recursive min and max by components: the same rows as by rounds, and only where the rules allow it."""

import pytest

from recql.catalogue import QUERIES
from recql.plans.fixpoint import Options, compile_program, run
from recql.plans.shortcut import passed_over

from .test_components import long_orders

BOTH = "both(x, y) :- edge(x, y). both(x, y) :- edge(y, x). "
LABELS = BOTH + "label(n, min(n)) :- both(n, _). label(y, min(z)) :- label(x, z), both(x, y)."
FROM = BOTH + "best(max(v), n) :- start(n, v). best(max(z), y) :- both(y, x), best(z, x)."


def pairs(df):
    return sorted(map(tuple, df.collect()))


def test_program_in_few_jobs(spark, tmp_path):
    """The number of jobs does not follow the longest way of a label."""
    where, sc = long_orders(spark, tmp_path), spark.sparkContext
    sc.setJobGroup(f"{tmp_path}", "program_wcc")
    try:
        assert pairs(QUERIES["program_wcc"](spark, where)) == [(100 + k, 100) for k in range(40)] + [(500 + k, 500) for k in range(5)]
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    assert len(sc.statusTracker().getJobIdsForGroup(f"{tmp_path}")) <= 40


@pytest.mark.parametrize("text", [LABELS, FROM])
def test_as_by_rounds(spark, text):
    """Loops, copies, a start off the graph, several starts of a node, a component without a start."""
    edge = spark.createDataFrame([(2, 1), (2, 3), (2, 3), (7, 7), (8, 9), (20, 21)], "a long, b long")
    start = spark.createDataFrame([(3, 5), (1, 4), (1, 6), (7, 0), (9, 2), (50, 1)], "n long, v long")
    inputs = {"edge": edge} | ({"start": start} if "start" in text else {})
    pred = "best" if "start" in text else "label"
    short, long = run(text, inputs, Options(shortcut=True)), run(text, inputs)
    assert pairs(short[pred]) == pairs(long[pred]) and len(short.rounds) == 1 < len(long.rounds)
    assert short[pred].schema.simpleString() == long[pred].schema.simpleString() and short.rounds_table(spark).count() == 1


@pytest.mark.parametrize(
    "text, over",
    [
        (LABELS, "both"),
        (FROM, "both"),
        ("both(x, y) :- edge(a, x), edge(a, y). l(n, min(n)) :- both(n, _). l(y, min(z)) :- l(x, z), both(x, y).", None),  # symmetric, but by the body's order
        (LABELS.replace("both(x, y) :- edge(y, x). ", ""), None),
        (LABELS.replace("edge(y, x)", "edge(y, x), x < y"), None),
        (LABELS.replace("label(x, z), both(x, y)", "label(x, z), both(x, y), z < 5"), None),
        (LABELS.replace("label(y, min(z)) :- label(x, z)", "label(y, min(d)) :- label(x, z), d = z + 1"), None),
        (LABELS + " both(1, 2).", None),
        (LABELS + " label(1, 0).", None),
    ],
)
def test_only_where_the_rules_allow_it(text, over):
    done = compile_program(text)
    types = {p: ["bigint"] * n for p, n in done.arity.items()}
    stratum = next(s for s in done.strata if s.recursive)
    assert passed_over(stratum, done, {*done.inputs, *done.program.facts}, types) == over


def test_other_nodes_go_by_rounds(spark):
    edge = spark.createDataFrame([("b", "a"), ("b", "c")], "a string, b string")
    r = run(LABELS, {"edge": edge}, Options(shortcut=True))
    assert pairs(r["label"]) == [("a", "a"), ("b", "a"), ("c", "a")] and len(r.rounds) > 1
