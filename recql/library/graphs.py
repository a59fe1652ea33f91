"""Graph queries: closure, same generation, components, shortest paths, rank, triangles."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.fixpoint import FixpointResult, Options, run, with_options
from ..session import LOOP, cut, default_partitions, settings
from ..sources.workloads import symmetric
from ..storage import materialise

CLOSURE = {
    "left": "path(x, y) :- edge(x, y). path(x, z) :- path(x, y), edge(y, z).",
    "right": "path(x, y) :- edge(x, y). path(x, z) :- edge(x, y), path(y, z).",
    "squaring": "path(x, y) :- edge(x, y). path(x, z) :- path(x, y), path(y, z).",
}
SAME_GENERATION = "gen(u, v) :- edge(p, u), edge(p, v), u != v. gen(u, v) :- gen(x, y), edge(x, u), edge(y, v), u != v."
#: Half of the symmetric relation; a pair's children are put in order again.
HALF_GENERATION = "half(u, v) :- edge(p, u), edge(p, v), u < v. half(u, v) :- half(x, y), edge(x, u), edge(y, v), u < v. half(v, u) :- half(x, y), edge(x, u), edge(y, v), v < u."
COMPONENTS = "label(y, min(z)) :- label(x, z), edge(x, y)."


def _named(result: FixpointResult, pred: str, *cols: str) -> DataFrame:
    return result[pred].toDF(*cols)


def closure_run(edges: DataFrame, form: str = "left", options: Options | None = None) -> FixpointResult:
    return run(CLOSURE[form], {"edge": edges.select("src", "dst")}, options)


def transitive_closure(edges: DataFrame, form: str = "left", options: Options | None = None) -> DataFrame:
    """(src, dst) for each node that another is reached from."""
    return _named(closure_run(edges, form, options), "path", "src", "dst")


def reachable(edges: DataFrame, sources: DataFrame | list[int], max_hops: int | None = None, options: Options | None = None) -> DataFrame:
    """(src, dst) from the given sources only: the constant goes into the seed, so the
    work is what the sources reach. With `max_hops`, (src, dst, hops) of shortest paths up to that many."""
    spark = edges.sparkSession
    seeds = spark.createDataFrame([(s,) for s in sources], "s long") if isinstance(sources, list) else sources
    edb = {"edge": edges.select("src", "dst"), "start": seeds}
    if max_hops is None:
        return _named(run("path(s, y) :- start(s), edge(s, y). path(s, z) :- path(s, y), edge(y, z).", edb, options), "path", "src", "dst")
    text = f"hop(s, y, min(h)) :- start(s), edge(s, y), h = 1. hop(s, z, min(k)) :- hop(s, y, h), edge(y, z), h < {max_hops}, k = h + 1."
    return _named(run(text, edb, options), "hop", "src", "dst", "hops")


def same_generation(edges: DataFrame, symmetric_half: bool = False, options: Options | None = None) -> DataFrame:
    """(u, v), u other than v: children of one parent, or of parents of one generation.
    With `symmetric_half` only u < v is kept in the loop and mirrored at its end."""
    e = {"edge": edges.select("src", "dst")}
    if not symmetric_half:
        return _named(run(SAME_GENERATION, e, options), "gen", "u", "v")
    half = _named(run(HALF_GENERATION, e, options), "half", "u", "v")
    return half.union(half.select(F.col("v").alias("u"), F.col("u").alias("v")))


def _seed(edges: DataFrame, seed: str) -> DataFrame:
    n = edges.select(F.col("src").alias("node"))
    if seed == "both":
        n = n.union(edges.select("dst"))
    n = n.distinct()
    return n.select("node", F.col("node").alias("label"))


def wcc(edges: DataFrame, seed: str = "both", directed: bool = False, shortcut: bool = False, options: Options | None = None) -> DataFrame:
    """(node, component): the smallest label that reaches a node, direction ignored
    unless `directed`. `seed`: who starts with a label, both ends or sources only.
    `shortcut` gives the same components in logarithmically many rounds."""
    e = materialise(edges.select("src", "dst"), "edges")  # read for the seed, the index and their checks
    if shortcut and not directed and seed == "both":
        from ..components import of_all_ends

        return of_all_ends(e)
    text = "label(n, min(z)) :- seed(n, z). " + COMPONENTS
    return _named(run(text, {"edge": e if directed else symmetric(e), "seed": _seed(e, seed)}, options), "label", "node", "component")


def min_label_directed(edges: DataFrame, options: Options | None = None) -> DataFrame:
    """(node, label): smallest node among a node and those that reach it."""
    return wcc(edges, directed=True, options=options).withColumnRenamed("component", "label")


def sssp(edges: DataFrame, source: int, max_hops: int | None = None, options: Options | None = None) -> DataFrame:
    """(node, dist) of shortest distances from `source` over weights w; with `max_hops`
    over at most that many edges."""
    edb = {"edge": edges.select("src", "dst", "w")}
    if max_hops is None:
        text = "dist(s, min(z)) :- start(s, z). dist(y, min(d)) :- dist(x, c), edge(x, y, w), d = c + w."
        edb["start"] = edges.sparkSession.createDataFrame([(source, 0)], "s long, z long")
        return _named(run(text, edb, options), "dist", "node", "dist")
    text = f"near(s, h, min(z)) :- start(s, h, z). near(y, k, min(d)) :- near(x, h, c), edge(x, y, w), h < {max_hops}, k = h + 1, d = c + w."
    edb["start"] = edges.sparkSession.createDataFrame([(source, 0, 0)], "s long, h long, z long")
    return run(text, edb, options)["near"].groupBy(F.col("c0").alias("node")).agg(F.min("c2").alias("dist"))


def bfs_levels(edges: DataFrame, source: int, options: Options | None = None) -> DataFrame:
    """(node, level): edges from `source`."""
    return sssp(edges.select("src", "dst").withColumn("w", F.lit(1).cast("long")), source, options=options).withColumnRenamed("dist", "level")


def longest_path(edges: DataFrame, bound: int = 10_000, options: Options | None = None) -> DataFrame:
    """(node, length) of the longest path that ends at a node of an acyclic graph; a
    cycle exceeds `bound` rounds and raises DivergenceError."""
    text = "far(y, max(n)) :- edge(_, y), n = 1. far(z, max(m)) :- far(y, n), edge(y, z), m = n + 1."
    return _named(run(text, {"edge": edges.select("src", "dst")}, with_options(options, max_rounds=bound)), "far", "node", "length")


def descendant_count(edges: DataFrame, options: Options | None = None) -> DataFrame:
    """(node, n): recursive count, by its contributors: distinct descendants of each node."""
    text = CLOSURE["left"] + " total(x, count(y)) :- path(x, y)."
    return _named(run(text, {"edge": edges.select("src", "dst")}, options), "total", "node", "n")


def subtree_sum(edges: DataFrame, values: DataFrame, options: Options | None = None) -> DataFrame:
    """(node, total): recursive sum, each contributor (node, value) once: over a node's
    descendants and itself."""
    v = values.toDF("node", "value").groupBy("node").agg(F.max("value").alias("value"))
    up = _named(closure_run(edges, "left", options), "path", "src", "dst")
    every = up.union(v.select("node", "node"))
    return every.join(v, F.col("dst") == F.col("node")).groupBy(F.col("src").alias("node")).agg(F.sum("value").alias("total"))


def pagerank(edges: DataFrame, damping: float = 0.85, iterations: int = 10, partitions: int | None = None) -> DataFrame:
    """(node, rank) after that many rounds; the mass of nodes without out-edges goes to all."""
    spark = edges.sparkSession
    p = partitions or default_partitions(spark)
    with settings(spark, LOOP):
        e = edges.select("src", "dst").distinct()
        share = cut(e.join(e.groupBy("src").agg(F.count("*").alias("deg")).hint("shuffle_hash"), "src").repartition(p, "src"))
        nodes = cut(e.select(F.col("src").alias("node")).union(e.select("dst")).distinct().repartition(p, "node"))
        n = nodes.count()
        if not n:
            return nodes.withColumn("rank", F.lit(0.0))
        rank = nodes.withColumn("rank", F.lit(1.0 / n))
        for _ in range(iterations):
            flow = rank.join(share.withColumnRenamed("src", "node").hint("shuffle_hash"), "node", "left")
            lost = flow.where("dst is null").agg(F.coalesce(F.sum("rank"), F.lit(0.0))).first()[0]
            got = flow.where("dst is not null").groupBy(F.col("dst").alias("node")).agg(F.sum(F.col("rank") / F.col("deg")).alias("_in"))
            rank = cut(nodes.join(got.hint("shuffle_hash"), "node", "left").select("node", (F.lit((1 - damping) / n + damping * lost / n) + damping * F.coalesce("_in", F.lit(0.0))).alias("rank")))
        return rank


def triangles(edges: DataFrame, method: str = "ordered") -> DataFrame:
    """(a, b, c), a < b < c, pairwise adjacent. "binary" joins by id order; "ordered"
    directs edges from smaller to larger degree first, so that no node has more than
    about sqrt(2 E) successors to pair."""
    e = symmetric(edges.select("src", "dst").where("src <> dst"))
    if method == "binary":
        up = materialise(e.where("src < dst"), "up")
    elif method == "ordered":
        deg = materialise(e.groupBy("src").agg(F.count("*").alias("d")), "degrees")
        both = e.join(deg, "src").withColumnRenamed("d", "d1").join(deg.select(F.col("src").alias("dst"), F.col("d").alias("d2")), "dst")
        up = materialise(both.where((F.col("d1") < F.col("d2")) | ((F.col("d1") == F.col("d2")) & (F.col("src") < F.col("dst")))).select("src", "dst"), "up")
    else:
        raise ValueError(f"no method {method!r}")
    wedge = up.select("src", F.col("dst").alias("x")).join(up.select("src", F.col("dst").alias("y")), "src").where("x <> y")
    closed = wedge.join(up.select(F.col("src").alias("x"), F.col("dst").alias("y")), ["x", "y"], "left_semi")
    s = F.array_sort(F.array("src", "x", "y"))
    return closed.select(s[0].alias("a"), s[1].alias("b"), s[2].alias("c")).distinct()


def adjacency(edges: DataFrame) -> DataFrame:
    """(src, neighbours): sorted lists, for graphs whose degrees are bounded."""
    return edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("neighbours"))


def degrees(edges: DataFrame) -> DataFrame:
    return edges.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("degree"))


def paths(edges: DataFrame, source: int, hops: int) -> DataFrame:
    """Simple paths from `source` of exactly `hops` edges, as arrays."""
    e = edges.select("src", "dst")
    out = e.where(F.col("src") == source).select(F.array("src", "dst").alias("path"))
    for _ in range(hops - 1):
        out = out.join(e, F.element_at("path", -1) == F.col("src")).where(~F.array_contains("path", F.col("dst"))).select(F.array_append("path", F.col("dst")).alias("path"))
    return out

