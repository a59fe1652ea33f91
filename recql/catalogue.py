"""Registered queries of the engine, each with the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines as B
from .functions import columns as C
from .functions.registered import closure_of, lattice_aggregate, register_lattice
from .library import graphs as G
from .library.single_iteration import single_iteration
from .operators import exchange as X
from .operators import joins as J
from .operators import relational as R
from .plans.fixpoint import Options, run
from .sources import workloads as W
from .sources.relations import decode_ids, encode_ids, facts, read_edge_list, read_matrix_market, read_relation, read_table, write_relation
from .storage import materialise, scratch_path
from .streaming import incremental, windows

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}

P = 8
VEC_THRESHOLD = 0.45


def query(sql: str | None = None, name: str | None = None) -> Callable[[Query], Query]:
    def put(fn: Query) -> Query:
        QUERIES[name or fn.__name__] = fn
        if sql:
            ORACLE_SQL[name or fn.__name__] = sql
        return fn

    return put


# ---------------------------------------------------------------- edges in SQL
E1 = "SELECT src, dst FROM (SELECT o_orderkey AS src, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS dst FROM orders) WHERE dst IS NOT NULL"
E2 = "SELECT src, dst FROM (SELECT event_id AS src, lead(event_id) OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL"


def _e4(least: int) -> str:
    return f"SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, l_quantity AS q, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem) WHERE q >= {least} AND dst IS NOT NULL AND dst <> src"


E0, E4, E5 = _e4(0), _e4(50), _e4(49)  # E0: the whole table
E6 = "SELECT CAST(n_regionkey AS BIGINT) AS src, CAST(n_nationkey + 100 AS BIGINT) AS dst FROM nation UNION ALL SELECT CAST(s_nationkey + 100 AS BIGINT), CAST(s_suppkey + 1000 AS BIGINT) FROM supplier"
E8 = "SELECT src, dst FROM (SELECT node AS src, lead(node) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM (SELECT DISTINCT conv_id, turn, conv_id * 100 + turn AS node FROM conversations)) WHERE dst IS NOT NULL"
EHUB = "WITH k AS (SELECT user_id + 10000 AS u, CAST(ascii(event_type) + length(event_type) AS BIGINT) AS t, CAST(dayofyear(ts) + 1000 AS BIGINT) AS d FROM events) SELECT u AS src, t AS dst FROM k UNION SELECT t, d FROM k"
E10 = "SELECT DISTINCT l_orderkey + 1000000 AS src, l_partkey AS dst FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 45"
E12 = """SELECT DISTINCT 'h:' || lower(regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)', 1)) AS src, 'p:' || unnest(regexp_extract_all(coalesce(html, ''), 'href="([^"]*)"', 1)) AS dst FROM pages WHERE url IS NOT NULL"""
E13 = """SELECT CAST(cn AS BIGINT) AS src, CAST(sn AS BIGINT) AS dst FROM (
  SELECT c_nationkey AS cn, s_nationkey AS sn, row_number() OVER (PARTITION BY c_nationkey ORDER BY sum(CAST(round(l_extendedprice * (1 - l_discount) * 100) AS BIGINT)) DESC, s_nationkey) AS k
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
  WHERE c_nationkey <> s_nationkey GROUP BY 1, 2) WHERE k <= 2"""


def _tc(edges: str) -> str:
    return f"WITH RECURSIVE e AS ({edges}), t(src, dst) AS (SELECT src, dst FROM e UNION SELECT t.src, e.dst FROM t JOIN e ON t.dst = e.src) SELECT src, dst FROM t"


def _sg(edges: str) -> str:
    return f"WITH RECURSIVE e AS ({edges}), g(u, v) AS (SELECT a.dst, b.dst FROM e a JOIN e b ON a.src = b.src WHERE a.dst <> b.dst UNION SELECT a.dst, b.dst FROM g JOIN e a ON a.src = g.u JOIN e b ON b.src = g.v WHERE a.dst <> b.dst) SELECT u, v FROM g"


def _cc(edges: str, tail: str = "SELECT node, min(label) AS component FROM l GROUP BY node") -> str:
    return f"WITH RECURSIVE e0 AS ({edges}), e AS (SELECT src, dst FROM e0 UNION SELECT dst, src FROM e0), l(node, label) AS (SELECT src, src FROM e UNION SELECT e.dst, l.label FROM l JOIN e ON e.src = l.node WHERE l.label < e.dst) {tail}"


CHAIN1 = "WITH k AS (SELECT o_custkey AS c, o_orderkey AS o, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS r FROM orders)"
TC1 = f"{CHAIN1} SELECT a.o AS src, b.o AS dst FROM k a JOIN k b ON a.c = b.c AND a.r < b.r"
TC2 = "WITH k AS (SELECT user_id AS c, CAST(ts AS DATE) AS d, event_id AS o, row_number() OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) AS r FROM events) SELECT a.o AS src, b.o AS dst FROM k a JOIN k b ON a.c = b.c AND a.d = b.d AND a.r < b.r"
TC8 = "WITH k AS (SELECT DISTINCT conv_id AS c, turn AS r, conv_id * 100 + turn AS o FROM conversations) SELECT a.o AS src, b.o AS dst FROM k a JOIN k b ON a.c = b.c AND a.r < b.r"
TC6 = f"WITH e AS ({E6}) SELECT src, dst FROM e UNION SELECT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src"
SG6 = """SELECT CAST(a.n_nationkey + 100 AS BIGINT) AS u, CAST(b.n_nationkey + 100 AS BIGINT) AS v FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey <> b.n_nationkey
  UNION ALL SELECT CAST(x.s_suppkey + 1000 AS BIGINT), CAST(y.s_suppkey + 1000 AS BIGINT) FROM supplier x JOIN nation a ON x.s_nationkey = a.n_nationkey JOIN nation b ON a.n_regionkey = b.n_regionkey JOIN supplier y ON y.s_nationkey = b.n_nationkey WHERE x.s_suppkey <> y.s_suppkey"""
WCC1 = f"{CHAIN1}, g AS (SELECT c, min(o) AS m FROM k GROUP BY c HAVING count(*) >= 2) SELECT o AS node, m AS component FROM k JOIN g USING (c)"

# ---------------------------------------------------------------- closure
EDGES: dict[str, tuple[Callable, str]] = {
    "order_chain": (W.order_chain, TC1), "event_day": (W.event_day_chain, TC2), "conv": (W.conv_chain, TC8), "geo": (W.geo_tree, TC6),
    "part_q50": (lambda s, d: W.part_next(s, d, 50), _tc(E4)), "part_q49": (lambda s, d: W.part_next(s, d, 49), _tc(E5)), "trade": (W.trade_top2, _tc(E13)),
}


def _closure(name: str, edges: str, form: str = "left", options: Options | None = None) -> None:
    make, sql = EDGES[edges]
    query(sql, name)(lambda s, d: G.transitive_closure(make(s, d), form, options))


for _n in ("order_chain", "event_day", "conv", "geo", "part_q50", "part_q49"):
    _closure(f"tc_{_n}", _n)
_closure("tc_right_linear_part_q50", "part_q50", "right")
_closure("tc_squaring_order_chain", "order_chain", "squaring")
_closure("tc_trade", "trade", options=Options(broadcast_delta=10_000))
_closure("tc_sort_difference", "part_q50", options=Options(diff="sort", keep_sorted=True))
_closure("tc_hash_difference", "part_q50", options=Options(diff="hash"))
_closure("tc_tagged_difference", "part_q50", options=Options(diff="tagged"))


query(_tc(EHUB), "tc_star_hub")(lambda s, d: G.transitive_closure(W.star_hub(s, d), options=Options(heavy_rows=25)))  # the days behind a kind are dealt out


def _resumed(s: SparkSession, d: str) -> DataFrame:
    """A closure that stops after three rounds and is taken up again from its checkpoint."""
    edges, where = {"edge": W.conv_chain(s, d)}, scratch_path(s, "resumed")
    run(G.CLOSURE["left"], edges, Options(checkpoint_dir=where, stop_after=3))
    return run(G.CLOSURE["left"], edges, Options(checkpoint_dir=where), resume=True)["path"].toDF("src", "dst")


query(TC8, "tc_resumed_conv")(_resumed)
query(TC2, "tc_two_pass_event_day")(lambda s, d: G.transitive_closure(W.event_day_chain(s, d), options=Options(prep="two_pass")))


def _baseline(name: str, edges: str, engine: Callable) -> None:
    make, sql = EDGES[edges]
    query(sql, name)(lambda s, d: engine(G.CLOSURE["left"], {"edge": make(s, d)})["path"].toDF("src", "dst"))


_baseline("tc_naive_conv", "conv", B.naive)
_baseline("tc_single_partition_conv", "conv", B.single_partition)
_baseline("tc_broadcast_part_q50", "part_q50", B.broadcast_static)
_baseline("tc_staged_part_q50", "part_q50", B.staged_partitioned)
_baseline("tc_message_passing_event_day", "event_day", B.message_passing)
_baseline("tc_rebuild_index_part_q50", "part_q50", B.rebuild_index)
_baseline("tc_no_local_dedup_part_q50", "part_q50", B.no_local_dedup)


def _whole(found: tuple[DataFrame | None, str]) -> DataFrame:
    if found[0] is None:
        raise RuntimeError(found[1])
    return found[0]


query(TC8, "tc_join_then_dedup_conv")(lambda s, d: _whole(B.join_then_dedup(W.conv_chain(s, d))))
query(TC8, "tc_dataframe_loop_conv")(lambda s, d: B.dataframe_loop(W.conv_chain(s, d)))
query(TC8, "tc_recursive_cte_conv")(lambda s, d: B.recursive_cte(W.conv_chain(s, d)))


def _source(edges: DataFrame) -> DataFrame:
    """The smallest source of the graph, as a one-row relation."""
    return edges.agg(F.min("src").alias("s"))


@query(f"WITH RECURSIVE e AS ({E5}), t(src, dst) AS (SELECT src, dst FROM e WHERE src = (SELECT min(src) FROM e) UNION SELECT t.src, e.dst FROM t JOIN e ON t.dst = e.src) SELECT src, dst FROM t")
def reach_from_source_q49(s: SparkSession, d: str) -> DataFrame:
    e = W.part_next(s, d, 49)
    return G.reachable(e, _source(e))


@query(f"WITH RECURSIVE e AS ({E4}), t(src, dst, hops) AS (SELECT src, dst, CAST(1 AS BIGINT) FROM e UNION SELECT t.src, e.dst, t.hops + 1 FROM t JOIN e ON t.dst = e.src WHERE t.hops < 3) SELECT src, dst, min(hops) AS hops FROM t GROUP BY src, dst")
def reach_hops3_q50(s: SparkSession, d: str) -> DataFrame:
    e = W.part_next(s, d, 50)
    return G.reachable(e, e.select("src").distinct(), max_hops=3)


@query(f"SELECT src, count(*) AS n FROM ({_tc(E5)}) GROUP BY src")
def tc_size_by_source(s: SparkSession, d: str) -> DataFrame:
    return R.aggregate(G.transitive_closure(W.part_next(s, d, 49)), ["src"], {"n": F.count("*")})


@query(f"SELECT src AS node FROM ({_tc(E5)}) WHERE src = dst")
def tc_cycle_nodes_q49(s: SparkSession, d: str) -> DataFrame:
    return R.project(R.restrict(G.transitive_closure(W.part_next(s, d, 49)), "src = dst"), {"node": "src"})


# ---------------------------------------------------------------- same generation
query(SG6, "sg_geo")(lambda s, d: G.same_generation(W.geo_tree(s, d)))
query(SG6, "sg_naive_geo")(lambda s, d: B.naive(G.SAME_GENERATION, {"edge": W.geo_tree(s, d)})["gen"].toDF("u", "v"))
query(SG6, "sg_dataframe_loop_geo")(lambda s, d: B.dataframe_same_generation(W.geo_tree(s, d)))
query(SG6, "sg_message_passing_geo")(lambda s, d: B.message_passing(G.SAME_GENERATION, {"edge": W.geo_tree(s, d)})["gen"].toDF("u", "v"))
query(SG6, "sg_single_partition_geo")(lambda s, d: B.single_partition(G.SAME_GENERATION, {"edge": W.geo_tree(s, d)})["gen"].toDF("u", "v"))
query(_sg(E4), "sg_part_q50")(lambda s, d: G.same_generation(W.part_next(s, d, 50)))
query(_sg(E4), "sg_symmetric_part_q50")(lambda s, d: G.same_generation(W.part_next(s, d, 50), symmetric_half=True))
query(_sg(E4), "sg_broadcast_part_q50")(lambda s, d: B.broadcast_static(G.SAME_GENERATION, {"edge": W.part_next(s, d, 50)})["gen"].toDF("u", "v"))

# ---------------------------------------------------------------- components
query(_cc(E5), "wcc_part_q49")(lambda s, d: G.wcc(W.part_next(s, d, 49)))
query(_cc(E10), "wcc_bip_order_part")(lambda s, d: G.wcc(W.bip_order_part(s, d)))
query(_cc(E0), "wcc_part_all")(lambda s, d: G.wcc(W.part_next(s, d, 0), shortcut=True))
query(_cc(E0), "wcc_labels_part_all")(lambda s, d: G.wcc(W.part_next(s, d, 0)))
query(_cc(E13), "wcc_trade")(lambda s, d: G.wcc(W.trade_top2(s, d)))
query(WCC1, "wcc_order_chain")(lambda s, d: G.wcc(W.order_chain(s, d)))
query(WCC1, "wcc_shortcut_order_chain")(lambda s, d: G.wcc(W.order_chain(s, d), shortcut=True))
query("WITH g AS (SELECT text, min(doc_id) AS m FROM documents WHERE text IS NOT NULL GROUP BY text HAVING count(DISTINCT doc_id) >= 2) SELECT DISTINCT doc_id AS node, m AS component FROM documents JOIN g USING (text)", "wcc_doc_copy")(lambda s, d: G.wcc(W.doc_copy(s, d)))
query(_cc(E4), "wcc_stratified_part_q50")(lambda s, d: B.wcc_stratified(W.part_next(s, d, 50)))
query(f"WITH RECURSIVE e AS ({E4}), l(node, label) AS (SELECT src, src FROM e UNION SELECT dst, dst FROM e UNION SELECT e.dst, l.label FROM l JOIN e ON e.src = l.node) SELECT node, min(label) AS label FROM l GROUP BY node", "min_label_directed_q50")(lambda s, d: G.min_label_directed(W.part_next(s, d, 50)))
query(f"WITH RECURSIVE e AS ({E4}), l(node, label) AS (SELECT src, src FROM e UNION SELECT e.dst, l.label FROM l JOIN e ON e.src = l.node) SELECT node, min(label) AS component FROM l GROUP BY node", "wcc_seed_sources_q50")(lambda s, d: G.wcc(W.part_next(s, d, 50), seed="sources", directed=True))
_COS = "list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / sqrt(list_dot_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[]) * list_dot_product(b.embedding::DOUBLE[], b.embedding::DOUBLE[]))"
E11V = f"SELECT a.vec_id AS src, b.vec_id AS dst FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id WHERE {_COS} >= {VEC_THRESHOLD}"
query(_cc(E11V), "wcc_vec_near")(lambda s, d: G.wcc(W.vec_near(s, d, VEC_THRESHOLD)))


@query(_cc(E12, "SELECT node, min(label) AS component FROM l GROUP BY node"))
def wcc_page_link(s: SparkSession, d: str) -> DataFrame:
    """String nodes by way of a dictionary; a component is named by its smallest string."""
    coded, dictionary = encode_ids(W.page_link(s, d), ["src", "dst"])
    found = decode_ids(G.wcc(coded).withColumnRenamed("node", "value"), dictionary, ["value"]).withColumnRenamed("value", "node")
    name = found.groupBy("component").agg(F.min("node").alias("name"))
    return found.join(name, "component").select("node", F.col("name").alias("component"))


_SIZES = _cc(E5, "SELECT component, count(*) AS n FROM (SELECT node, min(label) AS component FROM l GROUP BY node) GROUP BY component")


def _sizes(s: SparkSession, d: str) -> DataFrame:
    """A few long chains of parts decide how far a label goes, so labels take the shortcut."""
    return R.aggregate(G.wcc(W.part_next(s, d, 49, distinct=False), shortcut=True), ["component"], {"n": F.count("*")})


query(_SIZES, "component_sizes")(_sizes)
query(f"SELECT n, count(*) AS components FROM ({_SIZES}) GROUP BY n", "component_histogram")(lambda s, d: R.aggregate(_sizes(s, d), ["n"], {"components": F.count("*")}))
query(f"SELECT component, n FROM ({_SIZES}) ORDER BY n DESC, component LIMIT 5", "component_topk")(lambda s, d: R.top_k(_sizes(s, d), [F.desc("n"), "component"], 5))

# ---------------------------------------------------------------- other recursive aggregates
_EW = lambda e: f"SELECT e.src, e.dst, CAST(p_size AS BIGINT) AS w FROM ({e}) e JOIN part ON p_partkey = e.dst"


def _weighted(s: SparkSession, d: str, least: int) -> tuple[DataFrame, int]:
    e = W.part_next_weighted(s, d, least)
    return e, e.agg(F.min("src")).first()[0]


query(f"WITH RECURSIVE e AS ({_EW(E4)}), t(node, dist) AS (SELECT (SELECT min(src) FROM e), CAST(0 AS BIGINT) UNION SELECT e.dst, t.dist + e.w FROM t JOIN e ON e.src = t.node) SELECT node, min(dist) AS dist FROM t GROUP BY node", "sssp_part_q50")(lambda s, d: G.sssp(*_weighted(s, d, 50)))
query(f"WITH RECURSIVE e AS ({_EW(E5)}), t(node, h, dist) AS (SELECT (SELECT min(src) FROM e), 0, CAST(0 AS BIGINT) UNION SELECT e.dst, t.h + 1, t.dist + e.w FROM t JOIN e ON e.src = t.node WHERE h < 8) SELECT node, min(dist) AS dist FROM t GROUP BY node", "sssp_part_q49_hops8")(lambda s, d: G.sssp(*_weighted(s, d, 49), max_hops=8))
query(f"WITH RECURSIVE e AS ({E5}), t(node, level) AS (SELECT (SELECT min(src) FROM e), CAST(0 AS BIGINT) UNION SELECT e.dst, t.level + 1 FROM t JOIN e ON e.src = t.node WHERE level < 60) SELECT node, min(level) AS level FROM t GROUP BY node", "bfs_levels_q49")(lambda s, d: G.bfs_levels(*_weighted(s, d, 49)))
query(f"WITH RECURSIVE e AS ({E0}), t(node, level) AS (SELECT (SELECT min(src) FROM e), CAST(0 AS BIGINT) UNION SELECT e.dst, t.level + 1 FROM t JOIN e ON e.src = t.node WHERE level < 8) SELECT node, min(level) AS level FROM t GROUP BY node", "bfs_levels_part_all")(lambda s, d: G.bfs_levels(*_weighted(s, d, 0)))
query(f"WITH RECURSIVE e AS ({_EW(E0)}), t(node, h, dist) AS (SELECT (SELECT min(src) FROM e), 0, CAST(0 AS BIGINT) UNION SELECT e.dst, t.h + 1, t.dist + e.w FROM t JOIN e ON e.src = t.node WHERE h < 4) SELECT node, min(dist) AS dist FROM t GROUP BY node", "sssp_part_all_hops4")(lambda s, d: G.sssp(*_weighted(s, d, 0), max_hops=4))
query(f"WITH RECURSIVE e AS ({E4}), t(node, n) AS (SELECT dst, CAST(1 AS BIGINT) FROM e UNION SELECT e.dst, t.n + 1 FROM t JOIN e ON e.src = t.node) SELECT node, max(n) AS length FROM t GROUP BY node", "longest_path_max_q50")(lambda s, d: G.longest_path(W.part_next(s, d, 50)))
query(f"SELECT src AS node, count(*) AS n FROM ({TC6}) GROUP BY src", "descendant_count_geo")(lambda s, d: G.descendant_count(W.geo_tree(s, d)))


@query(f"WITH v AS (SELECT CAST(s_suppkey + 1000 AS BIGINT) AS node, CAST(round(s_acctbal * 100) AS BIGINT) AS cents FROM supplier), up AS (SELECT src, dst FROM ({TC6}) UNION SELECT node, node FROM v) SELECT src AS node, CAST(sum(cents) AS BIGINT) AS total FROM up JOIN v ON dst = v.node GROUP BY src")
def balance_rollup_geo(s: SparkSession, d: str) -> DataFrame:
    """Suppliers' balances in cents, summed up to nations and regions."""
    v = read_table(s, d, "supplier").select((F.col("s_suppkey") + 1000).cast("long"), F.round(F.col("s_acctbal") * 100).cast("long"))
    return G.subtree_sum(W.geo_tree(s, d), v)


def _pagerank_sql(k: int) -> str:
    ctes = [f"e AS ({E13})", "v AS (SELECT src AS node FROM e UNION SELECT dst FROM e)", "n AS (SELECT count(*) AS n FROM v)", "g AS (SELECT src, count(*) AS deg FROM e GROUP BY src)", "r0 AS (SELECT node, 1.0::DOUBLE / n AS rank FROM v, n)"]
    for i in range(1, k + 1):
        lost = f"(SELECT coalesce(sum(rank), 0) FROM r{i - 1} WHERE node NOT IN (SELECT src FROM g))"
        ctes.append(f"r{i} AS (SELECT v.node, 0.15::DOUBLE / n + 0.85::DOUBLE * {lost} / n + 0.85::DOUBLE * coalesce(sum(r.rank / deg), 0) AS rank FROM v CROSS JOIN n LEFT JOIN e ON e.dst = v.node LEFT JOIN r{i - 1} r ON r.node = e.src LEFT JOIN g ON g.src = e.src GROUP BY v.node, n)")
    return f"WITH {', '.join(ctes)} SELECT node, round(rank, 8) AS rank FROM r{k}"


query(_pagerank_sql(5), "pagerank_trade_k5")(lambda s, d: G.pagerank(W.trade_top2(s, d), iterations=5).select("node", F.round("rank", 8).alias("rank")))

# ---------------------------------------------------------------- text programs
query(TC8, "program_tc")(lambda s, d: run("path(x, y) :- link(x, y). path(x, z) :- path(x, y), link(y, z). .output path", {"link": W.conv_chain(s, d)})["path"].toDF("src", "dst"))
query(SG6, "program_sg")(lambda s, d: run(G.SAME_GENERATION, {"edge": W.geo_tree(s, d)})["gen"].toDF("u", "v"))
query(_cc(E4), "program_wcc")(lambda s, d: run("both(x, y) :- edge(x, y). both(x, y) :- edge(y, x). label(n, min(n)) :- both(n, _). label(y, min(z)) :- label(x, z), both(x, y).", {"edge": materialise(W.part_next(s, d, 50), "edges")}, Options(shortcut=True))["label"].toDF("node", "component"))


@query("WITH k AS (SELECT DISTINCT conv_id AS c, turn AS r, conv_id * 100 + turn AS o FROM conversations), k2 AS (SELECT *, row_number() OVER (PARTITION BY c ORDER BY r) AS i FROM k) SELECT a.o AS src, b.o AS dst, CASE WHEN (b.i - a.i) % 2 = 0 THEN 'even' ELSE 'odd' END AS parity FROM k2 a JOIN k2 b ON a.c = b.c AND a.i < b.i")
def program_mutual(s: SparkSession, d: str) -> DataFrame:
    r = run("odd(x, y) :- link(x, y). odd(x, z) :- even(x, y), link(y, z). even(x, z) :- odd(x, y), link(y, z).", {"link": W.conv_chain(s, d)})
    named = lambda p: r[p].toDF("src", "dst").withColumn("parity", F.lit(p))
    return named("odd").union(named("even"))


@query(f"WITH t AS ({_tc(E4)}) SELECT src, dst FROM t EXCEPT SELECT dst, src FROM t")
def program_negation(s: SparkSession, d: str) -> DataFrame:
    """Pairs of which the second is reached from the first, but not the other way round."""
    text = G.CLOSURE["left"] + " one_way(x, y) :- path(x, y), !path(y, x)."
    return run(text, {"edge": W.part_next(s, d, 50)})["one_way"].toDF("src", "dst")


# ---------------------------------------------------------------- placement and exchange
def _rank_sql(key: str, p: int = P) -> str:
    return f"CAST((((({key})::HUGEINT * {C.MIX}) % 4294967296)::BIGINT >> 16) % {p} AS INTEGER)"


def _derived(s: SparkSession, d: str) -> tuple[DataFrame, list[str]]:
    l, r = W.line_pairs(s, d)
    return l.join(r, "k"), ["a"]


_PAIRS = "SELECT l.l_orderkey AS k, l.l_partkey AS a, r.l_suppkey AS b FROM lineitem l JOIN lineitem r ON l.l_orderkey = r.l_orderkey"
_RANKED = f"SELECT {_rank_sql('k')} AS map_rank, {_rank_sql('a')} AS dest_rank FROM ({_PAIRS})"
_SEND = f"WITH c AS (SELECT map_rank, dest_rank, count(*) AS n FROM ({_RANKED}) GROUP BY 1, 2) SELECT map_rank, dest_rank, n, CAST(coalesce(sum(n) OVER (PARTITION BY map_rank ORDER BY dest_rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS displ FROM c"


def _prepared(s: SparkSession, d: str, two_pass: bool = False) -> X.Prepared:
    df, keys = _derived(s, d)
    origin = C.radix_rank(F.col("k"), P)
    return X.prepare_two_pass(df, keys, P, origin) if two_pass else X.prepare_sorted(df, keys, P, origin)


query(f"SELECT rank, count(*) AS n FROM (SELECT {_rank_sql('l_orderkey')} AS rank FROM lineitem) GROUP BY rank", "radix_rank_counts")(lambda s, d: read_table(s, d, "lineitem", ["l_orderkey"]).groupBy(C.radix_rank(F.col("l_orderkey"), P).alias("rank")).agg(F.count("*").alias("n")))
query(f"WITH r AS ({_RANKED}) SELECT dest_rank, count(*) AS n, round(count(*) * {P}.0 / (SELECT count(*) FROM r), 6)::DOUBLE AS load FROM r GROUP BY dest_rank", "rank_balance")(lambda s, d: _prepared(s, d).balance().select("dest_rank", "n", F.round("load", 6).alias("load")))
query(_SEND, "send_matrix_sorted")(lambda s, d: _prepared(s, d).send)
query(_SEND, "send_matrix_two_pass")(lambda s, d: _prepared(s, d, True).send)
query(f"WITH c AS (SELECT map_rank, dest_rank, count(*) AS n FROM ({_RANKED}) GROUP BY 1, 2) SELECT dest_rank, map_rank, n, CAST(coalesce(sum(n) OVER (PARTITION BY dest_rank ORDER BY map_rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS displ FROM c", "recv_displacements")(lambda s, d: _prepared(s, d).recv)
query(f"SELECT map_rank, dest_rank, displ AS first, displ + n - 1 AS last, n FROM ({_SEND})", "two_pass_layout_check")(lambda s, d: _prepared(s, d, True).data.groupBy("map_rank", "dest_rank").agg(F.min("position").alias("first"), F.max("position").alias("last"), F.count_distinct("position").alias("n")))
query(f"WITH r AS ({_RANKED}) SELECT count(*) AS tuples, CAST(sum(CASE WHEN map_rank = dest_rank THEN 1 ELSE 0 END) AS BIGINT) AS local, round(sum(CASE WHEN map_rank = dest_rank THEN 1 ELSE 0 END)::DOUBLE / count(*), 8) AS fraction FROM r", "local_fraction")(lambda s, d: _prepared(s, d).local_fraction().withColumn("fraction", F.round("fraction", 8)))


@query(f"SELECT 'other key' AS placement, CAST(sum(CASE WHEN {_rank_sql('l_orderkey')} <> {_rank_sql('l_partkey')} THEN 1 ELSE 0 END) AS BIGINT) AS moved FROM lineitem UNION ALL SELECT 'uniform', CAST(sum(CASE WHEN (l_orderkey * 7 + l_linenumber) % {P} <> {_rank_sql('l_partkey')} THEN 1 ELSE 0 END) AS BIGINT) FROM lineitem")
def uniform_vs_hash_traffic(s: SparkSession, d: str) -> DataFrame:
    """Tuples that a join on the part key must move, if they lie by order key or by row number.
    By part key none would move: tests hold the plan to that."""
    l = read_table(s, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey"])
    wanted = C.radix_rank(F.col("l_partkey"), P)
    uniform = F.pmod(F.col("l_orderkey") * 7 + F.col("l_linenumber"), F.lit(P)).cast("int")
    moved = lambda name, at: l.agg(F.lit(name).alias("placement"), F.sum((at != wanted).cast("long")).alias("moved"))
    return moved("other key", C.radix_rank(F.col("l_orderkey"), P)).union(moved("uniform", uniform))


for _prep in ("sorted", "two_pass"):
    for _transport in ("direct", "staged"):
        query(f"SELECT DISTINCT a, b FROM ({_PAIRS})", f"single_iteration_{_prep}_{_transport}")(lambda s, d, p=_prep, t=_transport: single_iteration(*W.line_pairs(s, d), X.ExchangeOptions(p, t, P)).tuples)


@query("SELECT l_orderkey, l_returnflag, h.c AS n FROM lineitem l JOIN (SELECT l_returnflag AS f, count(*) AS c FROM lineitem GROUP BY 1) h ON l.l_returnflag = h.f")
def sub_bucketed_join(s: SparkSession, d: str) -> DataFrame:
    """Three hub keys hold all rows: each is dealt to sub-buckets."""
    l = read_table(s, d, "lineitem", ["l_orderkey", "l_returnflag"])
    hubs = l.groupBy("l_returnflag").agg(F.count("*").alias("n"))
    return J.salted_join(l, hubs, "l_returnflag", J.heavy_keys(l, "l_returnflag", 1000, 2000)).select("l_orderkey", "l_returnflag", "n")


@query(f"WITH k AS (SELECT DISTINCT conv_id AS c, turn AS r FROM conversations), i AS (SELECT c, row_number() OVER (PARTITION BY c ORDER BY r) AS i FROM k), t AS (SELECT b.i - a.i AS gap, count(*) AS n FROM i a JOIN i b ON a.c = b.c AND a.i < b.i GROUP BY 1) SELECT CAST(gap AS INTEGER) AS round, n AS delta, CAST(sum(n) OVER (ORDER BY gap) AS BIGINT) AS full_rows FROM t UNION ALL SELECT CAST(max(gap) + 1 AS INTEGER), 0, CAST(sum(n) AS BIGINT) FROM t")
def rounds_table_tc_conv(s: SparkSession, d: str) -> DataFrame:
    return G.closure_run(W.conv_chain(s, d)).rounds_table(s).select("round", "delta", F.col("full").alias("full_rows"))


_TRI = f"WITH e0 AS ({E0}), e AS (SELECT DISTINCT least(src, dst) AS x, greatest(src, dst) AS y FROM e0) SELECT p.x AS a, p.y AS b, q.y AS c FROM e p JOIN e q ON p.y = q.x JOIN e r ON r.x = p.x AND r.y = q.y"
query(_TRI, "triangles_part")(lambda s, d: G.triangles(W.part_next(s, d, 0)))
query(_TRI, "triangles_binary_part")(lambda s, d: G.triangles(W.part_next(s, d, 0), "binary"))

# ---------------------------------------------------------------- plain operators
T = read_table
query("SELECT l_orderkey, l_linenumber, o_orderpriority FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "static_join")(lambda s, d: J.StaticIndex(T(s, d, "orders", ["o_orderkey", "o_orderpriority"]).withColumnRenamed("o_orderkey", "l_orderkey"), ["l_orderkey"], P, reuse=False).probe(T(s, d, "lineitem", ["l_orderkey", "l_linenumber"]), ["l_orderkey"]).select("l_orderkey", "l_linenumber", "o_orderpriority"))
query("SELECT l_orderkey, l_linenumber, n_name FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey WHERE l_quantity = 50", "broadcast_join")(lambda s, d: J.broadcast_join(T(s, d, "lineitem", ["l_orderkey", "l_linenumber", "l_suppkey"], "l_quantity = 50").withColumnRenamed("l_suppkey", "s_suppkey").join(T(s, d, "supplier", ["s_suppkey", "s_nationkey"]), "s_suppkey").withColumnRenamed("s_nationkey", "n_nationkey"), T(s, d, "nation", ["n_nationkey", "n_name"]), ["n_nationkey"]).select("l_orderkey", "l_linenumber", "n_name"))
query("SELECT o_orderkey, l_linenumber FROM orders JOIN lineitem ON o_orderkey = l_orderkey", "merge_join")(lambda s, d: J.merge_join(T(s, d, "orders", ["o_orderkey"]), T(s, d, "lineitem", ["l_orderkey", "l_linenumber"]).withColumnRenamed("l_orderkey", "o_orderkey"), ["o_orderkey"]))
query("SELECT r_name, n_name, s_suppkey FROM region JOIN nation ON r_regionkey = n_regionkey JOIN supplier ON s_nationkey = n_nationkey", "chain_join")(lambda s, d: J.chain_join([(T(s, d, "region"), ["r", "r_name"]), (T(s, d, "nation", ["n_nationkey", "n_name", "n_regionkey"]), ["n", "n_name", "r"]), (T(s, d, "supplier", ["s_suppkey", "s_nationkey"]), ["s_suppkey", "n"])], ["r_name", "n_name", "s_suppkey"]))
query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)", "semi_join")(lambda s, d: J.semi(T(s, d, "customer", ["c_custkey"]), T(s, d, "orders", ["o_custkey"]).withColumnRenamed("o_custkey", "c_custkey"), ["c_custkey"]))
query("SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R')", "anti_join")(lambda s, d: J.anti(T(s, d, "orders", ["o_orderkey"]), T(s, d, "lineitem", ["l_orderkey"], "l_returnflag = 'R'").withColumnRenamed("l_orderkey", "o_orderkey"), ["o_orderkey"]))
query("SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey < b.n_regionkey", "theta_nation")(lambda s, d: J.theta_join(T(s, d, "nation").select(F.col("n_name").alias("a"), F.col("n_regionkey").alias("ra")), T(s, d, "nation").select(F.col("n_name").alias("b"), F.col("n_regionkey").alias("rb")), F.col("ra") < F.col("rb"), 10_000).select("a", "b"))
query("SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey", "outer_join")(lambda s, d: J.outer(T(s, d, "customer", ["c_custkey"]), T(s, d, "orders", ["o_orderkey", "o_custkey"]).withColumnRenamed("o_custkey", "c_custkey"), ["c_custkey"], "left"))


@query("SELECT event_id, p_partkey FROM events JOIN part ON value BETWEEN p_size * 2 AND p_size * 2 + 1")
def range_join_events(s: SparkSession, d: str) -> DataFrame:
    bands = T(s, d, "part", ["p_partkey", "p_size"]).select("p_partkey", (F.col("p_size") * 2).cast("double").alias("lo"), (F.col("p_size") * 2 + 1).cast("double").alias("hi"))
    return J.range_join(T(s, d, "events", ["event_id", "value"]), bands, "value", "lo", "hi", 4.0).select("event_id", "p_partkey")


@query("SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def interval_join_events(s: SparkSession, d: str) -> DataFrame:
    side = lambda kind, i, t: T(s, d, "events", None, f"event_type = '{kind}'").select("user_id", F.col("event_id").alias(i), F.col("ts").alias(t))
    return J.interval_join(side("click", "click_id", "lts"), side("purchase", "purchase_id", "rts"), ["user_id"], "lts", "rts", 7200).select("click_id", "purchase_id")


@query("SELECT p.event_id, (SELECT v.event_id FROM events v WHERE v.user_id = p.user_id AND v.event_type = 'view' AND v.ts <= p.ts ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) AS view_id FROM events p WHERE p.event_type = 'purchase'")
def asof_view_purchase(s: SparkSession, d: str) -> DataFrame:
    e = T(s, d, "events", ["event_id", "user_id", "ts", "event_type"])
    views = e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view_id"))
    buys = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    return J.asof(buys, views.withColumn("ord", F.col("view_id")), ["user_id"], "ts", ["view_id"], ["ord"]).select("event_id", "view_id")


_Y = lambda y: f"SELECT l_partkey FROM lineitem WHERE year(l_shipdate) = {y}"


def _year(s: SparkSession, d: str, y: int) -> DataFrame:
    return T(s, d, "lineitem", ["l_partkey", "l_shipdate"]).where(F.year("l_shipdate") == y).select("l_partkey")


query(f"WITH e AS ({E0}) SELECT src, dst FROM e UNION SELECT dst, src FROM e", "union_edges")(lambda s, d: W.symmetric(W.part_next(s, d, 0)))
query(f"{_Y(1995)} INTERSECT {_Y(1996)}", "intersect_parts")(lambda s, d: R.intersect(_year(s, d, 1995), _year(s, d, 1996)))
query(f"{_Y(1995)} EXCEPT {_Y(1996)}", "except_parts")(lambda s, d: R.minus(_year(s, d, 1995), _year(s, d, 1996)))
query(f"{_Y(1995)} EXCEPT ALL {_Y(1996)}", "except_all_parts")(lambda s, d: R.minus(_year(s, d, 1995), _year(s, d, 1996), bag=True))
query("SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY CUBE (c_mktsegment, c_nationkey)", "cube_segment")(lambda s, d: R.cube(T(s, d, "customer", ["c_mktsegment", "c_nationkey"]), ["c_mktsegment", "c_nationkey"], {"n": F.count("*")}))
query("SELECT n_regionkey, n_nationkey, count(*) AS n FROM nation JOIN supplier ON s_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)", "rollup_geo")(lambda s, d: R.rollup(T(s, d, "nation", ["n_nationkey", "n_regionkey"]).join(T(s, d, "supplier", ["s_nationkey"]), F.col("n_nationkey") == F.col("s_nationkey")), ["n_regionkey", "n_nationkey"], {"n": F.count("*")}))
query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", "grouping_sets_orders")(lambda s, d: R.grouping_sets(T(s, d, "orders", ["o_orderstatus", "o_orderpriority"]), [["o_orderstatus"], ["o_orderpriority"], []], {"n": F.count("*")}))
query("SELECT user_id, nullif(count(*) FILTER (event_type = 'click'), 0) AS click, nullif(count(*) FILTER (event_type = 'view'), 0) AS view, nullif(count(*) FILTER (event_type = 'purchase'), 0) AS purchase FROM events GROUP BY user_id", "pivot_events")(lambda s, d: R.pivot(T(s, d, "events", ["user_id", "event_type"]), "user_id", "event_type", ["click", "view", "purchase"], F.count(F.lit(1))))
query(None, "approx_sources")(lambda s, d: R.n_distinct(W.part_next(s, d, 49), ["src"], approx=True))
query("SELECT count(DISTINCT l_suppkey) AS n FROM lineitem", "exact_suppliers")(lambda s, d: R.n_distinct(T(s, d, "lineitem", ["l_suppkey"]), ["l_suppkey"]))
query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, CAST(rank() OVER (PARTITION BY l_orderkey ORDER BY l_quantity DESC) AS INTEGER) AS rank FROM lineitem", "window_rank")(lambda s, d: R.rank_in(T(s, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity"]), ["l_orderkey"], [F.desc("l_quantity")], "rank"))
query("SELECT event_id, user_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS neighbor FROM events", "window_lag")(lambda s, d: R.neighbor(T(s, d, "events", ["event_id", "user_id", "ts"]), ["user_id"], ["ts", "event_id"], "event_id", -1).drop("ts"))
query("SELECT event_id, user_id, CAST(coalesce(sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS prefix FROM events", "window_prefix")(lambda s, d: R.prefix_sum(T(s, d, "events", ["event_id", "user_id", "ts"]), ["user_id"], ["ts", "event_id"], "event_id").drop("ts"))
query("SELECT event_id, user_id, max(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS moving FROM events", "window_moving")(lambda s, d: R.moving(T(s, d, "events", ["event_id", "user_id", "ts"]), ["user_id"], ["ts", "event_id"], "event_id", 3, F.max).drop("ts"))
query(f"SELECT src AS node, count(*) AS degree FROM ({E0}) GROUP BY src ORDER BY degree DESC, node LIMIT 10", "topk_degree")(lambda s, d: R.top_k(G.degrees(W.part_next(s, d, 0)), [F.desc("degree"), "node"], 10))
query("SELECT c_nationkey, c_custkey, c_acctbal FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS k FROM customer) WHERE k <= 3", "topk_per_nation")(lambda s, d: R.top_k(T(s, d, "customer", ["c_nationkey", "c_custkey", "c_acctbal"]), [F.desc("c_acctbal"), "c_custkey"], 3, ["c_nationkey"]))
query("SELECT page_id, lower(regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)', 1)) AS host FROM pages", "string_hosts")(lambda s, d: T(s, d, "pages", ["page_id", "url"]).select("page_id", C.url_host(F.col("url")).alias("host")))
query("""SELECT page_id, CAST(len(regexp_extract_all(coalesce(html, ''), 'href="([^"]*)"', 1)) AS BIGINT) AS links, regexp_extract_all(coalesce(html, ''), 'href="([^"]*)"', 1)[1] AS first_link FROM pages""", "html_links")(lambda s, d: T(s, d, "pages", ["page_id", "html"]).select("page_id", F.size(C.html_links(F.col("html"))).cast("long").alias("links"), F.get(C.html_links(F.col("html")), 0).alias("first_link")))
query("SELECT event_id, json_extract_string(props, '$.k') AS k FROM events", "json_props")(lambda s, d: T(s, d, "events", ["event_id", "props"]).select("event_id", C.json_field(F.col("props"), "k").alias("k")))
query(f"SELECT a.vec_id AS a, b.vec_id AS b, round({_COS}, 6) AS cosine FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1", "array_cosine")(lambda s, d: (lambda v: v.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x")).join(v.select((F.col("vec_id") - 1).alias("a"), F.col("vec_id").alias("b"), F.col("embedding").alias("y")), "a").select("a", "b", F.round(C.cosine(F.col("x"), F.col("y")), 6).alias("cosine")))(T(s, d, "embeddings", ["vec_id", "embedding"])))
query("SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(year(o_orderdate) AS INTEGER) AS year, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders", "date_parts")(lambda s, d: T(s, d, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.to_date(C.month_of(F.col("o_orderdate"))).alias("month"), F.year("o_orderdate").alias("year"), C.days_between(F.col("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("days")))
query(f"SELECT o_orderkey, CAST((o_orderkey::HUGEINT * {C.MIX}) % 4294967296 AS BIGINT) AS mix, {_rank_sql('o_orderkey', 32)} AS rank FROM orders", "math_mix")(lambda s, d: T(s, d, "orders", ["o_orderkey"]).select("o_orderkey", C.radix_mix(F.col("o_orderkey")).alias("mix"), C.radix_rank(F.col("o_orderkey"), 32).alias("rank")))
query(f"WITH e AS ({E4}), p AS (SELECT min(src) AS s FROM e) SELECT a.src AS n0, a.dst AS n1, b.dst AS n2 FROM e a JOIN e b ON a.dst = b.src, p WHERE a.src = p.s AND b.dst <> a.src", "paths_two_hops")(lambda s, d: (lambda e: G.paths(e, e.agg(F.min("src")).first()[0], 2).select(F.col("path")[0].alias("n0"), F.col("path")[1].alias("n1"), F.col("path")[2].alias("n2")))(W.part_next(s, d, 50)))
query(f"SELECT src, CAST(count(*) AS BIGINT) AS n, min(dst) AS first FROM ({E0}) GROUP BY src", "adjacency_lists")(lambda s, d: G.adjacency(W.part_next(s, d, 0)).select("src", F.size("neighbours").cast("long").alias("n"), F.col("neighbours")[0].alias("first")))



# ---------------------------------------------------------------- files and registered functions
def _through(s: SparkSession, d: str, fmt: str, read: Callable) -> DataFrame:
    """All part edges, written in a format and read back."""
    path = scratch_path(s, f"edges-{fmt}")
    write_relation(W.part_next(s, d, 0), path, fmt)
    return read(s, path)


def _matrix_market(s: SparkSession, d: str) -> DataFrame:
    path, e = scratch_path(s, "edges-mtx"), W.part_next(s, d, 0)
    head = s.createDataFrame([(0, "%%MatrixMarket matrix coordinate pattern general"), (1, "0 0 0")], "_at int, value string")
    lines = head.union(e.select(F.lit(2), F.concat_ws(" ", "src", "dst")))
    lines.repartition(1).sortWithinPartitions("_at").select("value").write.text(path)  # one file, as the format is
    return read_matrix_market(s, path)


query(E0, "source_edge_list")(lambda s, d: _through(s, d, "edges", read_edge_list))
query(E0, "source_matrix_market")(_matrix_market)
for _fmt in ("csv", "json", "orc", "parquet"):
    query(E0, f"source_{_fmt}")(lambda s, d, f=_fmt: _through(s, d, f, lambda s, p: read_relation(s, p, f, "src long, dst long")))


@query("SELECT range AS id, range % 97 AS low FROM range(1000)")
def source_facts(s: SparkSession, d: str) -> DataFrame:
    return facts(s, [(i, i % 97) for i in range(1000)], "id long, low long")


@query(f"SELECT {_rank_sql('src')} AS rank, src, dst FROM ({E0})")
def sink_by_rank(s: SparkSession, d: str) -> DataFrame:
    """Staged by rank and read back."""
    staged = W.part_next(s, d, 0).withColumn("dest_rank", C.radix_rank(F.col("src"), P))
    return X.read_by_rank(s, X.write_by_rank(staged), P).select(F.col("dest_rank").alias("rank"), "src", "dst")


@query("SELECT l_partkey, max(l_quantity) AS most FROM lineitem GROUP BY l_partkey")
def lattice_most_quantity(s: SparkSession, d: str) -> DataFrame:
    register_lattice("greatest", max, lambda a, b: a <= b)
    return lattice_aggregate(T(s, d, "lineitem", ["l_partkey", "l_quantity"]), ["l_partkey"], "l_quantity", "greatest").select("l_partkey", F.col("l_quantity").alias("most"))


@query(f"SELECT DISTINCT src, dst FROM ({_tc(E13)})")
def udtf_closure_trade(s: SparkSession, d: str) -> DataFrame:
    """All that is reached from each nation, by a registered table function."""
    e = W.trade_top2(s, d)
    closure_of(s, e, "recql_reached")
    e.select("src").distinct().createOrReplaceTempView("recql_starts")
    return s.sql("SELECT s.src, t.node AS dst FROM recql_starts s, LATERAL recql_reached(s.src) t")


# ---------------------------------------------------------------- streams
query("SELECT CAST(time_bucket(INTERVAL 1 DAY, ts) AS TIMESTAMP) - to_hours(12 * CAST(h AS INTEGER)) + CASE WHEN date_part('hour', ts) >= 12 THEN INTERVAL 12 HOUR ELSE INTERVAL 0 HOUR END AS window_start, event_type, count(*) AS n FROM events, range(2) r(h) GROUP BY 1, 2", "stream_sliding_counts")(lambda s, d: windows.drain(windows.window_counts(windows.read_events(s, f"{d}/events.parquet"), "1 day", "12 hours", by=["event_type"])).withColumn("window_start", F.col("window_start").cast("timestamp_ntz")))
query("SELECT date_trunc('day', ts) AS window_start, event_type, count(*) AS n FROM events GROUP BY 1, 2", "stream_tumbling_counts")(lambda s, d: windows.drain(windows.window_counts(windows.read_events(s, f"{d}/events.parquet"), "1 day", by=["event_type"])).withColumn("window_start", F.col("window_start").cast("timestamp_ntz")))


@query("WITH g AS (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS s FROM events), k AS (SELECT user_id, ts, sum(s) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM g) SELECT user_id, min(ts) AS session_start, count(*) AS n FROM k GROUP BY user_id, g")
def stream_sessions(s: SparkSession, d: str) -> DataFrame:
    return windows.drain(windows.sessions(windows.read_events(s, f"{d}/events.parquet"), "6 hours")).withColumn("session_start", F.col("session_start").cast("timestamp_ntz"))


def _batches(s: SparkSession, d: str, n: int = 4) -> str:
    """Edges of the event day chains as `n` files."""
    path = scratch_path(s, "edge-stream")
    W.event_day_chain(s, d).repartition(n, "src").write.parquet(path)
    return path


query(TC2, "stream_incremental_tc")(lambda s, d: incremental.run_incremental(s, _batches(s, d), "closure"))
query("WITH k AS (SELECT user_id AS c, CAST(ts AS DATE) AS d, event_id AS o FROM events), g AS (SELECT c, d, min_by(o, o) AS m FROM k GROUP BY c, d HAVING count(*) >= 2) SELECT o AS node, m AS component FROM k JOIN g USING (c, d)", "stream_incremental_wcc")(lambda s, d: incremental.run_incremental(s, _batches(s, d), "components"))
