"""Vector search and url verdicts, against brute force."""

import numpy as np
from pyspark.sql import functions as F

from recql.llm import url_filter as U
from recql.llm import vector_search as V
from recql.llm.queries import ORACLE_SQL, QUERIES

from ..oracle import assert_same

SF = "/root/testdata/sf0.01"


def test_recall_and_scores(spark):
    rows = {r["vec_id"]: np.array(r["embedding"], np.float64) for r in spark.read.parquet(f"{SF}/embeddings.parquet").collect()}
    ids = np.array(sorted(rows))
    x = np.stack([rows[i] for i in ids])
    got = {}
    for r in QUERIES["op1_prefix_forest_ann"](spark, SF).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert set(got) == {i for i in ids.tolist() if i % 20 == 0}
    hits = 0
    for q, found in got.items():
        s = x @ rows[q]
        order = [i for i in ids[np.lexsort((ids, -s))].tolist() if i != q][:20]
        found.sort()
        assert [r for r, _, _ in found] == list(range(1, 21)) and all(abs(score - rows[q] @ rows[v]) < 1e-12 for _, v, score in found)
        hits += len(set(order) & {v for _, v, _ in found})
    assert hits >= 0.9 * 20 * len(got)


def test_longest_prefixes_with_a_constant_number_of_candidates(spark, monkeypatch):
    """Data with structure: descent below the counted prefixes finds neighbours among few candidates."""
    monkeypatch.setattr(V, "BLOCK", 64)
    monkeypatch.setattr(V, "COUNTED", 3)
    rng = np.random.default_rng(4)
    centres = rng.standard_normal((60, 24))
    x = np.float32(np.repeat(centres, 40, 0) + 0.05 * rng.standard_normal((2400, 24)))
    df = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<float>")
    got = V.nearest(df, F.col("vec_id") % 20 == 0, k=10, candidates=1200).collect()
    y = x.astype(np.float64)
    want = {q: [j for j in np.argsort(-(y @ y[q]), kind="stable") if j != q][:10] for q in range(0, 2400, 20)}
    assert len(got) == 1200 and sum(r["vec_id"] in want[r["query_id"]] for r in got) >= 0.9 * 1200


def test_held_prefixes_equal_plain_counts():
    import pandas as pd

    rng = np.random.default_rng(1)
    s = rng.integers(0, 1 << 32, 500) >> rng.integers(0, 30, 500)
    q = s[:20] ^ (1 << rng.integers(0, 20, 20))
    part = pd.DataFrame({"_id": np.arange(520), "_string": np.concatenate([s, q]), "_level": [-1] * 500 + [3] * 20})
    held = V._held_below(3)(part)
    got = {(i, d): n for i, d, n in zip(held["_id"], held["_depth"], held["n"], strict=True)}
    want = {(500 + i, d): n for i in range(20) for d in range(4, 33) if (n := sum(int(a) >> (32 - d) == int(q[i]) >> (32 - d) for a in s))}
    assert got == want


def test_best_products_with_many_ties():
    v = np.array([[1.0, 0.0], [0.0, 1.0], [-1.0, 0.0], [0.0, 1.0], [0.6, 0.8]] * 3)
    ids = np.array([9, 3, 8, 1, 7, 14, 12, 11, 2, 4, 20, 5, 6, 0, 13])
    row, got, score = V.best_of(np.array([[1.0, 1.0], [0.0, -1.0]]), v, ids, 6)
    for r, q in enumerate(([1.0, 1.0], [0.0, -1.0])):
        want = sorted(range(15), key=lambda i: (-float(v[i] @ q), ids[i]))[:6]
        assert got[row == r].tolist() == [ids[i] for i in want] and np.allclose(score[row == r], [v[i] @ q for i in want])


def test_one_odd_first_row_hides_nothing(spark):
    rows = [(0, [1.0])] + [(i, [1.0, float(i)]) for i in range(1, 41)]
    for order in (rows, rows[::-1]):
        df = spark.createDataFrame(order, "vec_id long, embedding array<float>").coalesce(1).withColumn("_id", F.lit("x")).withColumn("_v", F.lit(None).cast("int"))
        got = V.nearest(df, F.col("vec_id") % 20 == 0, k=3).collect()
        assert sorted((r["query_id"], r["rank"], r["vec_id"]) for r in got) == [(20, 1, 40), (20, 2, 39), (20, 3, 38), (40, 1, 39), (40, 2, 38), (40, 3, 37)]


def test_ties_odd_vectors_and_lengths(spark):
    rows = [(i, [1.0, 0.0]) for i in range(30)] + [(40, [0.5, 0.5]), (41, None), (42, [0.0, 0.0]), (43, [1.0, None]), (44, [float("nan"), 1.0]), (45, [1.0]), (None, [1.0, 0.0]), (60, [3.0, 0.0]), (60, [3.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = V.nearest(df, F.col("vec_id") % 20 == 0, k=5)
    by = {}
    for r in got.orderBy("query_id", "rank").collect():
        by.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    assert [v for v, _ in by[0]] == [60, 1, 2, 3, 4] and [v for v, _ in by[20]] == [60, 0, 1, 2, 3]
    assert [v for v, _ in by[60]] == [0, 1, 2, 3, 4] and set(by) == {0, 20, 40, 60}
    assert V.nearest(df.limit(0), F.lit(True)).count() == 0
    assert V.nearest(df.where("vec_id in (40, 1)"), F.lit(True)).count() == 2


def test_a_third_of_all_in_one_shard(spark, monkeypatch):
    """Shards are split by count, so crowded prefixes lose nothing."""
    monkeypatch.setattr(V, "BLOCK", 32)
    rng = np.random.default_rng(2)
    x = rng.standard_normal((600, 16))
    x[:200] = x[0] + rng.standard_normal((200, 16)) * 0.01
    df = spark.createDataFrame([(i, [float(v) for v in np.float32(r)]) for i, r in enumerate(x)], "vec_id long, embedding array<float>")
    got = V.nearest(df, F.col("vec_id") % 20 == 0, k=10, share=5.0).collect()
    y = np.float32(x).astype(np.float64)
    hits = sum(r["vec_id"] in {j for j in np.argsort(-(y @ y[r["query_id"]])) [:11] if j != r["query_id"]} for r in got)
    assert len(got) == 300 and hits >= 0.97 * 300


def test_urls_same_as_sql(spark):
    assert_same(spark, "op8_url_filter", QUERIES, ORACLE_SQL, SF)


def page(i, url, canonical=None, refresh=None):
    html = f'<link href="{canonical}" rel="canonical">' if canonical else ""
    return (i, url, html + (f"<META http-equiv='refresh' content='0; url={refresh}'>" if refresh else ""))


def test_aliases_and_precedence(spark):
    pages = [
        page(1, "https://a.com/en/x"), page(2, "https://mirror.example/x", canonical="https://A.com/en/x#top"), page(3, "http://short.example/1", refresh="/x2"), page(4, "http://short.example/x2", canonical="https://mirror.example/x"),
        page(5, "https://b.example.com/en/7"), page(6, "https://q.example/1", canonical="https://b.example.com/en/7"), page(7, "https://q.example/2", canonical="https://b.com/en/z"), page(8, "https://b.com/en/z", canonical="https://b.example.com/en/7"),
        page(9, None), page(10, "no address"), page(11, ""), page(12, "https://alone.example/"),
    ]
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    v = {r["page_id"]: (r["rule"], r["verdict"]) for r in U.judge_urls(df).collect()}
    assert v[1] == ("com/en/", "block") and [v[i] for i in (2, 3, 4)] == [(None, "block")] * 3
    assert v[5] == ("example.com/en/7", "allow") and v[6] == v[7] == (None, "allow") and v[8] == ("com/en/", "block")
    assert all(v[i] == (None, "allow") for i in (9, 10, 11, 12))
    moved = spark.createDataFrame([("https://alone.example/", "https://a.com/en/x")], "source string, target string")
    assert {r["page_id"]: r["verdict"] for r in U.judge_urls(df, redirects=moved).collect()}[12] == "block"
    assert U.judge_urls(df.limit(0)).count() == 0 and U.judge_urls(df.union(df)).count() == 24


def test_joined_rules_equal_inline(spark):
    df = spark.read.parquet(f"{SF}/pages.parquet")
    table = spark.createDataFrame(U.RULES, "verdict string, rule string")
    assert U.judge_urls(df).exceptAll(U.judge_urls(df, table)).isEmpty()


def test_rules_fit_link_ends_that_are_no_pages(spark):
    tag = '<link rel="canonical" href="{}">'.format
    rows = [(1, "http://a.net/x", tag("http://a.org/es/x")), (2, "http://b.com/en/y", ""), (3, "http://b.net/y", tag("http://b.com/en/y") + tag("http://example.com/en/7")), (4, "http://c.net/z", "")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    moved = spark.createDataFrame([("http://c.net/z", "http://c.org/es/z")], "source string, target string")
    table = spark.createDataFrame(U.RULES, "verdict string, rule string")
    for rules in (U.RULES, table):
        got = {r["page_id"]: (r["rule"], r["verdict"]) for r in U.judge_urls(df, rules, moved).collect()}
        assert got == {1: (None, "block"), 2: ("com/en/", "block"), 3: (None, "allow"), 4: (None, "block")}


def test_rules_without_slash_and_with_two_verdicts(spark):
    rows = [(1, "https://a.example.com/x"), (2, "https://b.org"), (3, "https://b.org/p/q"), (4, None), (5, "https://c.net/z"), (6, "//nothing")]
    pages = spark.createDataFrame([(i, u, None, "extra", "h") for i, u in rows], "page_id long, url string, html string, rule string, host string")
    rules = [("block", "example.com"), ("allow", "b.org/p"), ("block", "b.org/p"), ("block", "B.org"), ("block", "c.net/z"), ("allow", "c.net/z")]
    want = [(1, "example.com", "block"), (2, "B.org", "block"), (3, "b.org/p", "allow"), (4, None, "allow"), (5, "c.net/z", "allow"), (6, None, "allow")]
    for given in (rules, rules[::-1], spark.createDataFrame(rules, "verdict string, rule string")):
        assert sorted((r["page_id"], r["rule"], r["verdict"]) for r in U.judge_urls(pages, given).collect()) == want


def test_very_long_html(spark):
    html = "<p>x</p>" * 200_000 + "<link rel='canonical' href='http://x.org/es/1'>"
    pages = spark.createDataFrame([(1, "http://y.com/a", html), (2, "http://z.com/", html[:-60])], "page_id long, url string, html string")
    assert {r["page_id"]: r["verdict"] for r in U.judge_urls(pages).collect()} == {1: "block", 2: "allow"}
