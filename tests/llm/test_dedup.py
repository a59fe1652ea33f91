"""Exact and near copies, against plain Python over the same rows."""

import hashlib
import random

import pytest
from pyspark.sql import functions as F

from recql.llm import exact_dedup as E
from recql.llm import near_dedup as N
from recql.llm.queries import ORACLE_SQL, QUERIES

from ..oracle import DATA, assert_same


def shingles(text, k=5):
    import re

    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())


def classes(docs, percent):
    """{id: smallest id reachable} by comparing all pairs."""
    up = {i: i for i, _ in docs}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    sets = {i: shingles(t) for i, t in docs}
    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            x, y = sets[a], sets[b]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                p, q = find(a), find(b)
                up[max(p, q)] = min(p, q)
    return {i: find(i) for i in ids}


def test_exact_same_as_sql(spark):
    assert_same(spark, "op6_exact_dedup", QUERIES, ORACLE_SQL)


@pytest.mark.parametrize("budget", [500_000, 0])
def test_exact_odd_rows_and_both_ways(spark, odd_docs, budget):
    got = [tuple(r) for r in E.exact_dedup(odd_docs, broadcast_groups=budget).collect()]
    assert sorted(got, key=str) == sorted([(1, 2, 2, False), (2, 2, 2, True), (3, 3, 3, True), (3, 3, 3, True), (None, 3, 3, False), (5, 5, 1, True), (6, 6, 1, True), (7, 7, 1, True)], key=str)


def test_exact_smallest_and_stage(spark, make_docs, empty_docs):
    docs = make_docs(["x", "y", "x", "x"])
    assert {r["keep_id"] for r in E.exact_dedup(docs, keep="min").where("group_size = 3").collect()} == {0}
    assert sorted(r["doc_id"] for r in E.drop_copies(docs).collect()) == [1, 3]
    assert E.exact_dedup(empty_docs).count() == 0 and E.drop_copies(empty_docs).columns == empty_docs.columns


def test_same_length_and_prefix_differ_later(spark, make_docs):
    a = "p" * 400
    got = E.exact_dedup(make_docs([a + "1", a + "2", a + "1"]), carry={"h": F.sha2("text", 256)})
    assert sorted((r["doc_id"], r["keep_id"], r["h"]) for r in got.collect()) == [(i, k, hashlib.sha256((a + c).encode()).hexdigest()) for i, k, c in ((0, 2, "1"), (1, 1, "2"), (2, 2, "1"))]


def near(df, **k):
    return {r["doc_id"]: r["component_id"] for r in N.near_duplicates(df, **k).collect()}


def test_near_copies_against_all_pairs(spark, make_docs, prose):
    r = random.Random(5)
    texts = []
    for g in range(6):
        base = prose(g, 120).split()
        for _ in range(7):
            w = list(base)
            for _ in range(r.randint(0, 5)):
                w[r.randrange(len(w))] = "zz" + str(r.random())
            texts.append(" ".join(w))
    texts += [prose(99 + i, 60) for i in range(20)] + ["one two", "ONE  two", "three", None, "", " "]
    docs = make_docs(texts)
    for percent in (85, 80):
        assert near(docs, percent=percent) == classes(list(enumerate(texts)), percent)


def test_near_large_group_of_loose_copies(spark, make_docs, prose):
    """A chain of edits: neighbours are close, ends are not; one bucket holds many."""
    base = prose(1, 150).split()
    texts = []
    for i in range(150):
        base[(i * 13) % 150] = f"e{i}"
        texts.append(" ".join(base))
    assert near(make_docs(texts), percent=85) == classes(list(enumerate(texts)), 85)


def test_near_odd_rows(spark, odd_docs, empty_docs):
    rows = [tuple(r) for r in N.near_duplicates(odd_docs).select("doc_id", "n_shingles", "component_id", "kept").collect()]
    by = {r[0]: r for r in rows if r[0] is not None}
    assert by[1][1:] == (0, 1, True) and by[2][1:] == (0, 2, True) and by[3][1:] == (1, 3, True) and by[6][1] == 0 and by[5][1] == 977
    assert N.near_duplicates(empty_docs).count() == 0 and N.drop_near_copies(empty_docs).columns == empty_docs.columns


def test_near_whole_table(spark):
    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{DATA}/documents.parquet").select("doc_id", "text").collect()]
    got = QUERIES["op4_minhash_near_dedup"](spark, DATA).collect()
    assert {r["doc_id"]: r["component_id"] for r in got} == classes(docs, 85)
    assert all(r["n_shingles"] == len(shingles(dict(docs)[r["doc_id"]])) and r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)


ROW = "doc_id long, text string, lang string, source string, n_chars long, extra map<string,int>"


@pytest.mark.parametrize("drop", [E.drop_copies, N.drop_near_copies])
def test_no_text_goes_for_the_sake_of_another_with_its_id(spark, drop):
    rows = [(1, "same"), (2, "same"), (1, "wholly different"), (3, "x y"), (3, "x y"), (None, "x y"), (None, "only here"), (None, "only here")]
    docs = spark.createDataFrame([(i, t, f"l{k}", None, 1, {"k": k}) for k, (i, t) in enumerate(rows)], ROW)
    got = drop(docs)
    assert got.columns == docs.columns
    assert sorted((str(r["doc_id"]), r["text"]) for r in got.collect()) == sorted([("2" if drop is E.drop_copies else "1", "same"), ("1", "wholly different"), ("3", "x y"), ("None", "only here")])
    assert {r["lang"] for r in got.collect()} >= {"l2", "l3", "l6"}  # of repeated rows, the first by its other columns


@pytest.mark.parametrize("drop", [E.drop_copies, N.drop_near_copies])
def test_every_distinct_text_stays_once(spark, make_docs, drop, prose):
    r = random.Random(3)
    texts = [prose(i, 30) for i in range(25)]
    rows = [(r.randint(0, 9), r.choice(texts)) for _ in range(300)]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = [(x["doc_id"], x["text"]) for x in drop(docs).collect()]
    best = max if drop is E.drop_copies else min
    assert sorted(got) == sorted((best(i for i, t in rows if t == text), text) for text in {t for _, t in rows})


def test_near_rows_of_one_id_with_two_texts(spark, make_docs, prose):
    a, b = prose(1, 80), prose(2, 80)
    docs = spark.createDataFrame([(1, a), (2, a + " more"), (1, b), (4, b), (None, b), (None, a)], "doc_id long, text string")
    got = sorted((str(r["doc_id"]), r["component_id"], r["kept"]) for r in N.near_duplicates(docs).collect())
    assert got == sorted([("1", 1, True), ("2", 1, False), ("1", 1, True), ("4", 1, False), ("None", 1, False), ("None", 1, False)])


def test_full_comparison_in_small_blocks(spark, make_docs, prose, monkeypatch):
    """Buckets of many components, cut into blocks of few members and of few shingles."""
    monkeypatch.setattr(N, "BLOCK", 5)
    monkeypatch.setattr(N, "BLOCK_SHINGLES", 400)
    monkeypatch.setattr(N, "band_keys", lambda sig: __import__("numpy").zeros((len(sig), N.BANDS), "int64") + 7)  # one bucket holds all
    r = random.Random(8)
    texts = []
    for g in range(8):
        base = prose(g, r.randint(40, 120)).split()
        for _ in range(5):
            w = list(base)
            for _ in range(r.randint(0, 4)):
                w[r.randrange(len(w))] = f"n{r.random()}"
            texts.append(" ".join(w[: len(w) - r.randint(0, 6)]))
    links = spark.createDataFrame([], "a long, b long")
    sk = spark.createDataFrame([(i, len(shingles(t)), 1, i, t) for i, t in enumerate(texts)], "node long, size long, key long, label long, _text string")
    more = N._full_comparison(sk.drop("_text"), sk.select("node", "_text"), 5, 85)
    up = {r["node"]: r["component"] for r in N.components(links.union(more)).collect()}
    assert {i: up.get(i, i) for i in range(len(texts))} == classes(list(enumerate(texts)), 85)
