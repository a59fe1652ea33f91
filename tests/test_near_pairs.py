"""Near pairs by blocks, against the expression on every pair."""

import random

import numpy as np
from pyspark.sql import functions as F

from recql.functions.columns import cosine
from recql.functions.near_pairs import near_pairs


def test_same_as_the_expression(spark):
    r = random.Random(3)
    rows = [(i, [r.gauss(0, 1) for _ in range(8)]) for i in range(150)]
    nan, inf = float("nan"), float("inf")
    odd = [None, [0.0] * 8, [1.0, None, *[1.0] * 6], [1.0] * 5, [2.0] * 5, [], [nan, *[1.0] * 7], [inf, *[1.0] * 7], [1e-160] * 8, [3e-162] * 8, [1e-170] * 8, [1e200] * 8, [-1e160] * 8]
    rows += [(1000 + i, x) for i, x in enumerate(odd)] + [(5, rows[6][1]), (None, [1.0] * 8), (7, rows[7][1]), (-3, [0.25] * 8), (-4, [0.5] * 8)]
    df = spark.createDataFrame(rows, "id long, x array<double>")
    a, b = df.toDF("src", "x"), df.toDF("dst", "y")
    for t in (0.45, 1.0):
        want = a.join(b, F.col("src") < F.col("dst")).where(cosine(F.col("x"), F.col("y")) >= t).select("src", "dst").distinct()
        want = sorted(map(tuple, want.collect()))
        for held in (4096, 30):
            assert sorted(map(tuple, near_pairs(df, "id", "x", t, held).distinct().collect())) == want
    assert near_pairs(df.limit(0), "id", "x", 0.5).count() == 0


def test_all_pairs_of_a_few_thousand(spark):
    """Two million pairs, which the expression alone does not get through in minutes."""
    r = random.Random(5)
    rows = [(i, [r.gauss(0, 1) for _ in range(64)]) for i in range(2000)]
    got = near_pairs(spark.createDataFrame(rows, "id long, x array<double>"), "id", "x", 0.45, 700)
    x = np.array([v for _, v in rows])
    x /= np.sqrt((x * x).sum(axis=1))[:, None]
    i, j = np.nonzero(np.triu(x @ x.T, 1) >= 0.45)
    assert len(i) and sorted(map(tuple, got.collect())) == sorted(zip(i.tolist(), j.tolist(), strict=True))
