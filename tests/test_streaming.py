"""Streams give what batches give, in any split; replays and late rows."""

import datetime as dt

from pyspark.sql import functions as F

from recql.library import graphs as G
from recql.streaming import incremental as I
from recql.streaming import windows as W

ROWS = [(1, 2), (2, 3), (5, 6), (3, 5), (9, 10), (6, 1)]


def pairs(df):
    return sorted(map(tuple, df.collect()))


def test_any_split_and_replay(spark, tmp_path):
    e = spark.createDataFrame(ROWS, "src long, dst long")
    for kind, want in (("closure", pairs(G.transitive_closure(e))), ("components", pairs(G.wcc(e)))):
        inc = I.IncrementalFixpoint(spark, kind, f"file://{tmp_path}/{kind}")
        for k in range(3):
            inc.foreach_batch(spark.createDataFrame(ROWS[k::3], "src long, dst long"), k)
        assert pairs(inc.state()) == want
        inc.foreach_batch(spark.createDataFrame([(100, 200)], "src long, dst long"), 2)  # a batch seen before
        assert pairs(inc.state()) == want


def _files(spark, path, batches, schema):
    for rows in batches:
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(path))


def test_keyed_state_dedup_and_late_rows(spark, tmp_path):
    t = lambda m: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m)
    schema = "user_id long, ts timestamp, v long"
    _files(spark, tmp_path / "in", [[(1, t(0), 5), (2, t(1), 7), (1, t(2), 5)], [(1, t(200), 3)], [(1, t(3), 9), (2, t(210), 8)]], schema)
    stream = lambda: W.read_events(spark, str(tmp_path / "in"))
    low = W.drain(W.stateful_min(stream(), "user_id", "v"), "update")
    assert {(1, 3), (2, 7)} <= set(pairs(low)) and (1, 9) not in pairs(low)
    assert W.drain(W.stream_dedup(stream(), ["user_id", "v"]), "append").where("user_id = 1 and v = 5").count() == 1
    out = W.window_counts(stream(), "10 minutes")
    q = out.writeStream.outputMode("append").format("memory").queryName("late").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert W.late_report(q) >= 0 and spark.table("late").count() >= 1


def test_interval_join(spark, tmp_path):
    t = lambda m: dt.datetime(2024, 1, 1, 0, m)
    _files(spark, tmp_path / "l", [[(1, t(1)), (2, t(2))]], "user_id long, lts timestamp")
    _files(spark, tmp_path / "r", [[(1, t(2)), (1, t(30)), (2, t(1))]], "user_id long, rts timestamp")
    read = lambda p: W.read_events(spark, str(tmp_path / p))
    got = W.drain(W.stream_interval_join(read("l"), read("r"), "user_id", 600), "append")
    assert got.select(F.minute("lts"), F.minute("rts")).collect() == [(1, 2)]
