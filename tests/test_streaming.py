"""Streams against batch answers, with the files of the given events replayed in order."""

import pytest
from pyspark.sql import functions as F

from sparsefront.streaming import edges as stream

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    out = tmp_path_factory.mktemp("events")
    e = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in range(5):
        e.where(F.floor(F.col("event_id") / 200) == k).coalesce(1).write.mode("append").parquet(str(out))
    return str(out), e


def test_growing_distances(spark, folder, tmp_path):
    path, e = folder
    s = stream.event_stream(spark, path).select((F.col("user_id") % 40).alias("src"), (F.col("event_id") % 40).alias("dst"))
    stream.relax_stream(s, 0, str(tmp_path / "o"), str(tmp_path / "c"))
    got = {r.v: r.dist for r in stream.snapshot(spark, str(tmp_path / "o"), 5).collect()}
    adj = {}
    for r in e.select((F.col("user_id") % 40).alias("a"), (F.col("event_id") % 40).alias("b")).collect():
        adj.setdefault(r.a, set()).add(r.b)
        adj.setdefault(r.b, set()).add(r.a)
    want, front = {0: 0}, [0]
    while front:
        front = [v for u in front for v in adj.get(u, ()) if v not in want and not want.update({v: want[u] + 1})]
    assert got == want


def test_sessions_and_follow_ups(spark, folder):
    path, e = folder
    got = stream.run_once(stream.sessions(stream.event_stream(spark, path, 100)), "append")
    assert got.agg(F.sum("n")).first()[0] <= e.count()
    pairs = stream.run_once(stream.follow_ups(stream.event_stream(spark, path, 100), "click", "purchase"))
    a, b = e.where("event_type = 'click'").alias("a"), e.where("event_type = 'purchase'").alias("b")
    want = a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") >= F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("interval 1 hour")))
    assert pairs.count() == want.count()


def test_slots_round_as_the_sql_does(spark, tmp_path):
    from sparsefront import queries

    at = ["2024-01-01 00:09:59.999499", "2024-01-01 00:09:59.9995", "2024-01-01 00:10:00", "1969-12-31 23:59:59.9994", "1969-12-31 23:40:00.0006"]
    rows = spark.createDataFrame([(i, 7, "view", 1.0, t) for i, t in enumerate(at)], "event_id long, user_id long, event_type string, value double, ts string")
    rows.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    slot = 1704067200000 // 600000
    run = {q: {r[0]: r["n"] for r in queries.QUERIES[q](spark, str(tmp_path)).collect()} for q in ("op_date_slots", "op_stream_tumbling", "op_stream_sliding")}
    # milliseconds of the last two are -1 and -1199999 or -1200000; whole division goes towards zero, floor down
    assert run["op_date_slots"] == {slot: 1, slot + 1: 2, -1: 1, -2: 1}
    assert run["op_stream_tumbling"] == {slot: 1, slot + 1: 2, 0: 1, -1: 1}
    assert run["op_stream_sliding"] == {slot - 1: 1, slot: 3, slot + 1: 2, 0: 1, -1: 2, -2: 1}
