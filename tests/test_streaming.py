"""A stream over files gives what the batch gives; windows are mined as they close."""

import pytest
from pyspark.sql import functions as F

from heavysets.functions.weights import weights_random
from heavysets.model import Thresholds
from heavysets.plans.sharded import cutoff_growth
from heavysets.streaming import baskets as S


@pytest.fixture(scope="module")
def events(spark):
    path = "/root/testdata/sf0.001/events.parquet"
    return spark.read.parquet(path).select("event_id", "ts", "user_id", "event_type")


def test_windows_and_sessions(spark, events, tmp_path):
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    for name, make in (("w", lambda e: S.window_baskets(e, "1 day", late="40 days")), ("s", lambda e: S.sessions(e, "6 hours", late="40 days")), ("i", lambda e: S.item_support_by_window(e, "1 day", "40 days"))):
        stream = S.stream_events(spark, str(tmp_path / "in"), events.schema)
        q = make(stream).writeStream.format("memory").queryName(f"out_{name}").outputMode("complete" if name != "s" else "append").trigger(availableNow=True).start()
        q.awaitTermination(120)
        got = {tuple(map(str, r)) for r in spark.table(f"out_{name}").collect()}
        want = {tuple(map(str, r)) for r in make(events).collect()}
        assert got <= want if name == "s" else got == want


def test_repeats_are_dropped(spark, events, tmp_path):
    events.union(events).coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = S.first_seen(S.stream_events(spark, str(tmp_path / "in"), events.schema), "40 days")
    q = stream.writeStream.format("memory").queryName("once").trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("once").count() == events.select("event_id").distinct().count()


def test_mining_closed_windows(spark, events, tmp_path):
    closed = S.window_baskets(events, "7 days")
    closed.filter(F.col("start") < "2024-01-20").coalesce(1).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(closed.schema).parquet(str(tmp_path / "in"))
    w = weights_random(events.select(F.col("event_type").alias("item")), 1000, 2000)
    t = Thresholds(5, 1.1, 7)
    q = S.mine_closed_windows(stream, w, t, cutoff_growth, str(tmp_path / "out"), str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(200)
    got = {(str(r["start"]), r["itemset"], r["support"]) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    want = set()
    for r in closed.filter(F.col("start") < "2024-01-20").select("start").distinct().collect():
        one = closed.filter(F.col("start") == F.lit(r["start"])).select(F.col("user_id").alias("tid"), "items")
        want |= {(str(r["start"]), x["itemset"], x["support"]) for x in cutoff_growth(one, w, t).collect()}
    assert got == want and got


def test_supports_decay(spark, events, tmp_path):
    for i, part in enumerate(("event_id % 3 = 0", "event_id % 3 = 1", "event_id % 3 = 2")):
        events.filter(part).coalesce(1).write.parquet(str(tmp_path / f"in/{i}"))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    half = 86400.0 * 3
    q = S.decaying_supports(stream, half, "40 days").writeStream.format("memory").queryName("decayed").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination(200)
    rows = [(r["event_type"], r["ts"].timestamp()) for r in events.select("event_type", F.col("ts").cast("timestamp").alias("ts")).collect()]
    last = {}
    for r in spark.table("decayed").collect():
        last[r["item"]] = max(last.get(r["item"], (0, 0)), (r["at"], r["support"]))
    for item, (at, support) in last.items():
        times = [t for i, t in rows if i == item]
        assert max(times) == pytest.approx(at)
        assert support == pytest.approx(sum(0.5 ** ((max(times) - t) / half) for t in times), rel=1e-6)
    assert len(last) == 5


def test_late_rows_are_counted(spark, tmp_path):
    for i, rows in enumerate(([(1, "2024-01-10 00:00:00"), (1, "2024-01-10 01:00:00")], [(1, "2024-01-20 00:00:00")], [(2, "2024-01-01 00:00:00"), (2, None), (2, "2024-01-20 02:00:00")])):
        spark.createDataFrame(rows, "user_id long, ts string").selectExpr("user_id", "cast(ts AS timestamp) AS ts", "'x' AS event_type").coalesce(1).write.parquet(str(tmp_path / f"in/{i}"))
    schema = spark.read.parquet(str(tmp_path / "in/0")).schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    out = S.window_baskets(S.observed(stream), "1 day", late="1 hour")
    q = out.writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(200)
    import json

    progress = [json.loads(p.json) if hasattr(p, "json") else p for p in q.recentProgress]
    assert S.late_rows(progress) >= 1
    assert sum(p["observedMetrics"].get("events", {}).get("rows", 0) for p in progress) == 6
    assert sum(p["observedMetrics"].get("events", {}).get("without_time", 0) for p in progress) == 1


def test_mean_weight_and_sketched_counts(spark):
    from heavysets.functions.sqlapi import register

    register(spark)
    rows = "FROM VALUES (1000L), (1500L), (1700L) AS t(w)"
    assert spark.sql(f"SELECT mean_weight(w) AS m {rows}").first()["m"] == pytest.approx(spark.sql(f"SELECT avg(w) / 1000 AS m {rows}").first()["m"])
    import __spark_entry__ as entry

    r = entry.queries()["distinct_counts_approximate"](spark, "/root/testdata/sf0.001").first()
    assert all(abs(r[f"{c}_about"] - r[c]) <= max(1, 0.06 * r[c]) for c in ("user_id", "props"))
