import pytest
from pyspark.sql import functions as F

from grovespan.api import match
from grovespan.sources.store import append_elements, stream_events, write_matches
from grovespan.streaming import visits as V

LONG = "3650 days"


@pytest.fixture(scope="module")
def replay(spark, sf, tmp_path_factory):
    """The events as three files, by ranges of their ids."""
    path = str(tmp_path_factory.mktemp("events"))
    ev = spark.read.parquet(f"{sf}/events.parquet")
    n = ev.count()
    for k in range(3):
        ev.where((F.col("event_id") >= k * n // 3) & (F.col("event_id") < (k + 1) * n // 3)).coalesce(1).write.mode("append").parquet(path)
    return path


def drained(df, mode, name, tmp_path):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name), q


def test_windows_equal_the_batch(spark, sf, replay, tmp_path):
    batch = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for name, f in (("tumbling", V.visits_tumbling), ("sliding", V.visits_sliding)):
        got, _ = drained(f(V.with_late_policy(stream_events(spark, replay), LONG)), "complete", name, tmp_path)
        assert got.exceptAll(f(batch)).count() == 0 and got.count() == f(batch).count()


def test_stream_joins_and_dedupe(spark, sf, replay, tmp_path):
    s = lambda: V.with_late_policy(stream_events(spark, replay), LONG)
    ev = spark.read.parquet(f"{sf}/events.parquet")
    assert drained(V.dedupe_events(s()), "append", "dedupe", tmp_path)[0].count() == ev.count()
    assert drained(V.error_then_purchase(s(), s(), "30 days"), "append", "pairs", tmp_path)[0].count() == V.error_then_purchase(ev, ev, "30 days").count()


def test_stateful_match_equals_the_batch(spark, replay, trees, tmp_path):
    text = "//visit[event[type='error' or (type='purchase' and val>50)]]"
    got, _ = drained(V.match_stateful(stream_events(spark, replay), text, LONG), "append", "stateful", tmp_path)
    assert got.count() == match(trees("visit_tree"), text, output="exists").count()


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    path = str(tmp_path / "late")
    rows = [(1, "2024-01-02 00:00:00", 1), (2, "2024-01-05 00:00:00", 1), (4, "2024-01-05 01:00:00", 1), (3, "2024-01-01 00:00:00", 1)]  # a watermark holds for rows from the batch after next
    for k, (i, ts, u) in enumerate(rows):
        spark.createDataFrame([(i, ts, u, "click", 1.0, "{}")], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(path)
    import glob
    import os
    import time

    for k, f in enumerate(sorted(glob.glob(path + "/*.parquet"), key=os.path.getmtime)):
        os.utime(f, (time.time() - 100 + k, time.time() - 100 + k))
    q = V.visits_tumbling(V.with_late_policy(stream_events(spark, path), "1 hour")).writeStream.format("memory").queryName("late").outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    dropped = sum(o.get("numRowsDroppedByWatermark", 0) for p in q.recentProgress for o in p["stateOperators"])
    assert dropped == 1


def test_stateless_filter_and_sinks(spark, sf, trees, tmp_path):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    pattern = "//b[.//b or .//a]//p"
    found = V.filter_stream(pages, pattern)
    assert found.count() == match(trees("page_tree"), pattern, output="exists").count()
    write = append_elements(str(tmp_path / "store"))
    for _ in range(2):  # a batch that comes twice is kept once
        write(trees("page_tree"), 0)
    assert spark.read.parquet(str(tmp_path / "store")).count() == 1801
    for _ in range(2):
        write_matches(found, str(tmp_path / "m"), batch_id=3)
    assert spark.read.parquet(str(tmp_path / "m")).count() == found.count()
