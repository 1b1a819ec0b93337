import datetime as dt
import time

import numpy as np

from tallysieve.functions.families import hash_numpy
from tallysieve.functions.seeds import HashSpec
from tallysieve.operators.sketches import sketch_by
from tallysieve.sources.tables import file_stream, table
from tallysieve.streaming import sketch_streams as st

SPEC = HashSpec.of("permtab", 11)


def test_stream_equals_batch_in_any_file_order(spark, sf_dir, tmp_path):
    events = table(spark, sf_dir, "events").select("event_type", "user_id")
    want = {r.event_type: r.hs for r in sketch_by(events, ["event_type"], "user_id", 8, SPEC).collect()}
    for name, order in (("a", "user_id"), ("b", "event_type")):
        source = str(tmp_path / f"source-{name}")
        events.repartition(3, order).write.parquet(source)
        held = st.SketchTable(spark, str(tmp_path / f"sketches-{name}"), ["event_type"], 8)
        st.bottom_k_by_batches(file_stream(spark, source, events), ["event_type"], "user_id", 8, SPEC, held, str(tmp_path / f"check-{name}"))
        assert {r.event_type: r.hs for r in held.merged().collect()} == want


def test_state_keeps_the_sketch_of_all_batches(spark, sf_dir):
    from tallysieve import workloads

    events = table(spark, sf_dir, "events")
    want = {r.event_type: ",".join(map(str, r.hs)) for r in sketch_by(events, ["event_type"], "user_id", 64, workloads.PERM).collect()}
    assert {r.event_type: r.hs for r in workloads.stream_state_sketches(spark, sf_dir).collect()} == want


def test_late_rows_are_dropped_by_windows_and_not_by_sketches(spark, tmp_path):
    day = lambda n: dt.datetime(2024, 1, 1) + dt.timedelta(days=n)
    batches = [[(k, day(k % 3)) for k in range(40)], [(k, day(20)) for k in range(5)], [(k, day(21)) for k in range(3)], [(k, day(1)) for k in range(100, 140)]]  # a batch drops by the watermark that the one before it began with
    source = str(tmp_path / "source")
    for rows in batches:
        spark.createDataFrame(rows, "user_id bigint, ts timestamp").coalesce(1).write.mode("append").parquet(source)
        time.sleep(1.1)  # files are taken in the order of their times
    like = spark.createDataFrame([], "user_id bigint, ts timestamp")
    p = 0.5
    made = st.windowed_distinct(file_stream(spark, source, like), "ts", "user_id", p, SPEC, "1 day", "1 day")
    name = "late_windows"
    made.writeStream.format("memory").queryName(name).outputMode("update").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    seen = {(r.window.start.day, r.stored) for r in spark.table(name).collect()}
    keep = lambda keys: int((hash_numpy(SPEC, np.array(list(keys), np.int64)) < SPEC.threshold(p)).sum())
    assert seen == {(1 + d, keep(k for k in range(40) if k % 3 == d)) for d in range(3)} | {(21, keep(range(5))), (22, keep(range(3)))} - {(22, 0)}


def test_rate_source_feeds_a_sample(spark, tmp_path):
    from tallysieve.operators.samples import threshold_sample
    from tallysieve.sources.tables import rate_stream

    made = threshold_sample(rate_stream(spark, 50), "value", 0.5, SPEC)
    running = made.writeStream.format("memory").queryName("rated").option("checkpointLocation", str(tmp_path / "c")).start()
    running.awaitTermination(4)
    running.stop()
    assert all(r.h < SPEC.threshold(0.5) for r in spark.table("rated").collect())


def test_sessions_of_events_whose_ids_do_not_follow_their_times(spark, sf_dir, tmp_path):
    """Copies with shifted ids begin anew in time; the streams still take all rows."""
    import duckdb
    from pyspark.sql import functions as F

    from tallysieve import workloads

    events = table(spark, sf_dir, "events")
    n = events.count()
    copies = spark.range(4).withColumnRenamed("id", "copy")
    events.crossJoin(copies).withColumn("event_id", F.col("event_id") + F.col("copy") * n).withColumn("user_id", F.col("user_id") + F.col("copy") * 1000).drop("copy").write.parquet(str(tmp_path / "events.parquet"))
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW events AS SELECT * FROM read_parquet('{tmp_path}/events.parquet/*.parquet')")
        for name in ("stream_sessions", "stream_first_seen"):
            want = sorted(db.execute(workloads.ORACLES[name]).fetchall())
            assert sorted(tuple(r) for r in workloads.QUERIES[name](spark, str(tmp_path)).collect()) == want and want
