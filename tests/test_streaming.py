import pytest
from pyspark.sql import functions as F

from patterncube.operators import windows
from patterncube.sources.io import table
from patterncube.streaming import events as st
from patterncube.template import PatternTemplate
from patterncube.workloads.sets import USER_TYPES

SF = "/root/testdata/sf0.001"
SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double"


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("events") / "in")
    ev = table(spark, SF, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value")
    for k in range(3):  # later files hold later events
        lo, hi = (f"2024-01-{1 + 10 * k:02d}", f"2024-01-{11 + 10 * k:02d}" if k < 2 else "2024-02-02")
        ev.where((F.col("ts") >= lo) & (F.col("ts") < hi)).coalesce(1).write.mode("append").parquet(path)
    return path


def test_tumbling_equals_batch(spark, folder, tmp_path):
    got = st.run_once(st.tumbling(st.watermarked(st.read_files(spark, folder, SCHEMA))), "tumbling", str(tmp_path), "complete")
    want = spark.read.schema(SCHEMA).parquet(folder).groupBy(F.window("ts", "1 hour").alias("w"), "event_type").count()
    assert sorted((r.start, r.event_type, r.n) for r in got.collect()) == sorted((r.w.start, r.event_type, r["count"]) for r in want.collect())


def test_matches_equal_batch(spark, folder, tmp_path):
    t = PatternTemplate.of("XYX")
    got = st.run_once(st.matches(st.read_files(spark, folder, SCHEMA), t), "matched", str(tmp_path))
    seqs = USER_TYPES.to_arrays(table(spark, SF, "events").withColumn("amount", F.col("value")))
    want = windows.occurrence_rows(seqs, t)
    stream = sorted((r.user_id, r.pattern, r.position) for r in got.collect())
    assert stream and len(stream) == want.count()
    assert stream == sorted((r.sid, f"{r.x},{r.y},{r.x}", r.pos) for r in want.collect())


def test_repeats_and_sample(spark, folder, tmp_path):
    src = st.watermarked(st.read_files(spark, folder, SCHEMA))
    doubled = src.withColumn("twice", F.explode(F.array(F.lit(1), F.lit(2)))).drop("twice")
    got = st.run_once(st.without_repeats(doubled).select("event_id"), "once", str(tmp_path / "a"))
    n = spark.read.parquet(folder).count()
    assert got.count() == n
    part = st.run_once(st.sampled(st.read_files(spark, folder, SCHEMA), "user_id", 0.5).select("user_id"), "part", str(tmp_path / "b"))
    assert 0 < part.select("user_id").distinct().count() < 15


def test_windows_run(spark, folder, tmp_path):
    src = st.watermarked(st.read_files(spark, folder, SCHEMA))
    assert st.run_once(st.sliding(src), "sliding", str(tmp_path / "a"), "complete").count() > 0
    assert st.run_once(st.by_session(src), "session", str(tmp_path / "b"), "append").count() > 0


def test_late_rows_are_counted(spark, tmp_path):
    """Rows behind the watermark are dropped from a windowed count, and told."""
    rows = [[(k, f"2024-01-01 {10 + k}:00:00") for k in range(4)], [(10, "2024-01-01 20:00:00")], [(20, "2024-01-01 10:30:00"), (21, "2024-01-01 19:55:00"), (22, "2024-01-01 11:30:00")]]
    path = str(tmp_path / "in")
    for part in rows:
        df = spark.createDataFrame(part, "event_id long, ts string").select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.lit(1).cast("long").alias("user_id"), F.lit("a").alias("event_type"), F.lit(1.0).alias("value"))
        df.coalesce(1).write.mode("append").parquet(path)
    q = st.finished(st.tumbling(st.watermarked(st.read_files(spark, path, SCHEMA))), "late", str(tmp_path / "cp"), "update")
    assert st.late_rows(q) == 2


def test_dictionary_and_following_events(spark, folder, tmp_path):
    src = st.watermarked(st.read_files(spark, folder, SCHEMA))
    codes = spark.createDataFrame([("view", 0), ("click", 1)], "sym string, code int")
    got = st.run_once(st.with_dictionary(src, codes).select("event_id", "code"), "coded", str(tmp_path / "a"))
    batch = spark.read.schema(SCHEMA).parquet(folder)
    want = {r.event_id: {"view": 0, "click": 1}.get(r.event_type) for r in batch.collect()}
    assert {r.event_id: r.code for r in got.collect()} == want
    pairs = st.run_once(st.followed_by(src, "view", "purchase", "12 hours"), "followed", str(tmp_path / "b"))
    a, b = (batch.where(F.col("event_type") == k).select("user_id", F.col("event_id").alias(f"{k}_id"), F.col("ts").alias(f"{k}_ts")) for k in ("view", "purchase"))
    both = a.join(b, "user_id").where("purchase_ts > view_ts and purchase_ts <= view_ts + interval 12 hours")
    assert sorted((r.user_id, r.first_id, r.then_id) for r in pairs.collect()) == sorted((r.user_id, r.view_id, r.purchase_id) for r in both.collect()) != []


def test_postings_sink(spark, folder, tmp_path):
    t, out = PatternTemplate.of("XYX"), str(tmp_path / "out")
    found = st.matches(st.read_files(spark, folder, SCHEMA), t)
    q = found.writeStream.foreachBatch(st.append_postings(out)).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    table_ = st.run_once(st.matches(st.read_files(spark, folder, SCHEMA), t), "again", str(tmp_path / "cp2"))
    key = lambda df: sorted((r.user_id, r.pattern, r.position) for r in df.collect())
    assert key(spark.read.parquet(out)) == key(table_)
