"""Appending equals rebuilding; a stream equals its batch, replays included."""

from pyspark.sql import functions as F

from lakegram.sources import lake as L
from lakegram.streaming import maintain, windows

SF = "/root/testdata/sf0.001"


def exact(df):
    return {(r["token"], r["col"], r["agg"]): round(r["x"], 6) for r in df.where("agg != 'median'").collect()}


def test_append_equals_rebase_with_new_keys_and_categories(spark, tmp_path):
    base = spark.createDataFrame([("a", 1.0, "u"), ("a", 3.0, "u"), ("b", 5.0, "v"), (None, 9.0, "v"), ("c", None, None)], "k string, x double, c string")
    batch = spark.createDataFrame([("a", 7.0, "w"), ("d", 2.0, "u")], "k string, x double, c string")
    s = maintain.StateStore(spark, str(tmp_path), "k", ["x"], ["c"], 4)
    assert s.append(base, 0) and s.append(batch, 1) and not s.append(batch, 1)
    assert exact(s.features()) == exact(maintain.rebase(base.unionByName(batch), "k", ["x"], ["c"]))
    assert s.report() == {"numeric": 3, "category": 4, "version": 2, "batches": 2}
    med = {r["token"]: r["x"] for r in s.features().where("agg = 'median'").collect()}
    assert med["a"] == 3.0


def test_merge_of_maps(spark):
    a = spark.sql("select 'k' as token, map('x', 1L, 'y', 2L) as freq")
    b = spark.sql("select 'k' as token, map('x', 4L) as freq union all select 'n', map('z', 1L)")
    got = {r["token"]: r["freq"] for r in maintain.merge_freq_maps(a, b).collect()}
    assert got == {"k": {"x": 5, "y": 2}, "n": {"z": 1}}


def parts(spark, tmp_path):
    e = L.load(spark, SF, "events")
    folder = str(tmp_path / "in")
    for i in range(3):
        e.where(F.col("event_id") % 3 == i).coalesce(1).write.mode("append").parquet(folder)
    return e, folder


def test_stream_maintenance_equals_batch(spark, tmp_path):
    e, folder = parts(spark, tmp_path)
    s = maintain.StateStore(spark, str(tmp_path / "state"), "user_id", ["value"], ["event_type"], 4)
    for _ in range(2):  # the second run finds nothing new
        maintain.stream_maintain(windows.stream_table(spark, folder, e), s, str(tmp_path / "cp")).awaitTermination()
    assert exact(s.features()) == exact(maintain.rebase(e, "user_id", ["value"], ["event_type"]))


def run(df, name, tmp_path, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()


def test_windows_and_dedup_on_streams(spark, tmp_path):
    e, folder = parts(spark, tmp_path)
    e.limit(50).write.mode("append").parquet(folder)  # replayed rows
    d = windows.dedup_stream(windows.stream_table(spark, folder, e), late="400 days")
    run(d, "deduped", tmp_path)
    assert spark.table("deduped").count() == e.count()
    w = windows.windowed_counts(windows.stream_table(spark, str(tmp_path / "in"), e), late="400 days")
    run(w, "windowed", tmp_path, "complete")
    assert spark.table("windowed").agg(F.sum("n")).first()[0] == e.count() + 50
    slid = windows.windowed_counts(e, "2 hours", "1 hour")
    assert slid.agg(F.sum("n")).first()[0] == 2 * e.count()


def test_stateful_moments_and_static_join(spark, tmp_path):
    e, folder = parts(spark, tmp_path)
    src = windows.stream_table(spark, folder, e)
    run(windows.stateful_moments(src), "moments", tmp_path, "update")
    last = {r["user_id"]: r["n"] for r in spark.table("moments").groupBy("user_id").agg(F.max("n").alias("n")).collect()}
    assert last == {r["user_id"]: r["count"] for r in e.groupBy("user_id").count().collect()}
    c = L.load(spark, SF, "customer").select("c_custkey", "c_mktsegment")
    run(windows.score_stream(windows.stream_table(spark, folder, e), c, "user_id", "c_custkey"), "scored", tmp_path)
    assert spark.table("scored").count() == e.count()
