from pyspark.sql import functions as F

from fusekit.streaming import fuse_stream as S


def _files(spark, sf_dir, path, parts=4):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").orderBy("ts")
    events.repartitionByRange(parts, "ts").write.parquet(path)
    return spark.read.parquet(path)


def test_running_state_ends_like_the_batch(spark, sf_dir, tmp_path):
    events = _files(spark, sf_dir, str(tmp_path / "events"))
    stream = S.read_events(spark, str(tmp_path / "events"), events.schema)
    rows = S.run_to_end(spark, S.latest_reports(stream), "latest", "update")
    got = rows.groupBy("user_id", "event_type").agg(F.max_by("latest", "batch").alias("latest"), F.max("reports").alias("reports"))
    want = events.groupBy("user_id", "event_type").agg(F.min_by("value", F.struct(-F.unix_micros(F.col("ts").cast("timestamp")), F.col("event_id").cast("string"))).alias("latest"), F.count("*").alias("reports"))
    assert rows.select("batch").distinct().count() > 1
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_sessions(spark, sf_dir, tmp_path):
    events = _files(spark, sf_dir, str(tmp_path / "events"))
    stream = S.read_events(spark, str(tmp_path / "events"), events.schema)
    got = S.run_to_end(spark, S.sessions(stream, ["user_id"]), "sessions")
    assert got.count() > 0 and got.filter("session_end <= session_start").count() == 0
