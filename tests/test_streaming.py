"""Streams give what the batch gives."""

from datetime import timedelta

from bandspark.operators.joins import band_join
from bandspark.spec import BandSpec
from bandspark.streaming.joins import late_rows, matches_per_window, stateful_merge, stream_static, stream_stream


def events(spark, folder):
    df = spark.read.parquet("/root/testdata/sf0.001/events.parquet").selectExpr("event_id", "CAST(ts AS timestamp) AS ts", "event_type", "user_id")
    df.coalesce(1).write.parquet(folder)
    return df


def test_streams(spark, tmp_path):
    folder = str(tmp_path / "events")
    df = events(spark, folder)
    stream = lambda: spark.readStream.schema(df.schema).parquet(folder)
    c1, c2 = timedelta(seconds=600), timedelta(seconds=900)
    r = df.where("event_type = 'error'").selectExpr("event_id AS rk", "ts AS a", "user_id AS u")
    s = df.where("event_type = 'purchase'").selectExpr("event_id AS sk", "ts AS b", "user_id AS v")
    batch = band_join(r, s, BandSpec("a", "b", c1, c2))
    want = sorted((x.rk, x.sk) for x in batch.collect())
    assert want
    assert matches_per_window(batch, "a", "1 day").groupBy().sum("matches").first()[0] == len(want)
    live_r = lambda: stream().where("event_type = 'error'").selectExpr("event_id AS rk", "ts AS a")
    live_s = lambda: stream().where("event_type = 'purchase'").selectExpr("event_id AS sk", "ts AS b")

    got = []
    q = stream_static(live_s(), r, BandSpec("a", "b", c1, c2), lambda rows, n: got.extend((x.rk, x.sk) for x in rows.collect()), str(tmp_path / "c1"))
    q.awaitTermination()
    assert sorted(got) == want

    q = stream_stream(live_r(), live_s(), "a", "b", c1, c2).writeStream.format("memory").queryName("pairs").option("checkpointLocation", str(tmp_path / "c2")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((x.rk, x.sk) for x in spark.table("pairs").collect()) == want

    one = lambda df: df.selectExpr("*", "'all' AS g")
    q = stateful_merge(one(live_r()), one(live_s()), "a", "b", c1, c2, "g", "rk", "sk").writeStream.format("memory").queryName("merged").option("checkpointLocation", str(tmp_path / "c3")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((x.r_id, x.s_id) for x in spark.table("merged").collect()) == want


def test_stateful_merge_over_many_batches(spark, tmp_path):
    folder = str(tmp_path / "events")
    df = spark.read.parquet("/root/testdata/sf0.001/events.parquet").selectExpr("event_id", "CAST(ts AS timestamp) AS ts", "event_type", "user_id")
    df.repartitionByRange(5, "ts").write.parquet(folder)
    stream = lambda kind, i, t: spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(folder).where(f"event_type = '{kind}'").selectExpr(f"event_id AS {i}", f"ts AS {t}", "'all' AS g")
    c1, c2 = timedelta(minutes=20), timedelta(minutes=45)
    want = {(x.rk, x.sk) for x in band_join(df.where("event_type = 'error'").selectExpr("event_id AS rk", "ts AS a"), df.where("event_type = 'purchase'").selectExpr("event_id AS sk", "ts AS b"), BandSpec("a", "b", c1, c2)).collect()}
    q = stateful_merge(stream("error", "rk", "a"), stream("purchase", "sk", "b"), "a", "b", c1, c2, "g", "rk", "sk", timedelta(days=40)).writeStream.format("memory").queryName("many").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = [(x.r_id, x.s_id) for x in spark.table("many").collect()]
    assert len(got) == len(set(got)) and set(got) == want and late_rows(q) == 0


def test_late_rows_are_counted(spark, tmp_path):
    folder = str(tmp_path / "late")
    spark.sql("SELECT TIMESTAMP '2024-01-02 00:00:00' AS at, 1 AS id").write.parquet(folder)
    stream = spark.readStream.schema("at timestamp, id int").parquet(folder)
    counted = matches_per_window(stream.withWatermark("at", "1 minute"), "at", "1 hour")
    dropped = 0
    for day in (2, 1, 1):
        spark.sql(f"SELECT TIMESTAMP '2024-01-0{day} 00:00:00' AS at, {day} AS id").write.mode("append").parquet(folder)
        q = counted.writeStream.format("noop").outputMode("append").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
        q.awaitTermination()
        dropped += late_rows(q)
    assert dropped >= 1


def test_sliding_and_session_windows(spark):
    df = spark.sql("SELECT TIMESTAMP '2024-01-01 00:00:00' + make_dt_interval(0, 0, m) AS at FROM VALUES (0), (5), (50), (52) AS v(m)")
    assert matches_per_window(df, "at", "1 hour", "30 minutes").groupBy().sum("matches").first()[0] == 8
    assert sorted(x.matches for x in matches_per_window(df, "at", gap="10 minutes").collect()) == [2, 2]
