from pyspark.sql import functions as F

from quorate.runtime import load
from quorate.sources.tables import read_stream
from quorate.streaming import periodic, stream

SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def _run(query, tmp_path, name, spark, mode="append"):
    q = query.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def _by_day(spark, sf, folder):
    """Event files split by five days, in order, and a last one that closes all windows."""
    ev = load(spark, sf, "events")
    for k in range(6):
        part = ev.where((F.dayofmonth("ts") - 1 >= 5 * k) & (F.dayofmonth("ts") - 1 < 5 * k + 5))
        part.coalesce(1).write.mode("append").parquet(folder)
    spark.sql("select cast(-1 as bigint) event_id, timestamp_ntz'2024-04-01' ts, cast(null as bigint) user_id, 'x' event_type, 0D value, '' props").union(spark.sql("select cast(-2 as bigint), timestamp_ntz'2024-04-01', cast(1 as bigint), 'last', 0D, ''")).coalesce(1).write.mode("append").parquet(folder)


def test_stream_equals_batch(spark, sf, tmp_path):
    folder = str(tmp_path / "in")
    _by_day(spark, sf, folder)
    ev = load(spark, sf, "events")
    want = periodic.exact_by_period(periodic.sightings_by_period(ev, F.col("ts"), F.col("event_type"), F.col("user_id"), "5 days"), 3)
    src = read_stream(spark, folder, SCHEMA)
    s = stream.stream_sightings(src, F.col("ts"), F.col("event_type"), F.col("user_id"), "5 days", "30 days")
    got = _run(stream.stream_support(s, 3), tmp_path, "support", spark)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_late_rows_are_dropped(spark, tmp_path):
    rows = [("2024-01-01 10:00:00", "a", "x"), ("2024-01-01 13:00:00", "b", "y"), ("2024-01-01 14:00:00", "b", "y"), ("2024-01-01 10:30:00", "b", "x")]
    for ts, site, item in rows:
        spark.sql(f"select timestamp'{ts}' ts, '{site}' site, '{item}' item").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        import time

        time.sleep(1.1)  # files are read in order of their time
    src = read_stream(spark, str(tmp_path / "in"), "ts timestamp, site string, item string")
    s = stream.stream_sightings(src, F.col("ts"), F.col("site"), F.col("item"), "1 hour", "1 hour")
    got = _run(s.select(F.col("w.start").cast("string").alias("p"), "site", "item"), tmp_path, "late", spark)
    assert ("2024-01-01 10:00:00", "b", "x") not in set(map(tuple, got.collect()))


def test_blocks_sessions_and_state(spark, sf, tmp_path):
    folder = str(tmp_path / "in")
    _by_day(spark, sf, folder)
    s = stream.stream_sightings(read_stream(spark, folder, SCHEMA), F.col("ts"), F.col("event_type"), F.col("user_id"), "10 days", "30 days")
    blocks = _run(stream.stream_blocks(s, 1000), tmp_path, "blocks", spark)
    assert blocks.count() >= 5
    sessions = _run(stream.stream_sessions(read_stream(spark, folder, SCHEMA), F.col("ts"), F.col("user_id"), "1 hour", "1 day"), tmp_path, "sessions", spark)
    assert sessions.count() > 0
    pos = F.col("pos")
    batch = periodic.sightings_by_period(load(spark, sf, "events"), F.col("ts"), F.col("event_type"), F.col("user_id"), "10 days")
    from quorate.functions.hashing import position

    batch = batch.withColumn("pos", position(F.col("item"), 0, 1000).cast("bigint")).groupBy("period", "site", F.bitmap_bucket_number(pos).alias("block")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(pos)).alias("bits"))
    assert sorted(map(tuple, blocks.collect())) == sorted(map(tuple, batch.collect()))
    own = load(spark, sf, "events").select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").cast("string").alias("item")).where("item is not null")
    want = own.groupBy(F.session_window("ts", "1 hour").alias("s"), "item").agg(F.count("*").alias("sightings")).select("s.start", "s.end", "item", "sightings")
    assert sorted(map(tuple, sessions.where("item is not null and year(start) < 2024 or month(start) < 3 and item is not null").collect())) == sorted(map(tuple, want.collect()))


def _files(spark, folder, batches):
    """One file for each list of (ts, site, item), read in this order."""
    import time

    for rows in batches:
        spark.createDataFrame(rows, "ts string, site string, item string").select(F.col("ts").cast("timestamp").alias("ts"), "site", "item").coalesce(1).write.mode("append").parquet(folder)
        time.sleep(1.1)
    return spark.readStream.schema("ts timestamp, site string, item string").option("maxFilesPerTrigger", 1).parquet(folder)


#: One item of two sites that arrive in two files, one of a single site, and rows that close the periods.
SPLIT = ([("2024-01-01 10:00:00", "a", "x"), ("2024-01-01 10:05:00", "a", "y")], [("2024-01-01 10:40:00", "b", "x")], [("2024-01-01 11:10:00", "a", "x"), ("2024-01-01 11:20:00", "b", "x")], [("2024-01-02 00:00:00", "a", "z")])


def test_protocol_at_close_sees_whole_periods(spark, tmp_path):
    src = _files(spark, str(tmp_path / "in"), SPLIT)
    closed = stream.closed_sightings(src, F.col("ts"), F.col("site"), F.col("item"), "1 hour", "30 minutes")
    for method in (lambda b: periodic.exact_by_period(b, 2), lambda b: periodic.filters_by_period(b, 2, 2, 2, 15)):
        out = str(tmp_path / str(id(method)))
        stream.at_close(closed, out + "cp", method, out).awaitTermination()
        assert {(str(r.period), r.item) for r in spark.read.parquet(out).collect()} == {("2024-01-01 10:00:00", "x"), ("2024-01-01 11:00:00", "x")}


def test_persistence_counts_a_period_once(spark, tmp_path):
    src = _files(spark, str(tmp_path / "in"), SPLIT)
    reports = src.select("item", F.date_trunc("hour", "ts").alias("period"))
    got = _run(stream.stream_persistence(reports, 2), tmp_path, "kept", spark, "update")
    assert sorted(map(tuple, got.collect())) == [("x", 2)]


def test_late_rows_are_counted_and_sites_get_attributes(spark, tmp_path):
    src = _files(spark, str(tmp_path / "in"), [*SPLIT, [("2024-01-02 00:10:00", "a", "z")], [("2024-01-01 10:30:00", "c", "x")]])
    policies = spark.createDataFrame([("a", "block"), ("b", "log")], "site string, policy string")
    closed = stream.with_attributes(stream.closed_sightings(src, F.col("ts"), F.col("site"), F.col("item"), "1 hour", "30 minutes"), policies)
    q = closed.writeStream.outputMode("append").format("memory").queryName("policies").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert stream.dropped_late(q) == 1
    assert {(r.site, r.policy) for r in spark.table("policies").collect()} == {("a", "block"), ("b", "log")}


def test_sliding_periods_at_close(spark, tmp_path):
    src = _files(spark, str(tmp_path / "in"), SPLIT)
    closed = stream.closed_sightings(src, F.col("ts"), F.col("site"), F.col("item"), "2 hours", "30 minutes", "1 hour")
    got = _run(closed, tmp_path, "slide", spark)
    flat = [r for rows in SPLIT for r in rows]
    rows = spark.createDataFrame(flat, "ts string, site string, item string")
    want = periodic.sightings_by_period(rows, F.col("ts"), F.col("site"), F.col("item"), "2 hours", "1 hour").where("period < '2024-01-01 20:00:00'")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_sliding_and_moving(spark, sf):
    ev = load(spark, sf, "events")
    slide = periodic.sightings_by_period(ev, F.col("ts"), F.col("event_type"), F.col("user_id"), "10 days", "5 days")
    plain = periodic.sightings_by_period(ev, F.col("ts"), F.col("event_type"), F.col("user_id"), "10 days")
    assert slide.count() > plain.count()
    s = periodic.sightings_by_period(ev, F.col("ts"), F.col("ts").cast("date"), F.col("user_id"), "7 days")
    found = periodic.sparse_by_period(s, 6, 7, 0.03)
    truth = periodic.exact_by_period(s, 6).select("period", "item")
    assert truth.join(found, ["period", "item"], "left_anti").count() == 0
