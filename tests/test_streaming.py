from pyspark.sql import functions as F

from dedupcap.sources.fixtures import as_changes, event_log
from dedupcap.streaming import collect


def rows(df):
    return {(r.volume, r.fp): r.refs for r in df.collect()}


def test_state_equals_batch(spark, small, tmp_path):
    stream = as_changes(collect.read_stream(spark, f"{small}/events.parquet*"))
    deltas = collect.run_once(collect.slice_state(stream, 1), str(tmp_path / "c"), "t_state", "update")
    live = deltas.groupBy("volume", "fp").agg(F.sum("delta").alias("refs")).where("refs > 0")
    assert rows(live) == rows(collect.latest(event_log(spark, small), 1))


def test_upsert_replaces_a_batch(spark, small, tmp_path):
    stream = as_changes(collect.read_stream(spark, f"{small}/events.parquet*"))
    collect.upsert(collect.slice_state(stream, 1), str(tmp_path / "o"), str(tmp_path / "c")).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "o")).groupBy("volume", "fp").agg(F.sum("delta").alias("refs")).where("refs > 0")
    assert rows(got) == rows(collect.latest(event_log(spark, small), 1))


def test_equal_cutoffs_are_a_snapshot(spark, small):
    log = event_log(spark, small)
    cut = spark.range(16).select(F.col("id").cast("int").alias("slice_id"), F.lit("2030-01-01").cast("timestamp").alias("cutoff"))
    assert rows(collect.fuzzy_snapshot(log, cut, 1)) == rows(collect.latest(log, 1))


def test_batches_in_any_order(spark, small, tmp_path):
    """Changes dealt out over many micro-batches at random, late ones among them, end as the batch answer."""
    events = spark.read.parquet(f"{small}/events.parquet").toPandas().sample(frac=1, random_state=3)
    folder = tmp_path / "in"
    folder.mkdir()
    for k in range(5):
        spark.createDataFrame(events.iloc[k::5], collect.EVENTS).coalesce(1).write.mode("append").parquet(str(folder))
    stream = as_changes(collect.read_stream(spark, str(folder), max_files=1))
    deltas = collect.run_to_table(collect.slice_state(stream, 1, "4000 days"), str(tmp_path / "o"), "update")
    live = deltas.groupBy("volume", "fp").agg(F.sum("delta").alias("refs")).where("refs > 0")
    assert rows(live) == rows(collect.latest(event_log(spark, small), 1))
    assert deltas.groupBy("volume", "fp").agg(F.sum("delta").alias("refs")).where("refs < 0").count() == 0


def _write(spark, path, changes):
    spark.createDataFrame(changes, "volume string, address string, fp string, op string, ts timestamp, event_id long").coalesce(1).write.mode("append").parquet(str(path))


def test_an_old_write_behind_an_unsampled_one(spark, tmp_path):
    """The sampled write comes in a later batch but is older: it is not live. What is later than the watermark is counted."""
    from datetime import datetime as D

    kept, other = "0" * 32, "f" * 32
    _write(spark, tmp_path / "in", [("v", "a", other, "write", D(2024, 1, 10), 2)])
    _write(spark, tmp_path / "in", [("v", "a", kept, "write", D(2024, 1, 9), 1), ("v", "b", kept, "write", D(2024, 3, 1), 3)])
    _write(spark, tmp_path / "in", [("v", "c", kept, "write", D(2024, 1, 1), 4), ("v", "b", kept, "trim", D(2024, 3, 2), 5), ("v", "d", kept, "write", D(2024, 3, 2), 6)])
    stream = spark.readStream.schema("volume string, address string, fp string, op string, ts timestamp, event_id long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    out = []
    q = collect.slice_state(stream, 1, "5 days").writeStream.outputMode("update").foreachBatch(lambda df, _: out.extend(df.collect())).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    assert sorted((r.volume, r.fp, r.delta) for r in out) == [("v", kept, -1), ("v", kept, 1), ("v", kept, 1)]
    assert collect.late_rows(q) == 1


def test_events_delivered_twice(spark, small, tmp_path):
    stream = as_changes(collect.read_stream(spark, f"{small}/events.parquet*"))
    twice = stream.withColumn("_", F.explode(F.array(F.lit(0), F.lit(1)))).drop("_")
    assert collect.run_to_table(collect.once_each(twice), str(tmp_path / "o")).count() == event_log(spark, small).count()


def test_state_is_kept_by_bucket(spark, small, tmp_path):
    """Addresses share state rows, whatever their number, and the answer does not depend on how many those are."""
    stream = as_changes(collect.read_stream(spark, f"{small}/events.parquet*"))
    for buckets in (1, 7):
        out = []
        q = collect.slice_state(stream, 1, buckets=buckets).writeStream.outputMode("update").foreachBatch(lambda df, _: out.extend(df.collect())).option("checkpointLocation", str(tmp_path / f"c{buckets}")).trigger(availableNow=True).start()
        q.awaitTermination()
        assert max(op["numRowsTotal"] for p in q.recentProgress for op in p["stateOperators"]) <= buckets
        live = spark.createDataFrame(out, "volume string, fp string, delta long").groupBy("volume", "fp").agg(F.sum("delta").alias("refs")).where("refs > 0")
        assert rows(live) == rows(collect.latest(event_log(spark, small), 1))


def test_state_forgets_what_no_change_can_meet(spark, tmp_path):
    """Trimmed and unsampled addresses leave the state once the watermark has passed them."""
    from datetime import datetime as D

    kept, other = "0" * 32, "f" * 32
    _write(spark, tmp_path / "in", [("v", "a", kept, "write", D(2024, 1, 1), 1), ("v", "b", other, "write", D(2024, 1, 1), 2), ("w", "a", None, "write", D(2024, 1, 1), 3)])
    _write(spark, tmp_path / "in", [("v", "a", other, "trim", D(2024, 1, 2), 4), ("w", "c", other, "write", D(2024, 3, 1), 5)])
    _write(spark, tmp_path / "in", [("v", "d", kept, "write", D(2024, 6, 1), 6)])
    stream = spark.readStream.schema("volume string, address string, fp string, op string, ts timestamp, event_id long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    for buckets in (1, 50):
        out = []
        q = collect.slice_state(stream, 1, "5 days", buckets).writeStream.outputMode("update").foreachBatch(lambda df, _: out.extend(df.collect())).option("checkpointLocation", str(tmp_path / f"c{buckets}")).trigger(availableNow=True).start()
        q.awaitTermination()
        assert sorted((r.volume, r.fp, r.delta) for r in out) == [("v", kept, -1), ("v", kept, 1), ("v", kept, 1)]
        assert [p["stateOperators"][0]["numRowsTotal"] for p in q.recentProgress if p["stateOperators"]][-1] == 1
