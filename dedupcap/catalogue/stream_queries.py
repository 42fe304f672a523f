"""Change logs: the stream operators and their batch twins."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from dedupcap.catalogue.registry import CHANGES, kept, query
from dedupcap.sources.fixtures import as_changes, event_log
from dedupcap.streaming import collect

_NOW = "SELECT volume, fp, count(*)::BIGINT AS refs FROM (SELECT *, row_number() OVER (PARTITION BY volume, address ORDER BY ts DESC, event_id DESC) AS n FROM {source}) WHERE n = 1 AND op = 'write' AND {keep} GROUP BY volume, fp"


@query("event_state_latest", f"WITH e AS ({CHANGES}) " + _NOW.format(source="e", keep=kept(1)))
def event_state_latest(spark, sf):
    return collect.latest(event_log(spark, sf), 1)


_FIRST = "TIMESTAMP '2024-01-01 00:00:00'"


@query("fuzzy_snapshot", f"WITH e AS ({CHANGES}), s AS (SELECT * FROM e WHERE ts <= {_FIRST} + to_days(10 + slice_id)) " + _NOW.format(source="s", keep=kept(1)))
def fuzzy_snapshot(spark, sf):
    cutoffs = spark.range(16).select(F.col("id").cast("int").alias("slice_id"), F.expr("timestampadd(DAY, 10 + id, timestamp '2024-01-01 00:00:00')").alias("cutoff"))
    return collect.fuzzy_snapshot(event_log(spark, sf), cutoffs, 1)


_DAYS = (10, 20, 30)


@query("snapshot_asof", f"WITH e AS ({CHANGES}), d AS (SELECT * FROM (VALUES (10), (20), (30)) AS t(day)), s AS (SELECT day, e.* FROM e JOIN d ON ts <= {_FIRST} + to_days(day)), n AS (SELECT day, volume, fp, op, row_number() OVER (PARTITION BY day, volume, address ORDER BY ts DESC, event_id DESC) AS n FROM s)"
       f" SELECT day, volume, count(DISTINCT fp)::BIGINT AS kept_hashes, count(*)::BIGINT AS refs FROM n WHERE n = 1 AND op = 'write' AND {kept(1)} GROUP BY day, volume")  # fmt: skip
def snapshot_asof(spark, sf):
    """The state at three days: changes meet the days they are before by a generated key, not a range join."""
    changes = event_log(spark, sf)
    days = F.filter(F.array(*map(F.lit, _DAYS)), lambda d: F.col("ts") <= F.expr("timestamp '2024-01-01 00:00:00'") + F.make_interval(days=d))
    s = changes.withColumn("day", F.explode(days))
    order = Window.partitionBy("day", "volume", "address").orderBy(F.desc("ts"), F.desc("event_id"))
    now = s.withColumn("_n", F.row_number().over(order)).where(f"_n = 1 and op = 'write' and {kept(1)}")
    return now.groupBy("day", "volume").agg(F.count_distinct("fp").alias("kept_hashes"), F.count("*").alias("refs"))


@query("writes_in_window", f"WITH e AS ({CHANGES}), s AS (SELECT slice_id, min(ts) AS a, min(ts) + to_days(5) AS z FROM e GROUP BY slice_id) SELECT e.slice_id, count(*)::BIGINT AS writes FROM e JOIN s ON e.slice_id = s.slice_id AND ts BETWEEN a AND z WHERE op = 'write' GROUP BY e.slice_id")
def writes_in_window(spark, sf):
    e = event_log(spark, sf)
    s = e.groupBy("slice_id").agg(F.min("ts").alias("a")).withColumn("z", F.expr("a + interval 5 days"))
    return e.join(s, "slice_id").where("ts between a and z and op = 'write'").groupBy("slice_id").agg(F.count("*").alias("writes"))


@query("daily_delta", f"WITH e AS ({CHANGES}), d AS (SELECT strftime(ts, '%Y-%m-%d') AS day, (sum(chunk_bytes) * 2)::BIGINT AS bytes FROM e WHERE op = 'write' AND {kept(1)} GROUP BY 1) SELECT day, bytes, bytes - lag(bytes, 1, bytes) OVER (ORDER BY day) AS delta FROM d")
def daily_delta(spark, sf):
    """One row a day is ordered."""
    d = collect.inline(event_log(spark, sf), 1).groupBy(F.date_format("ts", "yyyy-MM-dd").alias("day")).agg((F.sum("chunk_bytes") * 2).alias("bytes"))
    return d.withColumn("delta", F.col("bytes") - F.coalesce(F.lag("bytes").over(Window.orderBy("day")), F.col("bytes")))


@query("event_windows", f"WITH e AS ({CHANGES}) SELECT strftime(time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '2024-01-01'), '%Y-%m-%d %H:%M') AS start, count(*)::BIGINT AS kept_writes FROM e WHERE op = 'write' AND {kept(1)} GROUP BY 1")
def event_windows(spark, sf):
    return collect.windows(event_log(spark, sf), 1, "6 hours").select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "kept_writes")


@query("event_windows_sliding", f"WITH e AS ({CHANGES}), s AS (SELECT time_bucket(INTERVAL 3 HOURS, ts, TIMESTAMP '2024-01-01') - INTERVAL 3 HOURS * i AS start FROM e, unnest([0, 1]) AS t(i) WHERE op = 'write' AND {kept(1)}) SELECT strftime(start, '%Y-%m-%d %H:%M') AS start, count(*)::BIGINT AS kept_writes FROM s GROUP BY 1")
def event_windows_sliding(spark, sf):
    return collect.windows(event_log(spark, sf), 1, "6 hours", "3 hours").select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "kept_writes")


@query("event_sessions", f"WITH e AS (SELECT * FROM ({CHANGES}) WHERE op = 'write' AND {kept(1)}), g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS f FROM e WINDOW w AS (PARTITION BY volume ORDER BY ts, event_id)), s AS (SELECT volume, ts, sum(f) OVER (PARTITION BY volume ORDER BY ts, event_id) AS n FROM g)"
       " SELECT volume, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*)::BIGINT AS kept_writes FROM s GROUP BY volume, n")  # fmt: skip
def event_sessions(spark, sf):
    return collect.sessions(event_log(spark, sf), 1, "30 minutes").select("volume", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "kept_writes")


def _stream(spark, sf, max_files=None):
    return as_changes(collect.read_stream(spark, f"{sf}/events.parquet*", max_files))


def _folder(spark) -> str:
    """A folder of its own under the shared one; a local one only where none is set, in local mode."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not shared and not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return f"{shared or tempfile.mkdtemp(prefix='stream-')}/stream-{uuid.uuid4().hex}"


@query("stream_collect", f"WITH e AS ({CHANGES}) SELECT volume, count(*)::BIGINT AS kept_writes FROM e WHERE op = 'write' AND {kept(1)} GROUP BY volume")
def stream_collect(spark, sf):
    """Inline collection from a Parquet stream of the events."""
    return collect.run_to_table(collect.inline(_stream(spark, sf), 1), _folder(spark)).groupBy("volume").agg(F.count("*").alias("kept_writes"))


@query("stream_throttled", f"WITH e AS ({CHANGES}) SELECT slice_id, count(*)::BIGINT AS kept_writes FROM e WHERE op = 'write' AND {kept(1)} GROUP BY slice_id")
def stream_throttled(spark, sf):
    """Collection of at most one file a trigger, so that extraction never takes a slice's whole bandwidth."""
    return collect.run_to_table(collect.inline(_stream(spark, sf, 1), 1), _folder(spark)).groupBy("slice_id").agg(F.count("*").alias("kept_writes"))


@query("stream_slice_state", f"WITH e AS ({CHANGES}) " + _NOW.format(source="e", keep=kept(1)))
def stream_slice_state(spark, sf):
    """Live references from the signed deltas of the stateful stream."""
    deltas = collect.run_to_table(collect.slice_state(_stream(spark, sf), 1), _folder(spark), "update")
    return deltas.groupBy("volume", "fp").agg(F.sum("delta").alias("refs")).where("refs > 0")


@query("stream_once_each", f"WITH e AS ({CHANGES}) SELECT volume, count(DISTINCT event_id)::BIGINT AS changes FROM e GROUP BY volume")
def stream_once_each(spark, sf):
    """Every event is delivered twice and counted once."""
    s = _stream(spark, sf)
    twice = s.withColumn("_", F.explode(F.array(F.lit(0), F.lit(1)))).drop("_")
    return collect.run_to_table(collect.once_each(twice), _folder(spark)).groupBy("volume").agg(F.count("*").alias("changes"))


@query("stream_before_cutoffs", f"WITH e AS ({CHANGES}) SELECT slice_id, count(*)::BIGINT AS kept_writes FROM e WHERE op = 'write' AND {kept(1)} AND ts <= {_FIRST} + to_days(10 + slice_id) GROUP BY slice_id")
def stream_before_cutoffs(spark, sf):
    """A stream beside a static table of cutoffs."""
    cutoffs = spark.range(16).select(F.col("id").cast("int").alias("slice_id"), F.expr("timestampadd(DAY, 10 + id, timestamp '2024-01-01 00:00:00')").alias("cutoff"))
    return collect.run_to_table(collect.before_cutoffs(_stream(spark, sf), cutoffs, 1), _folder(spark)).groupBy("slice_id").agg(F.count("*").alias("kept_writes"))


@query("stream_windows", f"WITH e AS ({CHANGES}) SELECT strftime(time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '2024-01-01'), '%Y-%m-%d %H:%M') AS start, count(*)::BIGINT AS kept_writes FROM e WHERE op = 'write' AND {kept(1)} GROUP BY 1")
def stream_windows(spark, sf):
    """Windows of a stream; the last result of each counts."""
    out = collect.run_to_table(collect.windows(_stream(spark, sf), 1, "6 hours", late="30 days"), _folder(spark), "update")
    return out.groupBy("start").agg(F.max("kept_writes").alias("kept_writes")).select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "kept_writes")
