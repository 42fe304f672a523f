"""Collection from a stream of changes.

``inline`` keeps sampled writes as they pass: stateless, and blind to deletion.
``slice_state`` keeps, for each address that holds a sampled chunk, that chunk's
fingerprint (packed by the bucket of addresses), and for the others the time of the last change while older ones may still
come; it emits signed deltas. ``latest`` is the batch twin of both.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from dedupcap.functions.fingerprint import keep, threshold

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_stream(spark: SparkSession, path: str, max_files: int | None = None) -> DataFrame:
    """Events of a folder of Parquet files; ``max_files`` a trigger throttles extraction."""
    r = spark.readStream.schema(EVENTS)
    return (r.option("maxFilesPerTrigger", max_files) if max_files else r).parquet(path)


def inline(changes: DataFrame, k: int) -> DataFrame:
    """Sampled writes, for batch or stream."""
    return changes.where((F.col("op") == "write") & keep("fp", k))


def latest(changes: DataFrame, k: int) -> DataFrame:
    """Content now: the last change of each address, if it is a sampled write."""
    order = Window.partitionBy("volume", "address").orderBy(F.desc("ts"), F.desc("event_id"))
    now = changes.withColumn("_n", F.row_number().over(order)).where("_n = 1 and op = 'write'")
    return now.where(keep("fp", k)).groupBy("volume", "fp").agg(F.count("*").alias("refs"))


def fuzzy_snapshot(changes: DataFrame, cutoffs: DataFrame, k: int) -> DataFrame:
    """Content where each slice is read at its own moment (slice_id, cutoff); one row a slice."""
    return latest(changes.join(F.broadcast(cutoffs), "slice_id").where("ts <= cutoff"), k)


def slice_state(changes: DataFrame, k: int, late: str = "30 days", buckets: int = 1024) -> DataFrame:
    """Signed deltas (volume, fp, delta) of a change stream, in update mode.

    Batches may come in any order as long as no change is later than ``late``: an
    address keeps the time of its last change, sampled or not, until the watermark has
    passed it, so that an older change that arrives after it is known to be old. From
    then on only addresses that hold a sampled chunk keep state, so state is as large as
    the sketch and the changes of the last ``late``. Later changes are dropped and
    counted by the query's progress (``late_rows``).

    Addresses are dealt by hash into ``buckets``, each with its state as one packed table,
    so that a micro-batch costs a call for each bucket it meets, not for each address, and
    writes those buckets' states anew.
    """
    top = threshold(k)  # what follows is sent to the workers by value; they need not have this package
    columns = ["volume", "address", "fp", "us", "event_id"]  # fp: none where the last change is no sampled write

    def packed(state: pd.DataFrame) -> bytes:
        sink = pa.BufferOutputStream()
        table = pa.Table.from_pandas(state[columns], preserve_index=False, schema=pa.schema([*((c, pa.string()) for c in columns[:3]), *((c, pa.int64()) for c in columns[3:])]))
        with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression="lz4")) as w:
            w.write_table(table)
        return sink.getvalue().to_pybytes()

    def unpacked(state: bytes) -> pd.DataFrame:
        return pa.ipc.open_stream(state).read_all().to_pandas()

    def folded(old: pd.DataFrame | None, new: pd.DataFrame | None) -> tuple[pd.DataFrame, pd.DataFrame]:
        """(deltas, state) behind a batch of changes: of each address the last one counts, by time and event."""
        none = pd.DataFrame({"volume": [], "fp": [], "delta": []}).astype({"volume": object, "fp": object, "delta": "int64"})
        if new is None:
            return none, old
        new = new.assign(us=new["ts"].astype("datetime64[us]").astype("int64"))
        sampled = (new["op"] == "write") & new["fp"].notna() & (True if top is None else new["fp"].fillna("~") < top)
        new = new.assign(fp=new["fp"].where(sampled, None))[columns]
        new = new[::-1]  # of equal ones the first to come counts
        both = (new if old is None else pd.concat([new, old])).sort_values(["us", "event_id"], kind="stable")
        now = both.drop_duplicates(["volume", "address"], keep="last").reset_index(drop=True)
        ends = now.merge(old if old is not None else new[:0], "left", ["volume", "address"], suffixes=("", "_before"))
        gone, come = ends["fp_before"].notna(), ends["fp"].notna()
        same = gone & come & (ends["fp"] == ends["fp_before"])
        deltas = [ends.loc[on & ~same, ["volume", c]].set_axis(["volume", "fp"], axis=1).assign(delta=d) for on, c, d in ((gone, "fp_before", -1), (come, "fp", 1))]
        return pd.concat([none, *deltas]).astype({"delta": "int64"}), now

    def fold(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        mark = state.getCurrentWatermarkMs()
        old = unpacked(state.get[0]) if state.exists else None
        new = None if state.hasTimedOut else [*frames]
        out, now = folded(old, pd.concat(new) if new else None)
        wait = now["fp"].isna() & (now["us"] // 1000 + 1 > mark)
        now = now[now["fp"].notna() | wait]  # of the others no older change can come
        if now.empty:
            state.remove()
        else:
            state.update((packed(now),))
            if wait.any():
                state.setTimeoutTimestamp(int(now.loc[wait[now.index], "us"].min()) // 1000 + 1)
        yield out

    bucket = F.pmod(F.xxhash64("volume", "address"), F.lit(buckets)).alias("bucket")
    sent = changes.select(bucket, "volume", "address", "fp", "op", "ts", "event_id").withWatermark("ts", late)
    return sent.groupBy("bucket").applyInPandasWithState(fold, "volume string, fp string, delta long", "addresses binary", "update", GroupStateTimeout.EventTimeTimeout)


def once_each(changes: DataFrame, late: str = "30 days") -> DataFrame:
    """Changes of a stream without those that are delivered again: one an event id within the watermark."""
    return changes.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def late_rows(query: StreamingQuery) -> int:
    """Rows that a finished query's stateful operators dropped as later than the watermark."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def before_cutoffs(changes: DataFrame, cutoffs: DataFrame, k: int) -> DataFrame:
    """Sampled writes of a stream up to each slice's cutoff, a join with a static table (one row a slice)."""
    return inline(changes, k).join(F.broadcast(cutoffs), "slice_id").where("ts <= cutoff")


def windows(changes: DataFrame, k: int, width: str, slide: str | None = None, late: str | None = None) -> DataFrame:
    """Sampled writes in tumbling or sliding windows; ``late`` sets a stream's watermark."""
    kept = inline(changes, k)
    kept = kept.withWatermark("ts", late) if late else kept
    return kept.groupBy(F.window("ts", width, slide)).agg(F.count("*").alias("kept_writes")).select(F.col("window.start").alias("start"), "kept_writes")


def sessions(changes: DataFrame, k: int, gap: str) -> DataFrame:
    """Sampled writes of each volume in sessions."""
    return inline(changes, k).groupBy("volume", F.session_window("ts", gap)).agg(F.count("*").alias("kept_writes")).select("volume", F.col("session_window.start").alias("start"), "kept_writes")


def run_once(stream: DataFrame, checkpoint: str, name: str, mode: str = "append") -> DataFrame:
    """Everything that is there now, into an in-memory table (for tests and small sets)."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def run_to_table(stream: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """Everything that is there now, as Parquet: each micro-batch under its id, so a repeated one replaces itself."""

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={batch_id}")

    stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(f"{folder}/rows")


def upsert(deltas: DataFrame, path: str, checkpoint: str):
    """Writes each micro-batch's summed deltas under its id, so a repeated batch replaces itself."""

    def put(batch: DataFrame, batch_id: int) -> None:
        batch.groupBy("volume", "fp").agg(F.sum("delta").alias("delta")).where("delta != 0").write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return deltas.writeStream.outputMode("update").foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
