"""Packed sketches at rest: blocks of elements in Parquet, written and read by Spark alone.

A row is (system_id, elements): many 19-byte elements in a row of bytes, so a file is
little more than its elements and lies wherever Spark can write.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from dedupcap.sources.packed import ELEMENT_BYTES

BLOCK = 1 << 16  # elements


def save(packed: DataFrame, path: str, mode: str = "errorifexists") -> None:
    """Write (system_id, element) rows as blocks, a folder for each system."""

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[bytes]] = {}

        def out(system: str) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([system], pa.string()), pa.array([b"".join(held.pop(system))], pa.binary())], names=["system_id", "elements"])

        for batch in batches:
            for system, element in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.setdefault(system, []).append(element)
                if len(held[system]) == BLOCK:
                    yield out(system)
        for system in list(held):
            yield out(system)

    packed.select("system_id", "element").mapInArrow(fold, "system_id string, elements binary").write.mode(mode).partitionBy("system_id").parquet(path)


def load(spark: SparkSession, path: str) -> DataFrame:
    """(system_id, element) rows of saved blocks."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for system, block in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                n = len(block) // ELEMENT_BYTES
                offsets = pa.py_buffer((np.arange(n + 1, dtype=np.int32) * ELEMENT_BYTES).tobytes())
                yield pa.RecordBatch.from_arrays([pa.array([system] * n, pa.string()), pa.Array.from_buffers(pa.binary(), n, [None, offsets, pa.py_buffer(block)])], names=["system_id", "element"])

    return spark.read.schema("elements binary, system_id string").parquet(path).select("system_id", "elements").mapInArrow(split, "system_id string, element binary")
