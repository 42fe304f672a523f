"""Chunking: tables to content pieces, fixed or variable in size.

Every function adds a position and a ``content`` column and keeps the others; an
empty text gives no fixed blocks and one empty line, null gives nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def fixed_blocks(df: DataFrame, col: str, size: int) -> DataFrame:
    """Blocks of ``size`` characters."""
    last = F.ceil(F.length(col) / size).cast("int") - 1
    at = df.withColumn("position", F.explode(F.when(last >= 0, F.sequence(F.lit(0), last))))
    return at.withColumn("content", F.substring(F.col(col), F.col("position") * size + 1, F.lit(size)))


def split_on(df: DataFrame, col: str, mark: str) -> DataFrame:
    """Pieces between single marks."""
    return df.select("*", F.posexplode(F.split(col, rf"\Q{mark}\E", -1)).alias("position", "content"))


def lines(df: DataFrame, col: str) -> DataFrame:
    return split_on(df, col, "\n")


def row_chunks(df: DataFrame, *cols: Column | str) -> DataFrame:
    """One chunk a row: its columns joined by a bar."""
    return df.withColumn("position", F.lit(0)).withColumn("content", F.concat_ws("|", *cols))


def vector_blocks(df: DataFrame, col: str, size: int) -> DataFrame:
    """Blocks of ``size`` numbers of an array, each as text with six decimals."""
    last = F.ceil(F.size(col) / size).cast("int") - 1
    at = df.withColumn("position", F.explode(F.when(last >= 0, F.sequence(F.lit(0), last))))
    block = F.slice(F.col(col), F.col("position") * size + 1, F.lit(size))
    return at.withColumn("content", F.concat_ws(",", F.transform(block, lambda x: F.format_string("%.6f", x.cast("double")))))


def content_defined(df: DataFrame, col: str, mask_bits: int = 6, least: int = 32, most: int = 512) -> DataFrame:
    """Variable pieces that end where a rolling hash has ``mask_bits`` zero bits.

    A piece boundary depends on the 16 bytes before it, so an insertion moves only
    the boundaries near it. Sizes are bytes; pieces are decoded with replacement.
    """
    import pyarrow as pa

    out = T.StructType([*df.schema.fields, T.StructField("position", T.IntegerType()), T.StructField("content", T.StringType())])
    at = df.columns.index(col)

    def cut(raw: bytes) -> list[str]:
        import numpy as np

        data = np.frombuffer(raw, np.uint8).astype(np.uint64)
        rolled = np.zeros(len(data), np.uint64)
        with np.errstate(over="ignore"):
            for k in range(min(16, len(data))):
                rolled[k:] += (data[: len(data) - k] + np.uint64(1)) * np.uint64(pow(0x9E3779B1, k + 1, 1 << 61))
        ends = np.flatnonzero((rolled >> np.uint64(20)) & np.uint64((1 << mask_bits) - 1) == 0) + 1
        pieces, begin = [], 0
        for e in [*ends.tolist(), len(raw)]:
            while e - begin > most:
                pieces.append(raw[begin : begin + most])
                begin += most
            if e - begin >= least or e == len(raw) > begin:
                pieces.append(raw[begin:e])
                begin = e
        return [p.decode("utf-8", "replace") for p in pieces]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [cut(t.encode()) if t else [] for t in batch.column(at).to_pylist()]
            take = pa.array([i for i, f in enumerate(found) for _ in f], pa.int64())
            columns = [c.take(take) for c in batch.columns]
            columns += [pa.array([k for f in found for k in range(len(f))], pa.int32()), pa.array([p for f in found for p in f], pa.string())]
            yield pa.RecordBatch.from_arrays(columns, names=out.names)

    return df.mapInArrow(run, out)
