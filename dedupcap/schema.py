"""Fixed schemas; nothing in the library infers one.

``comp_ratio`` is compressed over original size, in (0, 1]. Sketches carry the sum
and the number of compressed sizes and divide late, so that merging is associative.
"""

from __future__ import annotations

from pyspark.sql import types as T


def _schema(**columns: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(n, t) for n, t in columns.items()])


_S, _L, _I, _D, _B, _TS = T.StringType(), T.LongType(), T.IntegerType(), T.DoubleType(), T.BooleanType(), T.TimestampType()

CHUNK_WRITES = _schema(system_id=_S, volume=_S, slice_id=_I, lba=_L, fp=_S, chunk_bytes=_L, comp_bytes=_L)
CHANGES = _schema(volume=_S, slice_id=_I, address=_S, fp=_S, chunk_bytes=_L, comp_bytes=_L, op=_S, ts=_TS, event_id=_L)
RAW_SKETCH = _schema(system_id=_S, volume=_S, slice_id=_I, fp=_S, local_refs=_L, local_phys=_L, comp_sum=_L, comp_n=_L, chunk_bytes=_L)
VOLUME_SKETCH = _schema(system_id=_S, volume=_S, fp=_S, refs=_L, phys=_L, comp_sum=_L, comp_n=_L, chunk_bytes=_L)
SYSTEM_SKETCH = _schema(system_id=_S, fp=_S, refs=_L, phys=_L, comp_sum=_L, comp_n=_L, chunk_bytes=_L, n_volumes=_L)
VOLUME_META = _schema(system_id=_S, volume=_S, written_bytes=_L, unhashed_bytes=_L, n_writes=_L)
PLAN = _schema(round=_I, volume=_S, source=_S, target=_S, freed=_L, needed=_L, cum_freed=_L, cum_needed=_L)
