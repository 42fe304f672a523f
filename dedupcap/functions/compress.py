"""Compressed sizes of contents."""

from __future__ import annotations

import zlib

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def distinct_chars_bytes(content: Column | str) -> Column:
    """Model of a compressor that SQL can repeat: four bytes a distinct character, at most the size."""
    return F.least(F.octet_length(content), 4 * F.size(F.array_distinct(F.split(content, "")))).cast("long")


def zlib_bytes(content: Column | str) -> Column:
    """Size after a real compressor."""

    @F.pandas_udf("long")
    def size(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: min(len(b := t.encode()), len(zlib.compress(b))) if t is not None else None)

    return size(content)
