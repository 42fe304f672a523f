"""Content fingerprints and the content-chosen sample.

A chunk is kept where its fingerprint starts with ``k`` zero bits. The choice
depends on content alone, so samples of different volumes and systems can be joined.
On a stored fingerprint the test is a range predicate that reaches the Parquet scan.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

ALGORITHMS = ("md5", "sha1", "sha256", "xxhash64")


def fp_of(content: Column | str, algo: str = "md5", salt: str | None = None) -> Column:
    """Lower-case hex fingerprint of a content; another salt gives an independent sample."""
    c = F.col(content) if isinstance(content, str) else content
    if salt is not None:
        c = F.concat(F.lit(salt), c.cast("string"))
    if algo == "md5":
        return F.md5(c)
    if algo == "sha1":
        return F.sha1(c)
    if algo == "sha256":
        return F.sha2(c, 256)
    if algo == "xxhash64":
        return F.lower(F.lpad(F.hex(F.xxhash64(c)), 16, "0"))
    raise ValueError(f"algo is one of {ALGORITHMS}")


def threshold(k: int) -> str | None:
    """Smallest hex prefix that is not kept; None where all are."""
    if k < 0:
        raise ValueError("k is at least 0")
    width = math.ceil(k / 4)
    return format(1 << (4 * width - k), f"0{width}x") if k else None


def keep(fp: Column | str, k: int) -> Column:
    """Range predicate of the fingerprints with ``k`` leading zero bits."""
    return F.lit(True) if k == 0 else (F.col(fp) if isinstance(fp, str) else fp) < F.lit(threshold(k))


def leading(fp: Column | str) -> Column:
    """The first 60 bits as a number."""
    return F.conv(F.substring(fp, 1, 15), 16, 10).cast("long")


def keep_factor(fp: Column | str, factor: float) -> Column:
    """Sample of one in ``factor``, which need not be a power of two."""
    return leading(fp) < F.lit(int(2**60 // factor))


def part16(fp: Column | str, k: int = 0) -> Column:
    """Hash-range partition: the four bits behind the ``k`` zero bits."""
    return F.shiftright(leading(fp), 56 - k).bitwiseAND(F.lit(15)).cast("int")


def short_fp(fp: Column | str, k: int = 0) -> Column:
    """Eight bytes as hex, counted from the last whole digit of zero bits."""
    return F.substring(fp, 1 + k // 4, 16)
