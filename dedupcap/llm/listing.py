"""Rows of a wide table by a list of keys; rows that the list can't mean are never shuffled.

A list of up to ``BROADCAST_ROWS`` keys, counted first, is broadcast. A longer one
becomes a bitmap of at most ``MOST_BITS`` bits, one hashed bit a key: rows whose bit
is clear pass where they lie, and only the others meet the list in a join. Both ways
give the same rows; once most bits are set, more rows take the join.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BROADCAST_ROWS = 1 << 19
BITS_A_KEY, LEAST_BITS, MOST_BITS = 16, 1 << 20, 1 << 29


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names like ``names`` that ``df`` does not have."""
    there = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in there:
            name += "_"
        out.append(name)
    return out


def lookup(many: DataFrame, few: DataFrame, keys: list[str], how: str = "inner", most: int = BROADCAST_ROWS) -> DataFrame:
    """Equi-join that broadcasts ``few`` if it has at most ``most`` (narrow) rows, counted; else one that may be split."""
    if few.count() <= most:
        return many.join(F.broadcast(few), keys, how)
    h = F.xxhash64(*keys)  # makes both sides exchange their rows for this join, so that hot keys can be split
    return many.withColumn("_h", h).join(few.withColumn("_h", h), [*keys, "_h"], how).drop("_h")


def flagged(df: DataFrame, key: Column, listed: DataFrame, flag: str) -> DataFrame:
    """``df`` with a boolean: false is sure to mean that the key is not in ``listed`` (one column)."""
    n = listed.count()
    bits = LEAST_BITS
    while bits < min(MOST_BITS, BITS_A_KEY * n):
        bits *= 2
    place = lambda c: F.pmod(F.xxhash64(F.lit(9), c), F.lit(bits)) + 1  # noqa: E731  Spark counts bits from 1
    number, part, held = fresh(df, "_place", "_part", "_bits")
    at = listed.select(place(F.col(listed.columns[0])).alias(number))
    table = at.groupBy(F.bitmap_bucket_number(number).alias(part)).agg(F.bitmap_construct_agg(F.bitmap_bit_position(number)).alias(held))
    rows = df.withColumn(number, place(key)).withColumn(part, F.bitmap_bucket_number(number))
    rows = rows.join(F.broadcast(table), part, "left")  # at most MOST_BITS in all
    byte = F.conv(F.hex(F.substring(held, F.expr(f"bitmap_bit_position({number}) div 8 + 1").cast("int"), F.lit(1))), 16, 10).cast("int")
    bit = F.coalesce(F.getbit(byte, F.expr(f"bitmap_bit_position({number}) % 8").cast("int")) == 1, F.lit(False))
    return rows.select(*[F.col(f"`{c}`") for c in df.columns], bit.alias(flag))


def without(df: DataFrame, key: Column, listed: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """Rows of ``df`` whose key is not in ``listed`` (one column, null means a null key)."""
    name, own = fresh(df, "_listed", "_key")
    listed = listed.toDF(name).distinct()
    if listed.count() <= most:
        return df.join(F.broadcast(listed), key.eqNullSafe(F.col(name)), "left_anti")
    (flag,) = fresh(df, "_flag")
    marked = flagged(df.withColumn(own, key), F.col(own), listed, flag)
    sure = marked.where(~F.col(flag)).drop(own, flag)
    asked = marked.where(flag).join(listed, F.col(own).eqNullSafe(F.col(name)), "left_anti").drop(own, flag)
    return sure.union(asked)


def only(df: DataFrame, key: Column, listed: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """Rows of ``df`` whose key is in ``listed``."""
    name, own, flag = fresh(df, "_listed", "_key", "_flag")
    listed = listed.toDF(name).distinct()
    if listed.count() <= most:
        return df.join(F.broadcast(listed), key.eqNullSafe(F.col(name)), "left_semi")
    marked = flagged(df.withColumn(own, key), F.col(own), listed, flag)
    return marked.where(flag).join(listed, F.col(own).eqNullSafe(F.col(name)), "left_semi").drop(own, flag)
