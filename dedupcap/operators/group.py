"""Groups of volumes: membership tables and the packing of small volumes."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dedupcap.functions import bounds


def members(spark, groups: dict[str, list[str]]) -> DataFrame:
    """Membership of named groups; a volume listed twice counts once."""
    return spark.createDataFrame(sorted({(g, v) for g, vs in groups.items() for v in vs}), "group_id string, volume string")


def random_groups(volumes: DataFrame, size: int, n: int, seed: str) -> DataFrame:
    """``n`` groups of ``size`` volumes, drawn by the md5 of seed, group and name."""
    groups = volumes.select("volume").distinct().crossJoin(volumes.sparkSession.range(n).select(F.concat(F.lit(f"g{size}_"), "id").alias("group_id")))  # names alone
    order = Window.partitionBy("group_id").orderBy(F.md5(F.concat_ws("/", F.lit(seed), "group_id", "volume")))
    return groups.withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= size).select("group_id", "volume")


def pack_small(sizes: DataFrame, unit: float, eps: float, delta: float = bounds.DELTA, col: str = "bytes") -> DataFrame:
    """Groups of small volumes, each large enough for the wanted eps.

    Volumes are lined up from small to large and cut where the running sum passes a
    multiple of the smallest space that reaches eps; one row a volume is ordered.
    """
    least = bounds.min_space_for(eps, delta, unit, 1.0)
    upto = Window.orderBy(col, "volume").rowsBetween(Window.unboundedPreceding, 0)
    bins = sizes.withColumn("bin", F.floor((F.sum(col).over(upto) - F.col(col)) / least).cast("long"))
    return bins.groupBy("bin").agg(F.count("*").alias("members"), F.sum(col).cast("long").alias("bytes"))
