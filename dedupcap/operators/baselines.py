"""What sketches are compared with. Exact answers come from the write log, on a path of their own."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dedupcap.operators.estimate import against_system, whole


def exact_chunks(writes: DataFrame) -> DataFrame:
    """(system, volume, fp) with exact references beside those of the system."""
    per = writes.groupBy("system_id", "volume", "fp").agg(F.count("*").alias("r"), F.max("comp_bytes").alias("c"))
    return per.withColumn("all_r", F.sum("r").over(Window.partitionBy("system_id", "fp")))


def exact_reclaimable(writes: DataFrame) -> DataFrame:
    return exact_chunks(writes).groupBy("system_id", "volume").agg(F.sum(F.when(F.col("r") == F.col("all_r"), F.col("c")).otherwise(0)).cast("long").alias("bytes"))


def exact_attributed(writes: DataFrame) -> DataFrame:
    return exact_chunks(writes).groupBy("system_id", "volume").agg(F.round(F.sum(F.col("r") / F.col("all_r") * F.col("c")), 2).alias("bytes"))


def exact_standalone(writes: DataFrame) -> DataFrame:
    return writes.groupBy("system_id", "volume", "fp").agg(F.max("comp_bytes").alias("c")).groupBy("system_id", "volume").agg(F.sum("c").cast("long").alias("bytes"))


def exact_target(writes: DataFrame) -> DataFrame:
    """Every volume in every other system, from all chunks."""
    own = writes.groupBy("system_id", "volume", "fp").agg(F.max("comp_bytes").alias("c"))
    held = writes.select(F.col("system_id").alias("target"), "fp").distinct()
    shared = own.join(held, "fp").where("system_id != target").groupBy("system_id", "volume", "target").agg(F.sum("c").alias("shared"))
    size = own.groupBy("system_id", "volume").agg(F.sum("c").alias("size"))
    pairs = size.crossJoin(held.select("target").distinct()).where("system_id != target")
    return pairs.join(shared, ["system_id", "volume", "target"], "left").select("system_id", "volume", "target", (F.col("size") - F.coalesce("shared", F.lit(0))).cast("long").alias("bytes"))


def unique_bytes(vs: DataFrame, ss: DataFrame, factor: float) -> DataFrame:
    """Chunks written once: additive, and blind to duplicates inside a volume."""
    c = F.col("comp_sum") / F.col("comp_n")
    return against_system(vs, ss).groupBy("system_id", "volume").agg(whole(F.sum(F.when(F.col("all_refs") == 1, c).otherwise(0.0)) * factor).alias("bytes"))


def additive(writes: DataFrame) -> DataFrame:
    """Counters a volume could keep by itself: logical bytes and compressed bytes without deduplication."""
    return writes.groupBy("system_id", "volume").agg(F.sum("chunk_bytes").alias("logical_bytes"), F.sum("comp_bytes").alias("compressed_bytes"))


def naive_group_sum(reclaimable: DataFrame, members: DataFrame) -> DataFrame:
    """Sum of single answers as the group's answer: it misses what only members share."""
    return reclaimable.join(members.select("group_id", "volume").distinct(), "volume").groupBy("group_id").agg(F.sum("bytes").alias("bytes"))


def pairwise_group(vs: DataFrame, ss: DataFrame, members: DataFrame, factor: float) -> DataFrame:
    """Inclusion and exclusion cut at pairs.

    Single answers plus, for each pair, the chunks that only these two volumes hold.
    Such chunks have two volumes, so they are found from entries whose chunk has
    exactly two and no pair is ever formed on widely shared chunks.
    """
    c = F.col("comp_sum") / F.col("comp_n")
    both = against_system(vs, ss).join(members.select("group_id", "volume").distinct(), "volume")
    few = both.where("all_volumes <= 2").groupBy("group_id", "system_id", "fp").agg(
        F.count("*").alias("n"), F.sum("refs").alias("refs"), F.max("all_refs").alias("all_refs"), F.max(c * F.col("all_phys")).alias("bytes")
    )
    return few.groupBy("group_id").agg(whole(F.sum(F.when(F.col("refs") == F.col("all_refs"), F.col("bytes")).otherwise(0.0)) * factor).alias("bytes"))


def logical_sample(writes: DataFrame, one_in: int = 8) -> DataFrame:
    """Compression alone, from a sample of addresses rather than of fingerprints."""
    address = F.conv(F.substring(F.md5(F.concat_ws("/", "volume", "lba")), 1, 8), 16, 10).cast("long")
    return writes.where(address % one_in == 0).groupBy("system_id", "volume").agg(F.round(F.sum("comp_bytes") / F.sum("chunk_bytes"), 4).alias("ratio"), F.count("*").alias("n"))


def approximate_distinct(writes: DataFrame, rsd: float = 0.02) -> DataFrame:
    """Distinct chunks from a constant-size counting sketch: it can be united, not subtracted."""
    return writes.groupBy("system_id", "volume").agg(F.approx_count_distinct("fp", rsd).alias("distinct_chunks"))


def mergeable_distinct(writes: DataFrame, members: DataFrame) -> DataFrame:
    """Distinct chunks of groups from united per-volume counting sketches."""
    per = writes.groupBy("volume").agg(F.hll_sketch_agg("fp").alias("h"))
    return per.join(members.select("group_id", "volume").distinct(), "volume").groupBy("group_id").agg(F.hll_sketch_estimate(F.hll_union_agg("h")).alias("distinct_chunks"))


def merge_by_volume(vs: DataFrame, members: DataFrame) -> DataFrame:
    """Merging after dealing entries out by volume: as uneven as the volumes, for comparison only."""
    from dedupcap.operators.sketch import merge

    return merge(vs.repartition("volume"), members)
