"""Drill-down statistics of deduplication and compression."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dedupcap.operators.estimate import comp


def effectiveness(ss: DataFrame, factor: float) -> DataFrame:
    """Each system: chunks, references, and how much deduplication leaves."""
    return ss.groupBy("system_id").agg(
        F.round(F.count("*") * factor).cast("long").alias("chunks"),
        F.round(F.sum("refs") * factor).cast("long").alias("references"),
        F.round(F.sum(comp()) * factor).cast("long").alias("physical_bytes"),
        F.round(F.sum(F.col("chunk_bytes") * F.col("refs")) * factor).cast("long").alias("logical_bytes"),
        F.round(F.sum("refs") / F.count("*"), 4).alias("mean_refs"),
    )


def ref_histogram(ss: DataFrame) -> DataFrame:
    """Hashes by reference count, with the cumulative share."""
    h = ss.groupBy("refs").agg(F.count("*").alias("hashes"))
    upto = Window.orderBy("refs").rowsBetween(Window.unboundedPreceding, 0)  # one row a count
    return h.withColumn("share", F.round(F.sum("hashes").over(upto) / F.sum("hashes").over(Window.partitionBy(F.lit(1))), 4))


def ref_vs_compression(ss: DataFrame) -> DataFrame:
    """Mean compression ratio by reference count."""
    return ss.groupBy("refs").agg(F.count("*").alias("hashes"), F.round(F.avg(comp() / F.col("chunk_bytes")), 4).alias("ratio"))


def ref_compression_corr(ss: DataFrame) -> DataFrame:
    """Correlation of reference count and compression ratio."""
    return ss.groupBy("system_id").agg(F.round(F.corr(F.col("refs").cast("double"), comp() / F.col("chunk_bytes")), 4).alias("corr"))


def _spread(vs: DataFrame) -> DataFrame:
    return vs.groupBy("system_id", "fp").agg(F.count("*").alias("m"), *(F.bit_xor(F.xxhash64(F.lit(k), "volume")).alias(f"x{k}") for k in (0, 1)))


def holder_sets(vs: DataFrame) -> DataFrame:
    """(system_id, fp, m, weight): one hash for all that the same ``m`` > 1 volumes hold, and their number."""
    return _spread(vs).where("m > 1").groupBy("system_id", "m", "x0", "x1").agg(F.count("*").alias("weight"), F.min("fp").alias("fp"))


def overlap(vs: DataFrame, min_shared: int = 1, most_volumes: int = 1000) -> DataFrame:
    """Volume pairs: shared sampled hashes, Jaccard, containment and lift.

    Hashes that the same volumes hold are paired once, with their number as weight; the
    set of holders is told by two 64-bit sums of its names' hashes. A set of more than
    ``most_volumes`` is paired in blocks of about so many, so that no task gets all of
    its pairs. Nothing is left out: m volumes that share a hash are m*(m-1)/2 pairs.
    """
    held = vs.select("system_id", "fp", "volume")
    size = held.groupBy("system_id", "volume").agg(F.count("*").alias("n"))
    spread, sets = _spread(held), holder_sets(held)
    blocks = F.ceil(F.col("m") / most_volumes)
    near = held.join(sets.select("system_id", "fp", "weight", blocks.alias("blocks")), ["system_id", "fp"]).withColumn("own", F.pmod(F.xxhash64("volume"), F.col("blocks")))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))
    a = near.select("system_id", "fp", F.col("volume").alias("a"), "weight", F.col("own").alias("block_a"), every.alias("block_b"))
    b = near.select("system_id", "fp", F.col("volume").alias("b"), every.alias("block_a"), F.col("own").alias("block_b"))
    pairs = a.join(b, ["system_id", "fp", "block_a", "block_b"]).where("a < b").groupBy("system_id", "a", "b").agg(F.sum("weight").alias("shared")).where(F.col("shared") >= min_shared)
    na, nb = (size.select("system_id", F.col("volume").alias(x), F.col("n").alias(f"n_{x}")) for x in "ab")
    total = spread.groupBy("system_id").agg(F.count("*").alias("h"))
    return pairs.join(na, ["system_id", "a"]).join(nb, ["system_id", "b"]).join(total, "system_id").select(
        "system_id", "a", "b", "shared",
        F.round(F.col("shared") / (F.col("n_a") + F.col("n_b") - F.col("shared")), 4).alias("jaccard"),
        F.round(F.col("shared") / F.least("n_a", "n_b"), 4).alias("containment"),
        F.round(F.col("shared") * F.col("h") / (F.col("n_a") * F.col("n_b")), 4).alias("lift"),
    )


def anti_correlated(vs: DataFrame, min_expected: float = 5.0) -> DataFrame:
    """Volume pairs that share fewer sampled hashes than chance would have them, down to none.

    Pairs are named from the table of volumes, and only where chance alone gives at least
    ``min_expected`` shared hashes, so that a low number says something.
    """
    size = vs.groupBy("system_id", "volume").agg(F.count("*").alias("n"))
    total = vs.groupBy("system_id", "fp").agg(F.lit(1).alias("_")).groupBy("system_id").agg(F.count("*").alias("h"))
    large = size.join(total, "system_id")
    a, b = large.toDF("system_id", "a", "n_a", "h"), size.toDF("system_id", "b", "n_b")
    named = a.join(b, "system_id").where((F.col("a") < F.col("b")) & (F.col("n_a") * F.col("n_b") >= min_expected * F.col("h")))
    both = named.join(overlap(vs).select("system_id", "a", "b", "shared"), ["system_id", "a", "b"], "left").withColumn("shared", F.coalesce("shared", F.lit(0).cast("long")))
    both = both.where(F.col("shared") * F.col("h") < F.col("n_a") * F.col("n_b"))
    return both.select("system_id", "a", "b", "shared", F.round(F.col("n_a") * F.col("n_b") / F.col("h"), 4).alias("expected"), F.round(F.col("shared") * F.col("h") / (F.col("n_a") * F.col("n_b")), 4).alias("lift"))


def explain_volume(vs: DataFrame, volume: str, top: int = 10) -> DataFrame:
    """The volumes that share most with one."""
    mine = vs.where(F.col("volume") == volume).select("system_id", "fp")
    shared = vs.where(F.col("volume") != volume).join(mine, ["system_id", "fp"], "left_semi").groupBy("volume").agg(F.count("*").alias("shared"))
    best = shared.orderBy(F.desc("shared"), "volume").limit(top)
    return best.select(F.col("volume").alias("partner"), "shared", F.row_number().over(Window.orderBy(F.desc("shared"), "volume")).alias("rank"))


def unique_gap(reclaimable: DataFrame, unique: DataFrame) -> DataFrame:
    """How much of what a volume would free its unique bytes miss."""
    r = reclaimable.select("volume", F.col("bytes").alias("reclaimable")).join(unique.select("volume", F.col("bytes").alias("unique_bytes")), "volume")
    return r.where("reclaimable > 0").withColumn("gap", F.round((F.col("reclaimable") - F.col("unique_bytes")) / F.col("reclaimable"), 4))


def summary(ss: DataFrame, factor: float) -> DataFrame:
    """One JSON record a system, to send home."""
    e = effectiveness(ss, factor)
    few = ss.groupBy("system_id").agg(F.round(F.avg((F.col("refs") <= 4).cast("double")), 4).alias("share_1_to_4"))
    return e.join(few, "system_id").select("system_id", F.to_json(F.struct("chunks", "references", "physical_bytes", "logical_bytes", "mean_refs", "share_1_to_4")).alias("record"))
