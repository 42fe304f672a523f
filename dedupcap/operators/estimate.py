"""Capacities from sketches. ``factor`` is the sampling factor, 2**k.

A reference count that equals the system's is tested inside a conditional sum: as
a filter it would become a second join key and shuffle both sides again.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

def comp() -> Column:
    """Compressed bytes of a chunk: the mean over its references."""
    return F.col("comp_sum") / F.col("comp_n")


def whole(c: Column) -> Column:
    return F.round(c).cast("long")


def distinct_chunks(sk: DataFrame, factor: float, by: list[str]) -> DataFrame:
    return sk.groupBy(*by).agg(whole(F.count_distinct("fp") * factor).alias("distinct_chunks"))


def standalone_space(sk: DataFrame, factor: float, by: list[str], chunk_bytes: int | None = None) -> DataFrame:
    """Bytes in an empty system. With ``chunk_bytes`` the ratio is applied to that size."""
    size = comp() if chunk_bytes is None else comp() / F.col("chunk_bytes") * chunk_bytes
    return sk.groupBy(*by).agg(whole(F.sum(size) * factor).alias("bytes"))


def against_system(sk: DataFrame, ss: DataFrame, window: bool = False) -> DataFrame:
    """Entries beside their system's counts (all_refs, all_phys, all_volumes).

    ``window`` takes the counts over the entries themselves: valid only where all
    volumes of the system are there and none twice.
    """
    if window:
        own = Window.partitionBy("system_id", "fp")
        return sk.withColumns({"all_refs": F.sum("refs").over(own), "all_phys": F.sum("phys").over(own), "all_volumes": F.count("*").over(own)})
    first = [F.col("first_volume").alias("all_first")] if "first_volume" in ss.columns else []
    full = ss.select("system_id", "fp", F.col("refs").alias("all_refs"), F.col("phys").alias("all_phys"), F.col("n_volumes").alias("all_volumes"), *first)
    return sk.join(full, ["system_id", "fp"])


def gone() -> Column:
    """The set holds every reference of the chunk."""
    return F.col("refs") == F.col("all_refs")


def share_of_refs() -> Column:
    return F.col("refs") / F.col("all_refs")


def reclaimable(sk: DataFrame, ss: DataFrame, factor: float, by: list[str], window: bool = False) -> DataFrame:
    """Bytes freed if the set leaves its system, and the number of sampled hashes behind them."""
    freed = F.sum(F.when(gone(), comp() * F.col("all_phys")).otherwise(0.0))
    return against_system(sk, ss, window).groupBy(*by).agg(whole(freed * factor).alias("bytes"), F.sum(gone().cast("long")).alias("n_hashes"))


def reclaimable_metadata(sk: DataFrame, ss: DataFrame, factor: float, by: list[str], per_copy: int, per_reference: int) -> DataFrame:
    """Data bytes, and metadata: every reference frees its own, a chunk's last one that of all copies."""
    both = against_system(sk, ss)
    data = F.sum(F.when(gone(), comp() * F.col("all_phys")).otherwise(0.0))
    meta = F.sum(F.col("refs") * per_reference + F.when(gone(), F.col("all_phys") * per_copy).otherwise(0))
    return both.groupBy(*by).agg(whole(data * factor).alias("data_bytes"), whole(meta * factor).alias("metadata_bytes"))


def reclaimable_range(sk: DataFrame, ss: DataFrame, factor: float, by: list[str]) -> DataFrame:
    """Range where a chunk with several copies may or may not be freed."""
    both = against_system(sk, ss)
    one = F.sum(F.when(gone() & (F.col("all_phys") == 1), comp()).otherwise(0.0))
    every = F.sum(F.when(gone(), comp() * F.col("all_phys")).otherwise(0.0))
    return both.groupBy(*by).agg(whole(one * factor).alias("lo"), whole(every * factor).alias("hi"))


def attributed(sk: DataFrame, ss: DataFrame, factor: float, by: list[str], policy: str = "proportional", share: Column | None = None) -> DataFrame:
    """Share of the physical space that each set carries; policies add up over disjoint sets.

    ``proportional`` to references, ``equal`` for each volume that holds the chunk (a
    group counts as often as its members that hold it), ``first``: all to the set that
    has the chunk's first volume, by time of writing where sketches keep it and else by
    name; ``custom``: a column.
    """
    both = against_system(sk, ss)
    group = "n_volumes" in sk.columns
    holders, first = (F.col("n_volumes"), F.col("first_volume")) if group else (F.lit(1), F.col("volume") if "volume" in sk.columns else F.lit(None))
    part = {"proportional": share_of_refs(), "equal": holders / F.col("all_volumes"), "first": (first == F.col("all_first")).cast("double"), "custom": share}[policy]
    space = F.sum(part * comp() * F.col("all_phys"))
    raw = F.sum(part * F.col("chunk_bytes") * F.col("all_phys"))
    return both.groupBy(*by).agg(F.round(space * factor, 2).alias("attributed"), F.round(raw * factor, 2).alias("dedupe_only"))


def savings(att: DataFrame, meta: DataFrame, by: list[str]) -> DataFrame:
    """Savings by deduplication and by compression behind it."""
    return att.join(meta.select(*by, "written_bytes"), by).select(
        *by, "written_bytes", "attributed", "dedupe_only", F.round(F.col("written_bytes") - F.col("dedupe_only"), 2).alias("dedup_saving"), F.round(F.col("dedupe_only") - F.col("attributed"), 2).alias("compression_saving")
    )


def reduction_ratio(space: DataFrame, meta: DataFrame, by: list[str], col: str = "bytes") -> DataFrame:
    """Physical over logical: smaller is better."""
    return space.join(meta.select(*by, "written_bytes"), by).withColumn("ratio", F.round(F.col(col) / F.col("written_bytes"), 4))


def all_volumes(vs: DataFrame, ss: DataFrame, meta: DataFrame, factor: float) -> DataFrame:
    """Every capacity of every volume from one join and one aggregate; empty volumes show zeros."""
    return capacities(vs, ss, meta, factor, ["system_id", "volume"])


def all_groups(groups: DataFrame, ss: DataFrame, meta: DataFrame, members: DataFrame, factor: float) -> DataFrame:
    """The same for group sketches, and savings; what was written is the sum over members."""
    own = meta.join(members.select("group_id", "volume").distinct(), "volume").groupBy("group_id", "system_id").agg(F.sum("written_bytes").alias("written_bytes"), F.sum("unhashed_bytes").alias("unhashed_bytes"))
    return with_savings(capacities(groups, ss, own, factor, ["group_id", "system_id"]))


def all_systems(ss: DataFrame, meta: DataFrame, factor: float) -> DataFrame:
    """The same for whole systems: what a system holds is what it would free."""
    own = meta.groupBy("system_id").agg(F.sum("written_bytes").alias("written_bytes"), F.sum("unhashed_bytes").alias("unhashed_bytes"))
    return with_savings(capacities(ss, ss, own, factor, ["system_id"]))


def with_savings(report: DataFrame) -> DataFrame:
    return report.withColumn("dedup_saving", F.round(F.col("written") - F.col("dedupe_only"), 2)).withColumn("compression_saving", F.round(F.col("dedupe_only") - F.col("attributed"), 2))


def capacities(sk: DataFrame, ss: DataFrame, meta: DataFrame, factor: float, by: list[str]) -> DataFrame:
    """Every capacity of each set of ``by``; sets of ``meta`` without sampled chunks show zeros."""
    got = against_system(sk, ss).groupBy(*by).agg(
        whole(F.sum(comp()) * factor).alias("standalone"),
        whole(F.sum(F.when(gone(), comp() * F.col("all_phys")).otherwise(0.0)) * factor).alias("reclaimable"),
        whole(F.sum(F.when(F.col("all_refs") == 1, comp()).otherwise(0.0)) * factor).alias("unique_bytes"),
        F.round(F.sum(share_of_refs() * comp() * F.col("all_phys")) * factor, 2).alias("attributed"),
        F.round(F.sum(share_of_refs() * F.col("chunk_bytes") * F.col("all_phys")) * factor, 2).alias("dedupe_only"),
        F.count("*").alias("n_hashes"),
    )
    full = meta.select(*by, (F.col("written_bytes") + F.col("unhashed_bytes")).alias("written")).join(got, by, "left")
    return full.select(*by, "written", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("standalone", "reclaimable", "unique_bytes", "attributed", "dedupe_only", "n_hashes")])


def target_space(sk: DataFrame, target: DataFrame, factor: float, by: list[str]) -> DataFrame:
    """Bytes that a set would take in a target system: one copy of each absent chunk."""
    absent = sk.join(target.select("fp"), "fp", "left_anti")
    return sk.select(*by).distinct().join(absent.groupBy(*by).agg(whole(F.sum(comp()) * factor).alias("bytes")), by, "left").select(*by, F.coalesce("bytes", F.lit(0)).alias("bytes"))


def target_matrix(sk: DataFrame, ss: DataFrame, factor: float, by: list[str], systems: DataFrame | None = None) -> DataFrame:
    """The same for every set and every other system: own size less the overlap.

    One equi-join on fp serves all targets; only (set, system) names are crossed.
    """
    own = sk.groupBy("system_id", *by).agg((F.sum(comp()) * factor).alias("size"))
    overlap = sk.select("system_id", *by, "fp", comp().alias("c")).join(ss.select(F.col("system_id").alias("target"), "fp"), "fp").where("system_id != target")
    shared = overlap.groupBy("system_id", *by, "target").agg((F.sum("c") * factor).alias("shared"))
    names = ss.select(F.col("system_id").alias("target")).distinct() if systems is None else systems
    pairs = own.crossJoin(names).where("system_id != target")  # sets times systems, no hashes
    return pairs.join(shared, ["system_id", *by, "target"], "left").select("system_id", *by, "target", whole(F.col("size") - F.coalesce("shared", F.lit(0.0))).alias("bytes"))


def what_if(groups: DataFrame, ss: DataFrame, factor: float) -> DataFrame:
    """For group sketches: freed at the source, needed at each target, and the net gain."""
    freed = reclaimable(groups, ss, factor, ["group_id", "system_id"]).select("group_id", "system_id", F.col("bytes").alias("freed"))
    need = target_matrix(groups, ss, factor, ["group_id"]).select("group_id", "system_id", "target", F.col("bytes").alias("needed"))
    return need.join(freed, ["group_id", "system_id"]).select("group_id", F.col("system_id").alias("source"), "target", "freed", "needed", (F.col("freed") - F.col("needed")).alias("net"))
