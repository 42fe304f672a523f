"""The experiment workloads on the given tables: one function each.

All take (spark, sf_dir, k) and return a DataFrame; timings (ingest, analysis, group
queries, merges by workers, plans) are in ``bench.py``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dedupcap import evaluate
from dedupcap.functions import bounds
from dedupcap.operators import baselines, estimate, group, insights, placement, sketch
from dedupcap.sources import fixtures
from dedupcap.streaming import collect

BY = ["system_id", "volume"]
UNIT = {"doc_blocks": 512.0, "doc_lines": 512.0, "page_tags": 512.0, "unit_catalog": 8000.0}


def _log(spark, sf_dir, fixture, systems=1, **options) -> DataFrame:
    return fixtures.in_systems(getattr(fixtures, fixture)(spark, sf_dir, **options), systems)


def unit(fixture: str) -> float:
    """Largest weight of a chunk, the yardstick of the guarantee."""
    return UNIT.get(fixture, 8192.0)


def synthetic(spark: SparkSession, sf_dir: str, k: int = 4) -> DataFrame:
    """Units of known ratios: estimate, exact answer and skew of every volume."""
    return trace(spark, sf_dir, k, "unit_catalog")


def delete_and_measure(spark: SparkSession, sf_dir: str, k: int = 2, volumes: tuple[str, ...] = ("src0/en", "src1/en")) -> DataFrame:
    return evaluate.delete_and_measure(_log(spark, sf_dir, "doc_blocks"), F.col("volume").isin(*volumes), k)


def trace(spark: SparkSession, sf_dir: str, k: int = 3, fixture: str = "doc_blocks", ratio_one: bool = False, delta: float = bounds.DELTA) -> DataFrame:
    """Reclaimable of every volume against brute force, as error and relative skew."""
    w = _log(spark, sf_dir, fixture)
    w = w.withColumn("comp_bytes", F.col("chunk_bytes")) if ratio_one else w
    vs, ss = sketch.sketches(w, k)
    err = evaluate.error(estimate.reclaimable(vs, ss, 2.0**k, BY), baselines.exact_reclaimable(w), BY)
    return evaluate.relative_skew(err, unit(fixture) * 2**k, delta)


def random_group_queries(spark: SparkSession, sf_dir: str, k: int = 3, sizes: tuple[int, ...] = (3, 12), n: int = 50, seed: str = "groups") -> DataFrame:
    vs, ss = sketch.sketches(_log(spark, sf_dir, "supplier_rows"), k)
    out = None
    for size in sizes:
        one = estimate.reclaimable(sketch.merge(vs, group.random_groups(vs, size, n, seed)), ss, 2.0**k, ["group_id"]).withColumn("size", F.lit(size))
        out = one if out is None else out.unionByName(one)
    return out


def accuracy(spark: SparkSession, sf_dir: str, k: int = 3, fixture: str = "doc_blocks") -> DataFrame:
    """Shares of volumes inside the guarantee and inside half of it."""
    return evaluate.within(trace(spark, sf_dir, k, fixture))


def factor_ladder(spark: SparkSession, sf_dir: str, k: int = 1, levels: int = 6, fixture: str = "doc_blocks") -> DataFrame:
    return evaluate.factor_ladder(_log(spark, sf_dir, fixture), list(range(k, k + levels)))


def migration(spark: SparkSession, sf_dir: str, k: int = 0, fixture: str = "page_tags", source: str = "s0", share: float = 1 / 7, max_rounds: int | None = None, **options) -> DataFrame:
    """Greedy plan out of one of four systems until a share of the mean system is freed."""
    return _migrations(spark, sf_dir, k, fixture, [source], share, max_rounds, **options)


def migrations(spark: SparkSession, sf_dir: str, k: int = 0, fixture: str = "page_tags", share: float = 1 / 7, **options) -> DataFrame:
    """The same plan out of each of the four systems."""
    return _migrations(spark, sf_dir, k, fixture, [f"s{n}" for n in range(4)], share, **options)


def _migrations(spark, sf_dir, k, fixture, sources, share, max_rounds=None, **options) -> DataFrame:
    vs = placement.checkpoint(sketch.sketches(_log(spark, sf_dir, fixture, 4, **options), k)[0])
    sizes = [r.bytes for r in estimate.standalone_space(sketch.system_sketch(vs), 2.0**k, ["system_id"]).collect()]  # four rows
    return placement.greedy_each(vs, sources, round(share * sum(sizes) / len(sizes)), 2.0**k, max_rounds=max_rounds, checkpointed=True)


def unique_gap(spark: SparkSession, sf_dir: str, k: int = 0, fixture: str = "band_rows") -> DataFrame:
    """Mean gap between reclaimable and unique bytes."""
    vs, ss = sketch.sketches(_log(spark, sf_dir, fixture), k)
    gaps = insights.unique_gap(estimate.reclaimable(vs, ss, 2.0**k, BY), baselines.unique_bytes(vs, ss, 2.0**k))
    return gaps.agg(F.round(F.avg("gap"), 4).alias("mean_gap"), F.count("*").alias("volumes"))


def references_and_compression(spark: SparkSession, sf_dir: str, k: int = 0, fixture: str = "supplier_rows") -> DataFrame:
    ss = sketch.sketches(_log(spark, sf_dir, fixture), k)[1].where("chunk_bytes > 0")
    return insights.ref_vs_compression(ss).join(insights.ref_histogram(ss).select("refs", "share"), "refs")


def bound_curve(spark: SparkSession, sf_dir: str, k: int = 0) -> DataFrame:
    return evaluate.bound_curve(spark, bounds.grid(16, 8.0), [0.01, bounds.DELTA, 1e-5])


def control(spark: SparkSession, sf_dir: str, k: int = 0, fixture: str = "talk") -> DataFrame:
    """``talk`` and ``vector_blocks`` share nothing; ``shared_parts`` shares all."""
    w = _log(spark, sf_dir, fixture)
    vs, ss = sketch.sketches(w, k)
    return estimate.all_volumes(vs, ss, sketch.volume_meta(w), 2.0**k)


def change_stream(spark: SparkSession, sf_dir: str, k: int = 1) -> DataFrame:
    """Live references of the change log, the batch form."""
    return collect.latest(fixtures.event_log(spark, sf_dir), k)
