"""Accuracy measures of estimates against exact answers."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dedupcap.functions import bounds
from dedupcap.operators import baselines, estimate, sketch


def error(est: DataFrame, exact: DataFrame, keys: list[str], col: str = "bytes") -> DataFrame:
    """(estimate - exact) / exact, where exact is above 0; a missing estimate is 0."""
    e = exact.select(*keys, F.col(col).alias("exact")).where("exact > 0")
    return e.join(est.select(*keys, F.col(col).alias("est")), keys, "left").withColumn("est", F.coalesce("est", F.lit(0))).withColumn("err", F.round((F.col("est") - F.col("exact")) / F.col("exact"), 4))


def relative_skew(err: DataFrame, unit: float, delta: float = bounds.DELTA) -> DataFrame:
    """Error over the guaranteed eps of the exact size, inverted for each row; the guarantee is 1."""
    return err.withColumn("eps", bounds.epsilon_of(F.col("exact") / unit, delta)).withColumn("skew", F.round(F.col("err") / F.col("eps"), 4))


def within(skew: DataFrame) -> DataFrame:
    """Shares of entities inside the guarantee and inside half of it."""
    share = lambda limit: F.round(F.avg((F.abs("skew") < limit).cast("double")), 4)
    return skew.agg(F.count("*").alias("n"), share(1.0).alias("within_1"), share(0.5).alias("within_half"), F.max(F.abs("skew")).alias("largest"))


def histogram(skew: DataFrame, width: float = 0.1) -> DataFrame:
    return skew.groupBy((F.floor(F.round(F.col("skew") / width, 6)) * width).cast("decimal(6,1)").cast("double").alias("bucket")).agg(F.count("*").alias("n"))


def factor_ladder(writes: DataFrame, ks: list[int], top: int = 6) -> DataFrame:
    """Errors of the largest volumes at each k; one finest sketch serves all."""
    exact = baselines.exact_reclaimable(writes)
    largest = exact.orderBy(F.desc("bytes"), "volume").limit(top)
    vs, ss = sketch.sketches(writes, min(ks))
    out = None
    for k in ks:  # a handful of levels, one plan
        est = estimate.reclaimable(sketch.coarsen(vs, k), sketch.coarsen(ss, k), 2.0**k, ["system_id", "volume"])
        one = error(est, largest, ["system_id", "volume"]).withColumn("k", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out.select("k", "volume", "exact", "est", "err")


def delete_and_measure(writes: DataFrame, volumes: Column, k: int) -> DataFrame:
    """Predicted reclaimable of a set and what its real deletion frees."""
    before = writes.groupBy("system_id", "fp").agg(F.max("comp_bytes").alias("b")).agg(F.sum("b").alias("before"))
    after = writes.where(~volumes).groupBy("system_id", "fp").agg(F.max("comp_bytes").alias("b")).agg(F.coalesce(F.sum("b"), F.lit(0)).alias("after"))
    vs, ss = sketch.sketches(writes, k)
    one = vs.where(volumes).select(F.lit("set").alias("group_id"), "volume").distinct()
    pred = estimate.reclaimable(sketch.merge(vs, one), ss, 2.0**k, ["group_id"]).select(F.col("bytes").alias("predicted"))
    return before.crossJoin(after).crossJoin(pred).select("predicted", (F.col("before") - F.col("after")).cast("long").alias("freed"))  # single rows


def delete_each(writes: DataFrame, members: DataFrame, k: int) -> DataFrame:
    """The same for many sets that don't overlap (group_id, volume), each deleted alone from the whole log."""
    vs, ss = sketch.sketches(writes, k)
    pred = estimate.reclaimable(sketch.merge(vs, members), ss, 2.0**k, ["group_id"]).select("group_id", F.col("bytes").alias("predicted"))
    held = writes.join(members.select("group_id", "volume").distinct(), "volume", "left").groupBy("system_id", "fp", "group_id").agg(F.max("comp_bytes").alias("z"))
    alone = held.withColumn("sets", F.count("*").over(Window.partitionBy("system_id", "fp"))).where("group_id is not null")
    freed = alone.groupBy("group_id").agg(F.sum(F.when(F.col("sets") == 1, F.col("z")).otherwise(0)).cast("long").alias("freed"))
    return freed.join(pred, "group_id", "left").select("group_id", F.coalesce("predicted", F.lit(0).cast("long")).alias("predicted"), "freed")


def bound_curve(spark, ns: list[float], deltas: list[float]) -> DataFrame:
    """(delta, n, eps): the guarantee against size, for each risk."""
    rows = spark.createDataFrame([(float(n),) for n in ns], "n double")
    return reduce(DataFrame.unionAll, (rows.select(F.lit(d).alias("delta"), "n", bounds.epsilon_of(F.col("n"), d).alias("eps")) for d in deltas))


def coverage(make_writes, salts: list[str], k: int, unit: float, delta: float = bounds.DELTA) -> DataFrame:
    """Share of (salt, volume) trials inside the guarantee; ``make_writes(salt)`` gives the log."""
    exact = baselines.exact_reclaimable(make_writes(None))
    out = None
    for s in salts:
        vs, ss = sketch.sketches(make_writes(s), k)
        one = relative_skew(error(estimate.reclaimable(vs, ss, 2.0**k, ["system_id", "volume"]), exact, ["system_id", "volume"]), unit, delta).withColumn("salt", F.lit(s))
        out = one if out is None else out.unionByName(one)
    return out.groupBy("salt").agg(F.count("*").alias("n"), F.round(F.avg((F.abs("skew") <= 1).cast("double")), 4).alias("inside"))
