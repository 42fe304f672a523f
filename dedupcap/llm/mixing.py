"""Mixing sources to target weights by Sainte-Laguë apportionment.

Every source's words lie on a line in a seeded order, cut into shards and, within a
shard, into blocks of equal length. Blocks are seats: sources get seats by the
highest quotients of their targets, shards of a source by the highest quotients of
their words, and a shard takes its integer quota of blocks by a seeded permutation.
Only counts for each (source, bucket) are gathered; documents meet their bucket's
numbers in one join and are ordered within a bucket. A bucket is chosen by a hash of
id and text, and there are about as many as take ``ROWS`` documents each, so a hot
source, or one id on many rows, is spread like any other.

Targets are filled like connected vessels: ``share`` of all words in proportion to
weights, none above ``most`` times its source's words.

Edge cases: a null source is a source of its own, the last; null and empty texts have
size 0 and take 0; ids may repeat or be null (order falls back on size, and rows that
are equal in both are interchangeable); an empty table gives no rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dedupcap.llm.runtime import saved

WORDS = r"[^\x20\x09-\x0D]+"
WEIGHTS, SHARE, MOST = (3, 1, 2), 1.5, 2
BLOCK = 16  # words of a block
SHARD = 1 << 16  # words of a shard, unless the source needs more than SHARDS
SHARDS = 4096  # of a source, at most
ROWS = 1 << 14  # documents of a bucket, about, when all are of one source
LEAST_BUCKETS = 4096
SEED = 20240501
# Primes above any number of blocks of a shard; one of them steps through its blocks.
STEPS = (2147483647, 2147483629, 2147483587, 2147483579, 2147483563)


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text.cast("string"), F.lit(WORDS)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: tuple = WEIGHTS, share: float = SHARE, most: int = MOST) -> DataFrame:
    """(src, none, source_size, target) from one row (src, none, source_size) a source.

    Windows here run over the table of sources, not of documents.
    """
    names = Window.orderBy("none", "src")
    weight = F.element_at(F.array(*map(F.lit, map(float, weights))), ((F.row_number().over(names) - 1) % len(weights) + 1).cast("int"))
    t = sizes.withColumn("weight", weight).withColumn("cap", (F.col("source_size") * most).cast("double"))
    full = Window.orderBy(F.col("cap") / F.col("weight"), "none", "src")
    before, after = full.rowsBetween(Window.unboundedPreceding, -1), full.rowsBetween(0, Window.unboundedFollowing)
    everything = Window.partitionBy(F.lit(1))
    level = (F.sum("source_size").over(everything) * share - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after)
    t = t.withColumn("level", level)
    fits = F.min(F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.struct(F.col("cap") / F.col("weight"), F.col("level").alias("at")))).over(everything)
    return t.withColumn("level", fits["at"]).select("src", "none", "source_size", F.least("cap", F.coalesce(F.col("level") * F.col("weight"), F.col("cap"))).alias("target"))


def apportion(votes: DataFrame, group: list[str], key: list[str], vote: str, seats: str, out: str) -> DataFrame:
    """Adds Sainte-Laguë seats to each row; ``seats`` is the same for all rows of a group.

    At a divisor a little above the final one the seats that are sure follow by
    rounding; the few that are left go to the highest remaining quotients, so no
    more than about three candidates a row are ever ranked.
    """
    own = Window.partitionBy(*group) if group else Window.partitionBy(F.lit(1))
    live = votes.where(F.col(vote) > 0)
    live = live.withColumn("_v", F.sum(F.col(vote).cast("double")).over(own)).withColumn("_n", F.count("*").over(own))
    sure = F.greatest(F.lit(0), F.floor(F.col(vote) * (F.col(seats) - F.col("_n") / 2) / F.col("_v") + 0.5) - 1).cast("long")
    most = (F.floor(F.col(vote) * (F.col(seats) + F.col("_n") / 2) / F.col("_v") + 0.5) + 1).cast("long")
    live = live.withColumn("_sure", sure).withColumn("_left", F.col(seats) - F.sum("_sure").over(own))
    asked = live.select(*group, *key, vote, "_sure", "_left", F.explode(F.sequence(F.col("_sure") + 1, F.greatest(most, F.col("_sure") + 1))).alias("_k"))
    ranked = asked.withColumn("_place", F.row_number().over(own.orderBy((F.col(vote) / (2 * F.col("_k") - 1)).desc(), *key, "_k")))
    got = ranked.groupBy(*group, *key).agg((F.first("_sure") + F.sum((F.col("_place") <= F.col("_left")).cast("long"))).alias(out))
    return votes.join(got, [*group, *key], "left").withColumn(out, F.coalesce(out, F.lit(0).cast("long")))


def mix(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", block: int = BLOCK, shard: int = SHARD, seed: int = SEED) -> DataFrame:
    """id, source, size, source_size, target and taken (words, repeats counted) of every row."""
    buckets_of = max(LEAST_BUCKETS, 1 << math.ceil(math.log2(max(1, df.count() / ROWS))))
    docs = df.select(
        F.col(id_col).alias("id"),
        F.coalesce(F.col(source_col).cast("string"), F.lit("")).alias("src"),
        F.col(source_col).isNull().alias("none"),
        F.pmod(F.xxhash64(F.lit(seed), F.col(id_col), F.col(text_col)), F.lit(buckets_of)).cast("int").alias("bucket"),
        word_count(F.col(text_col)).alias("size"),
    )
    source, place = ["src", "none"], ["src", "none", "bucket"]
    counts = saved(docs.groupBy(*place).agg(F.sum("size").alias("words")), "buckets")
    wanted = targets(counts.groupBy(*source).agg(F.sum("words").alias("source_size")))
    wanted = wanted.withColumn("all_seats", F.round(F.sum("target").over(Window.partitionBy(F.lit(1))) / block).cast("long"))
    wanted = saved(apportion(wanted, [], source, "target", "all_seats", "seats").drop("all_seats"), "sources")
    in_shard = F.floor(F.col("bucket") * F.least(F.lit(SHARDS), F.greatest(F.lit(1), F.ceil(F.col("source_size") / shard))) / buckets_of).cast("int")
    buckets = counts.join(wanted, source).withColumn("shard", in_shard)
    shards = buckets.groupBy(*source, "shard").agg(F.sum("words").alias("shard_words"), F.first("seats").alias("seats"))
    shards = apportion(shards, source, ["shard"], "shard_words", "seats", "quota").drop("seats")
    line = Window.partitionBy(*source, "shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    buckets = buckets.withColumn("offset", F.coalesce(F.sum("words").over(line), F.lit(0)))
    blocks = F.greatest(F.lit(1), F.round(F.col("shard_words") / block)).cast("long")
    h = F.xxhash64(F.lit(seed), "src", "none", "shard")
    plan = buckets.join(shards, [*source, "shard"]).withColumn("n", blocks)
    plan = plan.withColumn("quota", F.least("quota", MOST * F.col("n"))).select(
        *place, "source_size", "target", "offset", "n", "shard_words",
        F.floor(F.col("quota") / F.col("n")).cast("long").alias("each"),
        (F.col("quota") % F.col("n")).alias("extra"),
        F.pmod(F.element_at(F.array(*map(F.lit, map(int, STEPS))), (F.pmod(h, F.lit(len(STEPS))) + 1).cast("int")).cast("long"), F.col("n")).alias("step"),
        F.pmod(h, F.col("n")).alias("shift"),
    )
    plan = saved(plan, "plan")
    inside = Window.partitionBy(*place).orderBy(F.xxhash64(F.lit(seed + 1), "id"), "id", "size").rowsBetween(Window.unboundedPreceding, 0)
    lined = docs.join(plan, place).withColumn("end", F.col("offset") + F.sum("size").over(inside)).withColumn("begin", F.col("end") - F.col("size"))
    lined = lined.withColumn("first", F.expr("((begin + 1) * n - 1) div shard_words")).withColumn("last", F.expr("(end * n - 1) div shard_words"))
    chosen = F.expr(
        "aggregate(sequence(first, last), 0L, (acc, k) -> acc + if(pmod(k * step + shift, n) < extra,"
        " least(end, ((k + 1) * shard_words) div n) - greatest(begin, (k * shard_words) div n), 0L))"
    )
    taken = F.when(F.col("size") > 0, F.col("size") * F.col("each") + F.when(F.col("extra") > 0, chosen).otherwise(0)).otherwise(0).cast("long")
    return lined.select(F.col("id").alias(id_col), F.when(~F.col("none"), F.col("src")).alias(source_col), "size", "source_size", "target", taken.alias("taken"))
