"""Greedy migration, with its first rounds unrolled in SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from dedupcap import workloads
from dedupcap.catalogue.registry import base, pair, query
from dedupcap.operators import estimate, placement

SOURCE, FAR = "s0", 10**15
_ORDER = "ORDER BY (cost <= 0) DESC, CASE WHEN cost <= 0 THEN freed END DESC NULLS LAST, CASE WHEN cost > 0 THEN gain / cost END DESC NULLS LAST, volume, target LIMIT 1"


def _round(n: int, gain: str, cost: str) -> str:
    """CTEs of round n: sketches as of now, scores, the pick, and the sketches behind the move."""
    v = f"v{n - 1}"
    return f"""f{n} AS (SELECT *, sum(refs) OVER (PARTITION BY system_id, fp) AS a FROM {v}),
fr{n} AS (SELECT volume, round(sum(CASE WHEN refs = a THEN c ELSE 0 END))::BIGINT AS freed FROM f{n} WHERE system_id = '{SOURCE}' GROUP BY volume),
t{n} AS (SELECT DISTINCT system_id AS target, fp FROM {v}),
o{n} AS (SELECT v.volume, t.target, sum(v.c) AS shared FROM {v} v JOIN t{n} t ON v.fp = t.fp WHERE v.system_id = '{SOURCE}' AND t.target <> '{SOURCE}' GROUP BY ALL),
z{n} AS (SELECT volume, sum(c) AS size FROM {v} WHERE system_id = '{SOURCE}' GROUP BY volume),
q{n} AS (SELECT z.volume, t.target, freed, round(size - coalesce(shared, 0))::BIGINT AS needed FROM z{n} z CROSS JOIN (SELECT DISTINCT target FROM t{n} WHERE target <> '{SOURCE}') t LEFT JOIN o{n} o ON o.volume = z.volume AND o.target = t.target JOIN fr{n} fr ON fr.volume = z.volume WHERE freed > 0),
b{n} AS (SELECT volume, target, freed, needed FROM (SELECT *, {gain} AS gain, {cost} AS cost FROM q{n}) {_ORDER}),
v{n} AS (SELECT volume, fp, refs, c, CASE WHEN volume IN (SELECT volume FROM b{n}) THEN (SELECT target FROM b{n}) ELSE system_id END AS system_id FROM {v})"""


def _rounds(n: int, gain: str = "freed::DOUBLE", cost: str = "needed::DOUBLE") -> str:
    return base("page_tags", 0, 4) + ", v0 AS (SELECT volume, fp, refs, c, system_id FROM b),\n" + ",\n".join(_round(k, gain, cost) for k in range(1, n + 1))


_ROWS = " UNION ALL ".join(f"SELECT {k} AS round, volume, '{SOURCE}' AS source, target, freed, needed FROM b{k}" for k in (1, 2, 3))
_CUM = f"SELECT *, (sum(freed) OVER (ORDER BY round))::BIGINT AS cum_freed, (sum(needed) OVER (ORDER BY round))::BIGINT AS cum_needed FROM ({_ROWS})"


@query("greedy_scores", _rounds(1) + " SELECT volume, target, freed, needed FROM q1")
def greedy_scores(spark, sf):
    return placement.scores(pair(spark, sf, "page_tags", 0, 4)[0], SOURCE, 1.0).where("freed > 0").select("volume", "target", "freed", "needed")


@query("greedy_round1", _rounds(1) + " SELECT volume, target, freed, needed FROM b1")
def greedy_round1(spark, sf):
    s = placement.scores(pair(spark, sf, "page_tags", 0, 4)[0], SOURCE, 1.0).where("freed > 0")
    return placement.pick(s).select("volume", "target", "freed", "needed")


@query("greedy_3_rounds", _rounds(3) + " " + _ROWS)
def greedy_3_rounds(spark, sf):
    return placement.greedy(pair(spark, sf, "page_tags", 0, 4)[0], SOURCE, FAR, 1.0, max_rounds=3).drop("cum_freed", "cum_needed")


@query("plan_progress", _rounds(3) + " " + _CUM)
def plan_progress(spark, sf):
    return placement.greedy(pair(spark, sf, "page_tags", 0, 4)[0], SOURCE, FAR, 1.0, max_rounds=3)


@query("greedy_incremental", _rounds(3) + " " + _CUM)
def greedy_incremental(spark, sf):
    """The same rounds, re-scoring only what a move touched."""
    return placement.greedy_incremental(pair(spark, sf, "page_tags", 0, 4)[0], SOURCE, FAR, 1.0, max_rounds=3)


@query("greedy_penalty", _rounds(3, cost="needed + 1000.0") + " " + _CUM)
def greedy_penalty(spark, sf):
    """A penalty for each move keeps small volumes from winning."""
    return placement.greedy(pair(spark, sf, "page_tags", 0, 4)[0], SOURCE, FAR, 1.0, penalty=1000.0, max_rounds=3)


WEIGHTS = {"s1": 1.0, "s2": 2.0, "s3": 4.0}


@query("greedy_weighted", _rounds(3, cost="needed * CASE target " + " ".join(f"WHEN '{t}' THEN {w}" for t, w in WEIGHTS.items()) + " ELSE 1.0 END + 1000.0") + " " + _CUM)
def greedy_weighted(spark, sf):
    """Far targets cost more."""
    weight = spark.createDataFrame([(SOURCE, t, w) for t, w in WEIGHTS.items()], "source string, target string, transfer_weight double")
    return placement.greedy(pair(spark, sf, "page_tags", 0, 4)[0], SOURCE, FAR, 1.0, penalty=1000.0, weight=weight, max_rounds=3)


@query("greedy_cautious", _rounds(3, "freed - sqrt(freed * 64.0)", "needed + sqrt(needed * 64.0)") + " " + _CUM)
def greedy_cautious(spark, sf):
    """Scores by what is freed at least and needed at most, one deviation away."""
    return placement.greedy(pair(spark, sf, "page_tags", 0, 4)[0], SOURCE, FAR, 1.0, conservative=True, unit=64.0, max_rounds=3)


@query("correlated_pairs", base("page_tags16", 0, 4) + ", x AS (SELECT volume, fp FROM vs WHERE system_id = 's0'), n AS (SELECT volume, count(*) AS n FROM x GROUP BY 1), p AS (SELECT a.volume AS a, b.volume AS b, count(*) AS s FROM x a JOIN x b ON a.fp = b.fp AND a.volume <> b.volume GROUP BY ALL),"
       " j AS (SELECT a, b, round(s / (m.n + o.n - s), 4) AS j FROM p JOIN n m ON m.volume = a JOIN n o ON o.volume = b), t AS (SELECT a, b FROM j WHERE j >= 0.01 QUALIFY row_number() OVER (PARTITION BY a ORDER BY j DESC, b) = 1)"
       " SELECT t.a AS volume, least(t.a, t.b) || '+' || greatest(t.a, t.b) AS unit FROM t JOIN t u ON u.a = t.b AND u.b = t.a")  # fmt: skip
def correlated_pairs(spark, sf):
    """Volumes of a system that are each other's best."""
    vs = pair(spark, sf, "page_tags", 0, 4, by="mod16")[0]
    return placement.mutual_pairs(vs.where(F.col("system_id") == SOURCE), 0.01)


_GOAL = "(SELECT round(sum(z) / count(*) / 7.0) FROM (SELECT system_id, sum(comp_sum / comp_n)::BIGINT AS z FROM ss GROUP BY 1))"


@query("migration_goal", base("page_tags", 0, 4) + f"SELECT {_GOAL}::BIGINT AS wanted, 4 AS plans, true AS reached, true AS net_gain")
def migration_goal(spark, sf):
    """Plans out of each system: all reach the goal, and free more than they need."""
    plans = workloads.migrations(spark, sf)
    ends = plans.groupBy("source").agg(F.max("cum_freed").alias("freed"), F.max("cum_needed").alias("needed"))
    size = estimate.standalone_space(pair(spark, sf, "page_tags", 0, 4)[1], 1.0, ["system_id"]).agg(F.round(F.avg("bytes") / 7).cast("long").alias("wanted"))
    return ends.crossJoin(size).groupBy("wanted").agg(F.count("*").cast("int").alias("plans"), F.bool_and(F.col("freed") >= F.col("wanted")).alias("reached"), F.bool_and(F.col("freed") > F.col("needed")).alias("net_gain"))  # four rows


@query("home_system", base("page_tags", 0, 4) + ", o AS (SELECT v.volume, s.system_id AS target, sum(v.c) AS shared FROM b v JOIN ss s ON v.fp = s.fp WHERE s.system_id <> v.system_id GROUP BY ALL), z AS (SELECT volume, system_id, sum(c) AS size FROM b GROUP BY ALL),"
       " q AS (SELECT z.volume, z.system_id, t.target, round(size - coalesce(shared, 0))::BIGINT AS bytes FROM z JOIN (SELECT DISTINCT system_id AS target FROM ss) t ON t.target <> z.system_id LEFT JOIN o ON o.volume = z.volume AND o.target = t.target)"
       " SELECT volume, system_id AS now, target AS best_other, bytes FROM q QUALIFY row_number() OVER (PARTITION BY volume ORDER BY bytes, target) = 1")  # fmt: skip
def home_system(spark, sf):
    return placement.home_system(pair(spark, sf, "page_tags", 0, 4)[0], 1.0)


@query("system_space", base("page_tags", 0, 4) + "SELECT system_id, sum(comp_sum / comp_n)::BIGINT AS bytes FROM ss GROUP BY system_id")
def system_space(spark, sf):
    return estimate.standalone_space(pair(spark, sf, "page_tags", 0, 4)[1], 1.0, ["system_id"]).select("system_id", F.col("bytes"))
