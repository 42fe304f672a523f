"""Bounds, and accuracy against exact answers."""

from __future__ import annotations

from pyspark.sql import functions as F

from dedupcap import evaluate, workloads
from dedupcap.catalogue.registry import GONE, base, kept, log, pair, query, volumes, writes
from dedupcap.functions import bounds
from dedupcap.operators import baselines, estimate, group, sketch

_EPS, _NS = (0.05, 0.1, 0.25, 0.5, 1.0), (5.0, 50.0, 500.0, 5000.0)
_Z = 3.2905  # five in ten thousand, one-sided
UNIT = 512.0  # largest block of 128 characters in UTF-8, the weight that bounds an entry
_SPARK_GRID = [(e, n) for e in _EPS for n in _NS]
_SQL_GRID = ", ".join(f"({e}::DOUBLE, {n}::DOUBLE)" for e, n in _SPARK_GRID)


@query("tail_bounds", f"SELECT eps, n, round(exp(n * (eps - (1 + eps) * ln(1 + eps))), 8) AS over, round(exp(n * CASE WHEN eps < 1 THEN -eps - (1 - eps) * ln(CASE WHEN eps < 1 THEN 1 - eps ELSE 1 END) ELSE -1 END), 8) AS under FROM (VALUES {_SQL_GRID}) AS g(eps, n)")
def tail_bounds(spark, sf):
    g = spark.createDataFrame(_SPARK_GRID, "eps double, n double")
    return g.select("eps", "n", F.round(bounds.over_tail(F.col("eps"), F.col("n")), 8).alias("over"), F.round(bounds.under_tail(F.col("eps"), F.col("n")), 8).alias("under"))


@query("normal_epsilon", f"SELECT n, round({_Z} * sqrt(1 / n), 6) AS eps FROM (VALUES " + ", ".join(f"({n}::DOUBLE)" for n in _NS) + ") AS g(n)")
def normal_epsilon(spark, sf):
    g = spark.createDataFrame([(n,) for n in _NS], "n double")
    return g.select("n", F.round(bounds.normal_epsilon(F.col("n"), _Z), 6).alias("eps"))


def inverted(name: str, rows: str, delta: float | str = bounds.DELTA) -> str:
    """Recursive CTE ``name`` (n, eps): the over-tail inverted by bisection in log eps, for a query of n."""
    lo, hi = bounds.LOG_EPS
    delta = delta if isinstance(delta, str) else repr(delta)
    tail = "n * (exp((lo + hi) / 2) - (1 + exp((lo + hi) / 2)) * ln(1 + exp((lo + hi) / 2)))"
    return f"""{name}_b(n, lo, hi, k) AS (
  SELECT DISTINCT n::DOUBLE, {lo!r}::DOUBLE, {hi!r}::DOUBLE, 0 FROM ({rows}) WHERE n > 0 UNION ALL
  SELECT n, CASE WHEN {tail} > ln({delta}) THEN (lo + hi) / 2 ELSE lo END, CASE WHEN {tail} > ln({delta}) THEN hi ELSE (lo + hi) / 2 END, k + 1 FROM {name}_b WHERE k < {bounds.STEPS}),
{name} AS (SELECT n, exp(hi) AS eps FROM {name}_b WHERE k = {bounds.STEPS})"""


def recursive(sql: str) -> str:
    return sql.replace("WITH ", "WITH RECURSIVE ", 1)


_GRID = f"SELECT s, pow(2.0, s / {bounds.PER_OCTAVE}.0) AS n FROM unnest(range({bounds.OCTAVES[0] * bounds.PER_OCTAVE}, {bounds.OCTAVES[1] * bounds.PER_OCTAVE} + 1)) AS t(s)"
_EST = recursive(base("doc_blocks", 3)) + f", z AS (SELECT volume, round(sum({GONE}) * 8)::BIGINT AS est FROM b GROUP BY volume)"


@query("eps_lookup", _EST + f", q AS ({_GRID}), {inverted('e', 'SELECT n FROM q')}, t AS (SELECT s, ln(eps) AS l, lead(ln(eps)) OVER (ORDER BY s) AS l1 FROM q JOIN e USING (n)), p AS (SELECT volume, est, CASE WHEN est > 0 THEN log2(est / {UNIT * 8}) * {bounds.PER_OCTAVE} END AS a FROM z)"
       " SELECT volume, est, round(exp(l + (l1 - l) * (a - floor(a))), 5) AS eps FROM p LEFT JOIN t ON s = floor(a)")  # fmt: skip
def eps_lookup(spark, sf):
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    est = estimate.reclaimable(vs, ss, 8.0, ["volume"]).select("volume", F.col("bytes").alias("est"))
    return bounds.with_epsilon(est, "est", UNIT * 8, bounds.lookup_table(spark)).select("volume", "est", F.round("eps", 5).alias("eps"))


@query("eps_inverted", _EST + f", {inverted('e', f'SELECT est / {UNIT * 8} AS n FROM z')} SELECT volume, est, round(eps, 6) AS eps FROM z LEFT JOIN e ON n = est / {UNIT * 8}")
def eps_inverted(spark, sf):
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    est = estimate.reclaimable(vs, ss, 8.0, ["volume"]).select("volume", F.col("bytes").alias("est"))
    return est.withColumn("eps", F.round(bounds.epsilon_of(F.col("est") / (UNIT * 8)), 6))


@query("family_risk", _EST + f", {inverted('e', f'SELECT est / {UNIT * 8} AS n FROM z', '0.01 / (SELECT count(*) FROM z)')} SELECT volume, est, round(eps, 6) AS eps FROM z LEFT JOIN e ON n = est / {UNIT * 8}")
def family_risk(spark, sf):
    """Guarantees that hold for all volumes together with a risk of one in a hundred."""
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    est = estimate.reclaimable(vs, ss, 8.0, ["volume"]).select("volume", F.col("bytes").alias("est"))
    risk = est.agg((F.lit(0.01) / F.count("*")).alias("risk"))  # one row
    return est.crossJoin(risk).select("volume", "est", F.round(bounds.epsilon_of(F.col("est") / (UNIT * 8), F.col("risk")), 6).alias("eps"))


_FACTORS = (8192, 16384, 131072)


@query("space_for_eps", "SELECT eps, factor, round(ln(0.0005) / (eps - (1 + eps) * ln(1 + eps)) * 8192 * factor / 1073741824, 4) AS gib FROM (VALUES " + ", ".join(f"({e}::DOUBLE)" for e in _EPS) + ") AS g(eps), (VALUES " + ", ".join(f"({f})" for f in _FACTORS) + ") AS h(factor)")
def space_for_eps(spark, sf):
    """The smallest space that is told to within a share, by factor: twice the factor needs twice the space."""
    rows = spark.createDataFrame([(e, f) for e in _EPS for f in _FACTORS], "eps double, factor int")
    return rows.withColumn("gib", F.round(bounds.units_at(F.col("eps"), 0.0005) * 8192 * F.col("factor") / 2**30, 4))


_AT = "(ln({d!r}) / (e - (1 + e) * ln(1 + e)))"


@query("interval_inverted", _EST + f", {inverted('e', f'SELECT est / {UNIT * 8} AS n FROM z')}, h(volume, est, lo, hi, k) AS (SELECT volume, est, 1e-7::DOUBLE, 1.0::DOUBLE, 0 FROM z UNION ALL SELECT volume, est, CASE WHEN up THEN e ELSE lo END, CASE WHEN up THEN hi ELSE e END, k + 1 FROM"
       f" (SELECT *, {_AT.format(d=bounds.DELTA)} * (1 - e) * {UNIT * 8} > est AS up FROM (SELECT *, (lo + hi) / 2 AS e FROM h WHERE k < {bounds.STEPS})))"
       f" SELECT z.volume, z.est AS bytes, round(coalesce(z.est * greatest(0, 1 - eps), 0), 2) AS lo, (SELECT round({_AT.format(d=bounds.DELTA)} * {UNIT * 8}, 2) FROM (SELECT hi AS e FROM h WHERE k = {bounds.STEPS} AND h.volume = z.volume)) AS hi FROM z LEFT JOIN e ON n = z.est / {UNIT * 8}")  # fmt: skip
def interval_inverted(spark, sf):
    """Range of each volume's reclaimable space."""
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    est = estimate.reclaimable(vs, ss, 8.0, ["volume"])
    return est.withColumn("i", bounds.interval_of(F.col("bytes"), UNIT * 8)).select("volume", "bytes", F.round("i.lo", 2).alias("lo"), F.round("i.hi", 2).alias("hi"))


_SMALL = base("doc_blocks", 4) + ", n AS (SELECT volume, sum(chunk_bytes)::BIGINT AS written FROM w GROUP BY volume), z AS (SELECT volume, round(sum(c) * 16)::BIGINT AS est FROM b GROUP BY volume)"


@query("small_volume_verdict", recursive(_SMALL) + f", {inverted('t', f'SELECT est / {UNIT * 16} AS n FROM z')}, q AS (SELECT n.volume, written, est, est * greatest(1 - eps, 0) AS lo, est * (1 + eps) AS hi FROM n JOIN z USING (volume) LEFT JOIN t ON t.n = est / {UNIT * 16})"
       " SELECT volume, CASE WHEN hi < 0.5 * written THEN 'small_share' WHEN lo > 0.5 * written THEN 'large_share' WHEN hi >= written THEN 'uninformative' ELSE 'middle' END AS verdict FROM q")  # fmt: skip
def small_volume_verdict(spark, sf):
    w = log(spark, sf, "doc_blocks")
    est = estimate.standalone_space(sketch.sketches(w, 4)[0], 16.0, ["volume"])
    both = est.join(sketch.volume_meta(w).select("volume", "written_bytes"), "volume")
    e = both.withColumn("eps", bounds.epsilon_of(F.col("bytes") / (UNIT * 16)))
    lo, hi = F.col("bytes") * F.greatest(1 - F.col("eps"), F.lit(0.0)), F.col("bytes") * (1 + F.col("eps"))
    return e.select("volume", bounds.verdict(lo, hi, F.col("written_bytes")).alias("verdict"))


_LEAST = bounds.min_space_for(0.5, bounds.DELTA, UNIT * 16, 1.0)


@query("pack_small", _SMALL + f", r AS (SELECT *, sum(est) OVER (ORDER BY est, volume ROWS UNBOUNDED PRECEDING) - est AS before FROM z) SELECT floor(before / {_LEAST!r})::BIGINT AS bin, count(*)::BIGINT AS members, sum(est)::BIGINT AS bytes FROM r GROUP BY 1")
def pack_small(spark, sf):
    vs, _ = pair(spark, sf, "doc_blocks", 4)
    return group.pack_small(estimate.standalone_space(vs, 16.0, ["volume"]), UNIT * 16, 0.5)


def errors(fixture: str, k: int, unit: float) -> str:
    """CTEs up to k: error and skew of every volume's reclaimable bytes against the whole log."""
    return recursive(base(fixture, k)) + f""", p AS (SELECT volume, fp, count(*) AS r, max(comp_bytes) AS c FROM w GROUP BY ALL), e AS (SELECT *, sum(r) OVER (PARTITION BY fp) AS a FROM p),
x AS (SELECT volume, sum(CASE WHEN r = a THEN c ELSE 0 END)::BIGINT AS exact FROM e GROUP BY volume), z AS (SELECT volume, round(sum({GONE}) * {2**k})::BIGINT AS est FROM b GROUP BY volume),
q AS (SELECT volume, exact, coalesce(est, 0) AS est, round((coalesce(est, 0) - exact) / exact, 4) + 0.0::DOUBLE AS err FROM x LEFT JOIN z USING (volume) WHERE exact > 0),
{inverted("t", f"SELECT exact / {unit * 2**k} AS n FROM q")}, k AS (SELECT volume, exact, est, err, round(err / eps, 4) + 0.0::DOUBLE AS skew FROM q JOIN t ON t.n = exact / {unit * 2**k})
"""


_ERR = errors("doc_blocks", 3, UNIT)
_WITHIN = "SELECT {k}count(*)::BIGINT AS n, round(avg((abs(skew) < 1)::INT), 4) AS within_1, round(avg((abs(skew) < 0.5)::INT), 4) AS within_half, max(abs(skew)) AS largest FROM k"


def _skew(spark, sf):
    w = log(spark, sf, "doc_blocks")
    vs, ss = sketch.sketches(w, 3)
    err = evaluate.error(estimate.reclaimable(vs, ss, 8.0, ["volume"]), baselines.exact_reclaimable(w), ["volume"])
    return evaluate.relative_skew(err, UNIT * 8)


@query("skew_by_volume", _ERR + "SELECT volume, err, skew FROM k")
def skew_by_volume(spark, sf):
    return _skew(spark, sf).select("volume", "err", "skew")


@query("skew_histogram", _ERR + "SELECT (floor(round(skew / 0.1, 6)) * 0.1)::DECIMAL(6, 1)::DOUBLE AS bucket, count(*)::BIGINT AS n FROM k GROUP BY 1")
def skew_histogram(spark, sf):
    return evaluate.histogram(_skew(spark, sf))


@query("skew_within", _ERR + _WITHIN.format(k=""))
def skew_within(spark, sf):
    return evaluate.within(_skew(spark, sf))


def _trace(fixture, k):
    @query(f"trace_{fixture}", errors(fixture, k, workloads.unit(fixture)) + "SELECT volume, exact, est, err, skew FROM k")
    def trace(spark, sf):
        """Reclaimable of every volume against brute force."""
        return workloads.trace(spark, sf, k, fixture).select("volume", "exact", "est", "err", "skew")


for _fixture, _k in (("doc_lines", 3), ("page_tags", 2), ("supplier_rows", 3), ("month_rows", 3), ("band_rows", 3), ("unit_catalog", 4)):
    _trace(_fixture, _k)


def _within_at(k):
    @query(f"skew_within_k{k}", errors("doc_blocks", k, UNIT) + _WITHIN.format(k=f"{k} AS k, "))
    def within(spark, sf):
        """How the accuracy moves with the factor."""
        return workloads.accuracy(spark, sf, k).withColumn("k", F.lit(k))


for _k in (4, 5, 6):
    _within_at(_k)


_LADDER = base("doc_blocks", 1) + """, p AS (SELECT volume, fp, count(*) AS r, max(comp_bytes) AS c FROM w GROUP BY ALL), e AS (SELECT *, sum(r) OVER (PARTITION BY fp) AS a FROM p),
x AS (SELECT volume, sum(CASE WHEN r = a THEN c ELSE 0 END)::BIGINT AS exact FROM e GROUP BY volume ORDER BY exact DESC, volume LIMIT 6) """  # fmt: skip


@query("factor_ladder", _LADDER + " UNION ALL ".join(
    f"SELECT {k} AS k, volume, exact, coalesce(est, 0) AS est, round((coalesce(est, 0) - exact) / exact, 4) AS err FROM x LEFT JOIN (SELECT volume, round(sum({GONE}) * {2**k})::BIGINT AS est FROM b WHERE {kept(k)} GROUP BY volume) USING (volume) WHERE exact > 0" for k in range(1, 7)))
def factor_ladder(spark, sf):
    return evaluate.factor_ladder(log(spark, sf, "doc_blocks"), list(range(1, 7)))


_SET = "volume LIKE 'src1%/en'"


@query("delete_and_measure", f"WITH {writes('doc_blocks')}, {volumes(2)}, s AS (SELECT fp, sum(refs) AS a, sum(phys) AS p FROM vs GROUP BY fp), g AS (SELECT fp, sum(refs) AS r, sum(comp_sum) / sum(comp_n) AS c FROM vs WHERE {_SET} GROUP BY fp)"
       f" SELECT (SELECT round(sum(CASE WHEN r = a THEN c * p ELSE 0 END) * 4)::BIGINT FROM g JOIN s USING (fp)) AS predicted, ((SELECT sum(b) FROM (SELECT max(comp_bytes) AS b FROM w GROUP BY fp)) - (SELECT coalesce(sum(b), 0) FROM (SELECT max(comp_bytes) AS b FROM w WHERE NOT ({_SET}) GROUP BY fp)))::BIGINT AS freed")  # fmt: skip
def delete_and_measure(spark, sf):
    return evaluate.delete_and_measure(log(spark, sf, "doc_blocks"), F.col("volume").like("src1%/en"), 2)


_DELTAS = (0.01, 1 / 2000, 1e-5)


_SIZES = ", ".join(f"({n!r}::DOUBLE)" for n in bounds.grid(12, 8.0))


@query("bound_curve", "WITH RECURSIVE " + ", ".join(inverted(f"e{k}", f"SELECT n FROM (VALUES {_SIZES}) AS g(n)", d) for k, d in enumerate(_DELTAS)) + " " + " UNION ALL ".join(f"SELECT {d!r}::DOUBLE AS delta, n, round(eps, 8) AS eps FROM e{k}" for k, d in enumerate(_DELTAS)))
def bound_curve(spark, sf):
    return evaluate.bound_curve(spark, bounds.grid(12, 8.0), list(_DELTAS)).withColumn("eps", F.round("eps", 8))
