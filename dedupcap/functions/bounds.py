"""Accuracy guarantees of sampled capacities.

``n`` is the estimated space in units of the sample: space / (largest chunk size *
factor). The chance that an estimate is over by more than the share eps is at most
``over_tail(eps, n)``, and under by more than eps at most ``under_tail(eps, n)``.
Both are Chernoff tails in log form. Single numbers are inverted on the driver, columns
by a bisection inside the plan (``epsilon_of``, ``interval_of``) or from a lookup table
that is interpolated (``with_epsilon``).
"""

from __future__ import annotations

import math
from collections.abc import Callable
from statistics import NormalDist

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CHUNK, FACTOR, DELTA = 8192, 8192, 1 / 2000


def over_tail(eps: Column, n: Column) -> Column:
    return F.exp(n * (eps - (1 + eps) * F.log1p(eps)))


def under_tail(eps: Column, n: Column) -> Column:
    """At eps = 1 the limit exp(-n)."""
    inner = F.when(eps < 1, -eps - (1 - eps) * F.log1p(-F.when(eps < 1, eps))).otherwise(-1.0)
    return F.exp(n * inner)


def log_over(eps: float, n: float) -> float:
    return n * (eps - (1 + eps) * math.log1p(eps))


def log_under(eps: float, n: float) -> float:
    return n * (-eps - (1 - eps) * math.log1p(-eps)) if eps < 1 else -n


def units(space: float, chunk: float = CHUNK, factor: float = FACTOR) -> float:
    return space / (chunk * factor)


def epsilon(n: float, delta: float = DELTA, tail: str = "over") -> float:
    """Smallest share eps whose tail is at most delta; infinity where there is none."""
    goal = math.log(delta)
    f = log_over if tail == "over" else log_under
    if n <= 0 or (tail == "under" and -n > goal):
        return math.inf
    lo, hi = 0.0, 1.0
    while tail == "over" and f(hi, n) > goal:
        hi *= 2
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if f(mid, n) > goal else (lo, mid)
    return hi


def interval(estimate: float, chunk: float = CHUNK, factor: float = FACTOR, delta: float = DELTA, mode: str = "inverted") -> tuple[float, float]:
    """Range of the true space.

    ``plain``: estimate plus and minus eps(estimate) of it. ``inverted``: the upper end
    is the space that could have been estimated this low. ``tail_exact``: both ends
    inverted, each with its own tail.
    """
    e = epsilon(units(estimate, chunk, factor), delta)
    plain = estimate * max(0.0, 1 - e) if math.isfinite(e) else 0.0
    if mode == "plain":
        return plain, estimate * (1 + e) if math.isfinite(e) else math.inf
    tail = "over" if mode == "inverted" else "under"

    def reached(space: float) -> bool:
        share = epsilon(units(space, chunk, factor), delta, tail)
        return math.isfinite(share) and space * (1 - share) >= estimate

    hi = max(estimate, chunk * factor)
    while not reached(hi):
        hi *= 2
    lo = estimate
    for _ in range(80):
        mid = (lo + hi) / 2
        lo, hi = (lo, mid) if reached(mid) else (mid, hi)
    if mode == "inverted":
        return plain, hi
    low, top = 0.0, estimate
    for _ in range(80):
        mid = (low + top) / 2
        share = epsilon(units(mid, chunk, factor), delta)
        low, top = (mid, top) if mid * (1 + share) < estimate else (low, mid)
    return low, hi


def delta_for(n_entities: int, family_risk: float) -> float:
    """Risk for each of many entities so that all hold together with ``1 - family_risk``."""
    return family_risk / n_entities


def expected_violations(n_entities: int, delta: float) -> float:
    return n_entities * delta


def min_space_for(eps: float, delta: float = DELTA, chunk: float = CHUNK, factor: float = FACTOR) -> float:
    """Smallest space whose share is at most eps."""
    return math.log(delta) / (eps - (1 + eps) * math.log1p(eps)) * chunk * factor


def factor_for(space: float, eps: float, delta: float = DELTA, chunk: float = CHUNK) -> float:
    """Largest factor that still gives eps at this space."""
    return space / (min_space_for(eps, delta, chunk, 1.0))


def normal_epsilon(n: Column, z: float) -> Column:
    """Share by the normal approximation, a comparison to the proven one."""
    return F.lit(z) * F.sqrt(1 / n)


def z_for(delta: float) -> float:
    return NormalDist().inv_cdf(1 - delta)


STEPS = 80  # halvings of a bisection
LOG_EPS = (-16.0, 14.0)  # natural logarithms between which eps is looked for


def _bisected(above: Callable[[Column], Column], lo: float, hi: float) -> Column:
    """The point where ``above`` turns from true to false, from the right; one higher-order aggregate a row."""

    def halve(s: Column, _: Column) -> Column:
        mid = (s["lo"] + s["hi"]) / 2
        return F.struct(F.when(above(mid), mid).otherwise(s["lo"]).alias("lo"), F.when(above(mid), s["hi"]).otherwise(mid).alias("hi"))

    return F.aggregate(F.sequence(F.lit(1), F.lit(STEPS)), F.struct(F.lit(lo).alias("lo"), F.lit(hi).alias("hi")), halve, lambda s: s["hi"])


def _goal(delta: float | Column):
    return F.log(delta) if isinstance(delta, Column) else math.log(delta)


def epsilon_of(n: Column, delta: float | Column = DELTA) -> Column:
    """Smallest share eps whose over-tail at ``n`` units is at most delta (a number or a column); null for n <= 0 or null."""

    def above(t: Column) -> Column:
        e = F.exp(t)
        return n * (e - (1 + e) * F.log1p(e)) > _goal(delta)

    return F.when(n > 0, F.exp(_bisected(above, *LOG_EPS)))


def units_at(e: Column, delta: float | Column = DELTA) -> Column:
    """Units of space at which the over-tail of the share e is delta."""
    return _goal(delta) / (e - (1 + e) * F.log1p(e))


def interval_of(estimate: Column, unit: float, delta: float = DELTA) -> Column:
    """Struct (lo, hi) of the ``inverted`` range; ``unit`` is chunk size times factor.

    The upper end is the space s with s * (1 - eps(s)) equal to the estimate. With s
    written as a function of eps that is one falling function of eps, so one bisection.
    """
    e = epsilon_of(estimate / unit, delta)
    lo = estimate * F.greatest(F.lit(0.0), 1 - e)
    share = _bisected(lambda x: units_at(x, delta) * (1 - x) * unit > estimate, 1e-7, 1.0)
    hi = units_at(share, delta) * unit
    return F.struct(F.coalesce(lo, F.lit(0.0)).alias("lo"), hi.alias("hi"))


def grid(steps: int = 25, first: float = 1.0, per_octave: int = 1) -> list[float]:
    """Powers of two, in units."""
    return [first * 2 ** (k / per_octave) for k in range(steps)]


PER_OCTAVE, OCTAVES = 4, (-14, 40)


def lookup_table(spark: SparkSession, delta: float = DELTA, per_octave: int = PER_OCTAVE, octaves: tuple[int, int] = OCTAVES) -> DataFrame:
    """(step, n, eps) on a grid of equal steps in log n; a few hundred rows, so it may be broadcast."""
    steps = spark.range(octaves[0] * per_octave, octaves[1] * per_octave + 1).select(F.col("id").cast("int").alias("step"))
    n = F.pow(F.lit(2.0), F.col("step") / per_octave)
    return steps.withColumn("n", n).withColumn("eps", epsilon_of(F.col("n"), delta))


def with_epsilon(df: DataFrame, value: str, unit: float, table: DataFrame, out: str = "eps", per_octave: int = PER_OCTAVE, octaves: tuple[int, int] = OCTAVES) -> DataFrame:
    """Adds eps from a lookup table, interpolated between two grid points (log n, log eps).

    The step is computed, so the as-of lookup is an equi-join with a table of a few
    hundred rows. Values outside the grid get its first or last eps; values of 0 or less get null.
    """
    place = F.least(F.greatest(F.log2(F.col(value) / unit) * per_octave, F.lit(float(octaves[0] * per_octave))), F.lit(float(octaves[1] * per_octave)))
    near = df.withColumn("_at", F.when(F.col(value) > 0, place)).withColumn("_step", F.floor("_at").cast("int"))
    ends = table.select(F.col("step").alias("_step"), F.log("eps").alias("_e0")).join(table.select((F.col("step") - 1).alias("_step"), F.log("eps").alias("_e1")), "_step", "left")
    both = near.join(F.broadcast(ends), "_step", "left")
    eps = F.exp(F.col("_e0") + F.coalesce(F.col("_e1") - F.col("_e0"), F.lit(0.0)) * (F.col("_at") - F.col("_step")))
    return both.withColumn(out, eps).drop("_at", "_step", "_e0", "_e1")


def verdict(lo: Column, hi: Column, written: Column) -> Column:
    """What a range says about a volume against what was written to it."""
    return F.when(hi < 0.5 * written, "small_share").when(lo > 0.5 * written, "large_share").when(hi >= written, "uninformative").otherwise("middle")
