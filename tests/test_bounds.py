import math

import pytest
from pyspark.sql import functions as F

from dedupcap.functions import bounds as B

GIB = 2**30


def test_golden_numbers():
    assert B.epsilon(B.units(50 * GIB)) == pytest.approx(0.1410, abs=1e-3)
    assert 200 * B.epsilon(B.units(200 * GIB)) == pytest.approx(13.94, abs=0.02)
    assert B.epsilon(B.units(4 * GIB)) == pytest.approx(0.5255, abs=1e-3)
    lo, hi = B.interval(2 * GIB)
    assert lo / GIB == pytest.approx(0.471, abs=2e-3) and hi / GIB == pytest.approx(4.135, abs=5e-3)


def _binomial_over(total: int, p: float, least: int) -> float:
    return sum(math.exp(math.lgamma(total + 1) - math.lgamma(i + 1) - math.lgamma(total - i + 1) + i * math.log(p) + (total - i) * math.log1p(-p)) for i in range(least, min(total, least + 4000) + 1))


@pytest.mark.parametrize("n", [5, 50, 500])
@pytest.mark.parametrize("eps", [0.1, 0.5, 1.0])
def test_tail_is_a_bound(n, eps):
    p = 1 / 64
    assert math.exp(B.log_over(eps, n)) >= _binomial_over(n * 64, p, math.ceil(n * (1 + eps) - 1e-9)) - 1e-12


def test_family_risk():
    assert B.expected_violations(750, 1 / 100) == 7.5
    assert B.delta_for(750, 7.5 / 750 * 750) == pytest.approx(0.01)


def test_monotone():
    ns = B.grid(14, 8.0)
    eps = [B.epsilon(n) for n in ns]
    assert eps == sorted(eps, reverse=True)
    assert [n * e for n, e in zip(ns, eps)] == sorted(n * e for n, e in zip(ns, eps))
    assert all(B.epsilon(n) >= B.epsilon(n, tail="under") for n in ns)
    assert B.epsilon(5, tail="under") == math.inf


def test_factor_and_size_shift():
    space = B.min_space_for(0.1)
    assert B.epsilon(B.units(space)) == pytest.approx(0.1, rel=1e-6)
    assert B.min_space_for(0.1, factor=2 * B.FACTOR) == pytest.approx(2 * space)
    assert B.factor_for(space, 0.1) == pytest.approx(B.FACTOR)


def test_modes_nest():
    plain, inverted, exact = (B.interval(20 * GIB, mode=m) for m in ("plain", "inverted", "tail_exact"))
    assert inverted[0] == plain[0] and inverted[1] > plain[1]
    assert plain[0] < exact[0] < 20 * GIB < exact[1] < inverted[1]


NS = [3e-4, 0.02, 0.5, 1.0, 9.0, 16.0, 777.7, 5e4, 3e6]


def test_columns_are_inverted_like_numbers(spark):
    df = spark.createDataFrame([(n,) for n in NS], "n double")
    for r in df.select("n", B.epsilon_of(F.col("n")).alias("e"), B.interval_of(F.col("n") * 512.0, 512.0).alias("i")).collect():
        assert r.e == pytest.approx(B.epsilon(r.n), rel=1e-6)
        lo, hi = B.interval(r.n * 512, 512.0, 1.0)
        assert r.i.lo == pytest.approx(lo, rel=1e-6, abs=1e-6) and r.i.hi == pytest.approx(hi, rel=1e-6)
    none = spark.createDataFrame([(0.0,), (-1.0,), (None,)], "n double")
    assert [r.e for r in none.select(B.epsilon_of(F.col("n")).alias("e")).collect()] == [None] * 3


def test_lookup_interpolates(spark):
    df = spark.createDataFrame([(n,) for n in [*NS, 0.0]], "v double")
    got = {r.v: r.eps for r in B.with_epsilon(df, "v", 1.0, B.lookup_table(spark)).collect()}
    assert got.pop(0.0) is None and len(got) == len(NS)
    assert all(e == pytest.approx(B.epsilon(v), rel=2e-3) for v, e in got.items())
    assert got[16.0] == pytest.approx(B.epsilon(16), rel=1e-9)


def test_verdict(spark):
    rows = spark.createDataFrame([(0.0, 10.0, 100.0), (60.0, 90.0, 100.0), (10.0, 200.0, 100.0), (30.0, 80.0, 100.0)], "lo double, hi double, w double")
    assert [r[0] for r in rows.select(B.verdict(F.col("lo"), F.col("hi"), F.col("w"))).collect()] == ["small_share", "large_share", "uninformative", "middle"]
