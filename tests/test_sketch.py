import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from dedupcap import evaluate
from dedupcap.functions import chunking
from dedupcap.functions.fingerprint import fp_of, keep, threshold
from dedupcap.operators import baselines, estimate, group, sketch
from dedupcap.sources import fixtures, packed
from dedupcap.schema import CHUNK_WRITES

V = ["system_id", "volume"]


def log(spark, rows, system="s0"):
    """(volume, content) pairs, one slice, 100 bytes that compress to 40."""
    data = [(system, v, k % 3, k, c, 100, 40) for k, (v, c) in enumerate(rows)]
    return spark.createDataFrame(data, CHUNK_WRITES).withColumn("fp", fp_of("fp"))


def value(df, key, col="bytes"):
    return {r[key]: r[col] for r in df.collect()}


def test_two_equal_volumes(spark):
    w = log(spark, [(v, c) for v in "ab" for c in "xyz"])
    vs, ss = sketch.sketches(w, 0)
    assert value(estimate.reclaimable(vs, ss, 1.0, ["volume"]), "volume") == {"a": 0, "b": 0}
    g = sketch.merge(vs, group.members(spark, {"both": ["a", "b", "a"]}))
    assert value(estimate.reclaimable(g, ss, 1.0, ["group_id"]), "group_id") == {"both": 120}
    assert value(estimate.target_space(vs, ss, 1.0, ["volume"]), "volume") == {"a": 0, "b": 0}


def test_shares(spark):
    w = log(spark, [("a", "x"), ("b", "x"), ("a", "y"), ("a", "y"), ("b", "y")])
    vs, ss = sketch.sketches(w, 0)
    att = value(estimate.attributed(vs, ss, 1.0, ["volume"]), "volume", "attributed")
    assert att["a"] == pytest.approx(20 + 80 / 3, abs=0.01) and att["b"] == pytest.approx(20 + 40 / 3, abs=0.01)


def test_internal_duplicates_are_reclaimable_but_not_unique(spark):
    vs, ss = sketch.sketches(log(spark, [("a", "x"), ("a", "x")]), 0)
    assert value(estimate.reclaimable(vs, ss, 1.0, ["volume"]), "volume") == {"a": 40}
    assert value(baselines.unique_bytes(vs, ss, 1.0), "volume") == {"a": 0}


def test_physical_copies(spark):
    w = log(spark, [("a", "x")] * 5 + [("b", "x")] * 2)
    vs, ss = sketch.sketches(w, 0, cap=3)
    assert ss.first().phys == 3 and value(vs, "volume", "phys") == {"a": 2, "b": 1}
    r = estimate.reclaimable_range(sketch.merge(vs, group.members(spark, {"g": ["a", "b"]})), ss, 1.0, ["group_id"]).first()
    assert (r.lo, r.hi) == (0, 120)


def test_empty_volume_and_empty_log(spark):
    w = log(spark, [("a", "x"), ("b", "y")])
    vs, ss = sketch.sketches(w, 60)
    assert vs.count() == 0
    assert {(r.volume, r.reclaimable) for r in estimate.all_volumes(vs, ss, sketch.volume_meta(w), 2.0**60).collect()} == {("a", 0), ("b", 0)}
    assert estimate.reclaimable(*sketch.sketches(w.where("false"), 0), 1.0, V).count() == 0


@settings(max_examples=5, deadline=None, suppress_health_check=list(HealthCheck))
@given(st.lists(st.tuples(st.sampled_from("abc"), st.integers(0, 8).map(str)), min_size=1, max_size=30))
def test_invariants(spark, rows):
    w = log(spark, rows).cache()
    vs, ss = sketch.sketches(w, 0)
    r = estimate.all_volumes(vs, ss, sketch.volume_meta(w), 1.0).toPandas().set_index("volume")
    assert (r.unique_bytes <= r.reclaimable).all() and (r.reclaimable <= r.attributed + 0.01).all() and (r.attributed <= r.standalone + 0.01).all()
    assert r.attributed.sum() == pytest.approx(40 * len({c for _, c in rows}), abs=0.05)
    assert value(baselines.exact_reclaimable(w), "volume") == r.reclaimable.to_dict()
    everything = sketch.merge(vs, vs.select(F.lit("all").alias("group_id"), "volume").distinct())
    assert estimate.reclaimable(everything, ss, 1.0, ["group_id"]).first().bytes == 40 * len({c for _, c in rows})
    assert sketch.add(vs, vs, -1).count() == 0
    w.unpersist()


def test_levels_nest(spark, small):
    w = fixtures.in_systems(fixtures.doc_blocks(spark, small))
    fine, coarse = sketch.sketches(w, 1)[0], sketch.sketches(w, 3)[0]
    assert sketch.coarsen(fine, 3).drop("phys").exceptAll(coarse.drop("phys")).count() == 0
    assert sketch.coarsen(fine, 3).count() == coarse.count()


def test_merge_forms_agree(spark, small):
    vs, _ = sketch.sketches(fixtures.in_systems(fixtures.supplier_rows(spark, small)), 2)
    members = fixtures.supplier_nations(spark, small)
    cols = ["group_id", "system_id", "fp", "refs", "phys", "comp_sum", "comp_n", "chunk_bytes"]
    a, b = sketch.merge(vs, members).select(cols), sketch.merge_sorted(vs, members).select(cols)
    assert a.exceptAll(b).count() == 0 == b.exceptAll(a).count()


def test_equal_volumes_policy_is_additive(spark, small):
    vs, ss = sketch.sketches(fixtures.in_systems(fixtures.doc_lines(spark, small)), 1)
    total = estimate.standalone_space(ss, 2.0, ["system_id"]).first().bytes
    for policy in ("proportional", "equal", "first"):
        assert estimate.attributed(vs, ss, 2.0, ["volume"], policy).agg(F.sum("attributed")).first()[0] == pytest.approx(total, rel=1e-6)


def test_unbiased_and_covered(spark, small):
    make = lambda s: fixtures.in_systems(fixtures.doc_blocks(spark, small, salt=s))
    got = evaluate.coverage(make, ["a", "b", "c"], 2, 512.0 * 4).collect()
    assert len(got) == 3 and all(r.inside == 1.0 for r in got)


def test_packed_round_trip(spark, small):
    vs, _ = sketch.sketches(fixtures.in_systems(fixtures.supplier_rows(spark, small)), 4)
    owners = packed.owner_numbers(vs)
    p = packed.encode(vs, owners, 4)
    assert {len(r.element) for r in p.collect()} == {19}
    got = {(r.volume, r.hash, r.refs, r.phys) for r in packed.decode(p, owners).collect()}
    assert got == {(r.volume, r.fp[1:17], r.refs, r.phys) for r in vs.collect()}
    assert packed.false_collision(2**32) == pytest.approx(0.39, abs=0.01)


def test_thresholds():
    assert [threshold(k) for k in (0, 1, 2, 3, 4, 5, 6, 8)] == [None, "8", "4", "2", "1", "08", "04", "01"]


def test_kept_share(spark):
    n = spark.range(20000).select(fp_of(F.col("id").cast("string")).alias("fp")).where(keep("fp", 4)).count()
    assert abs(n - 1250) < 4 * 35


def test_content_defined_chunks_survive_an_insertion(spark):
    import random

    text = "".join(random.Random(1).choices("abcdefgh ", k=6000))
    df = spark.createDataFrame([(1, text), (2, "INSERTED" + text), (3, ""), (4, None)], "id int, text string")
    rows = chunking.content_defined(df, "text").collect()
    pieces = {k: [r.content for r in rows if r.id == k] for k in (1, 2, 3, 4)}
    assert "".join(pieces[1]) == text and not pieces[3] and not pieces[4]
    assert len(set(pieces[1]) & set(pieces[2])) > 0.8 * len(set(pieces[1]))


def test_unknown_volume(spark):
    from dedupcap import service

    w = log(spark, [("a", "x"), ("b", "x")])
    s = service.Session(*sketch.sketches(w, 0), sketch.volume_meta(w), 0)
    assert s.group(["a", "b"]).first().reclaimable == 40
    with pytest.raises(ValueError):
        s.group(["a", "nobody"])
    s.register()
    assert {r.volume: r.bytes for r in spark.sql(service.sql_text("reclaimable", 0)).collect()} == {"a": 0, "b": 0}
