import pytest
from pyspark.sql import functions as F

from dedupcap import service, workloads
from dedupcap.operators import baselines, estimate, placement, sketch
from dedupcap.sources import fixtures, packed, packed_source


def test_accuracy_is_inside_the_guarantee(spark, small):
    for fixture in ("doc_blocks", "supplier_rows"):
        r = workloads.accuracy(spark, small, 2, fixture).first()
        assert r.within_1 == 1.0 and r.within_half >= 0.9


def test_exact_at_level_zero(spark, small):
    assert workloads.trace(spark, small, 0).where("err != 0").count() == 0


def test_migration_reaches_its_goal(spark, small):
    plan = workloads.migration(spark, small, by="mod16").collect()
    assert plan and plan[-1].cum_freed > plan[-1].cum_needed
    assert all(x.cum_freed < plan[-1].cum_freed for x in plan[:-1])


def test_gap_is_large_where_duplicates_stay_inside(spark, small):
    inside, across = (workloads.unique_gap(spark, small, fixture=f).first().mean_gap for f in ("band_rows", "doc_lines"))
    assert inside > across >= 0


def test_controls(spark, small):
    assert workloads.control(spark, small).where("standalone != reclaimable").count() == 0
    assert workloads.control(spark, small, fixture="shared_parts").agg({"reclaimable": "sum"}).first()[0] < 0.05 * workloads.control(spark, small, fixture="shared_parts").agg({"standalone": "sum"}).first()[0]


def test_rescoring_equals_scoring_anew(spark, small):
    vs = sketch.sketches(fixtures.in_systems(fixtures.page_tags(spark, small, by="mod16"), 4), 0)[0]
    old = placement.scores(vs, "s0", 1.0)
    best = placement.pick(old.where("freed > 0")).first()
    after = placement.apply_move(vs, best.volume, best.target)
    a = placement.rescored(old, vs, after, best.volume, "s0", 1.0).select("volume", "target", "freed", "needed")
    b = placement.scores(after, "s0", 1.0).select("volume", "target", "freed", "needed")
    assert a.exceptAll(b).count() == 0 == b.exceptAll(a).count()


def test_counting_sketches(spark, small):
    """Approximate distinct counts, of volumes and of groups, are near the exact ones on both sides."""
    w = fixtures.in_systems(fixtures.supplier_rows(spark, small))
    exact = {r.volume: r.n for r in w.groupBy("volume").agg(F.count_distinct("fp").alias("n")).collect()}
    assert all(abs(r.distinct_chunks - exact[r.volume]) <= max(1, 0.1 * exact[r.volume]) for r in baselines.approximate_distinct(w).collect())
    members = fixtures.supplier_nations(spark, small)
    whole = {r.group_id: r.n for r in w.join(members, "volume").groupBy("group_id").agg(F.count_distinct("fp").alias("n")).collect()}
    assert all(abs(r.distinct_chunks - whole[r.group_id]) <= max(1, 0.1 * whole[r.group_id]) for r in baselines.mergeable_distinct(w, members).collect())


def test_packed_edge_cases(spark, tmp_path):
    """What does not compress, counters past their end, short fingerprints and empty sketches."""
    rows = [("s0", "a", "0" * 2 + "f" * 30, 2**40, 2**20, 9000, 1, 8192), ("s0", "b", "00ab" + "1" * 12, 1, 1, 100, 1, 0), ("s1", "a", "0" * 32, 3, 0, 4096, 1, 8192)]
    sk = spark.createDataFrame(rows, "system_id string, volume string, fp string, refs long, phys long, comp_sum long, comp_n long, chunk_bytes long")
    owners = packed.owner_numbers(sk)
    elements = packed.encode(sk, owners, 8)
    assert {len(r.element) for r in elements.collect()} == {19} and packed.ELEMENT_BYTES == 19
    packed_source.save(elements, str(tmp_path / "s"))
    back = packed_source.load(spark, str(tmp_path / "s"))
    assert back.exceptAll(elements).count() == 0 == elements.exceptAll(back).count()
    got = {(r.system_id, r.volume): (r.hash, r.ratio, r.refs, r.phys) for r in packed.decode(back, owners).collect()}
    assert got == {("s0", "a"): ("f" * 16, 1.0, 2**32 - 1, 2**16 - 1), ("s0", "b"): ("ab" + "1" * 12 + "00", 1.0, 1, 1), ("s1", "a"): ("0" * 16, pytest.approx(0.5, abs=0.003), 3, 0)}
    none = sk.where("false")
    assert packed.decode(packed.encode(none, packed.owner_numbers(none)), packed.owner_numbers(none)).count() == 0


def test_capacities_agree_between_levels(spark, small):
    """A group of one volume reports what the volume does, and a group of all what the system does."""
    w = fixtures.in_systems(fixtures.doc_blocks(spark, small))
    s = service.Session(*sketch.sketches(w, 1), sketch.volume_meta(w), 1)
    names = s.vs.select("volume").distinct()
    alone = {r.group_id: tuple(r)[2:] for r in s.report("group", names.select(F.col("volume").alias("group_id"), "volume")).collect()}
    assert alone == {r.volume: tuple(r)[2:] for r in s.report().where("n_hashes > 0").collect()}
    whole, system = s.report("group", names.select(F.lit("all").alias("group_id"), "volume")).first(), s.report("system").first()
    assert {c: whole[c] for c in system.asDict() if c != "written"} == {c: system[c] for c in system.asDict() if c != "written"}
    for policy in ("proportional", "equal", "first"):
        parts = estimate.attributed(s.vs, s.ss, 2.0, ["volume"], policy).agg(F.sum("attributed")).first()[0]
        groups = sketch.merge(s.vs, names.select(F.substring("volume", 1, 4).alias("group_id"), "volume"))
        assert estimate.attributed(groups, s.ss, 2.0, ["group_id"], policy).agg(F.sum("attributed")).first()[0] == pytest.approx(parts, rel=0.02)
