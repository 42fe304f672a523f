import pytest

from dedupcap.catalogue import QUERIES
from dedupcap.operators import estimate, placement, sketch
from dedupcap.sources import fixtures


def test_replay_on_exact_data(spark, small):
    w = fixtures.in_systems(fixtures.page_tags(spark, small, by="mod16"), 4)
    plan = placement.greedy(sketch.sketches(w, 0)[0], "s0", 10**15, 1.0, max_rounds=3)
    p = plan.collect()
    assert p and all(a.round + 1 == b.round for a, b in zip(p, p[1:]))
    moved = {r.system_id: r.after - r.before for r in placement.replay(w, plan).collect()}
    assert moved["s0"] == -sum(r.freed for r in p)
    assert sum(v for k, v in moved.items() if k != "s0") == sum(r.needed for r in p)


def test_stops_when_enough_is_freed(spark, small):
    w = fixtures.in_systems(fixtures.page_tags(spark, small, by="mod16"), 4)
    assert placement.greedy(sketch.sketches(w, 0)[0], "s0", 1, 1.0).count() == 1


def test_plans_run_to_their_end(spark, small):
    vs = sketch.sketches(fixtures.in_systems(fixtures.page_tags(spark, small), 4), 0)[0]
    for options in ({"penalty": 1000.0}, {"conservative": True, "unit": 64.0}):
        got, plain = ([tuple(r) for r in placement.greedy(vs, "s0", 10**15, 1.0, batch=b, **options).collect()] for b in (256, 1))
        assert got == plain and len(got) > 3
    left = placement.apply_moves(vs, {r[1]: r[3] for r in got})
    assert placement.scores(left, "s0", 1.0).where("freed > 0").count() == 0
    with pytest.warns(UserWarning, match="stopped after 2 rounds"):
        assert placement.greedy(vs, "s0", 10**15, 1.0, max_rounds=2).count() == 2


def test_registered_plans_reach_their_goal(spark, small):
    assert QUERIES["transfer_weighted_plan"](spark, small).count() > 2
    plans = QUERIES["migration_to_goal"](spark, small).collect()
    vs = sketch.sketches(fixtures.in_systems(fixtures.page_tags(spark, small), 4), 0)[0]
    sizes = [r.bytes for r in estimate.standalone_space(sketch.system_sketch(vs), 1.0, ["system_id"]).collect()]
    for s in ("s0", "s1", "s2", "s3"):
        assert max(r.cum_freed for r in plans if r.source == s) >= round(sum(sizes) / 4 / 7)


def _chain(spark, n=300):
    """Volumes that share a hash with the next one, one with all, and sizes that are no whole numbers."""
    rows = [("s1" if k % 10 == 5 else "s0", f"v{k:03}", fp, size, 3) for k in range(n) for fp, size in ((f"own{k}", 100 + 37 * k % 101), (f"next{k}", 50 + k % 7), (f"next{k - 1}", 50 + (k - 1) % 7), ("all", 1000), (f"few{k % 9}", 77))]
    raw = spark.createDataFrame(rows, "system_id string, volume string, fp string, comp_sum long, comp_n long").selectExpr("*", "1L AS refs", "100L AS chunk_bytes")
    return sketch.with_copies(raw)


def test_rounds_cost_no_jobs(spark):
    """A plan of some 250 rounds takes as few jobs as a short one, and its rounds are those of the cluster."""
    vs, sc = _chain(spark), spark.sparkContext
    sc.setJobGroup("plan", "plan")
    plan = [tuple(r) for r in placement.greedy(vs, "s0", 10**15, 1.0).collect()]
    jobs = len(sc.statusTracker().getJobIdsForGroup("plan"))
    sc.setJobGroup("", "")
    assert len(plan) > 200 and jobs < 60
    assert plan[:3] == [tuple(r) for r in placement.greedy(vs, "s0", sum(r[4] for r in plan[:3]), 1.0, batch=1).collect()]


def test_batches_of_the_best_volumes(spark, monkeypatch):
    """Where the driver takes only some of the volumes, the plan is the same."""
    vs = _chain(spark, 40)
    weight = spark.createDataFrame([("s0", "s1", 3.0)], "source string, target string, transfer_weight double")
    for options in ({"weight": weight, "penalty": 10.0}, {"candidates": [f"v{k:03}" for k in range(0, 40, 3)]}):
        whole = [tuple(r) for r in placement.greedy(vs, "s0", 10**15, 1.0, **options).collect()]
        monkeypatch.setattr(placement, "BATCH_LINKS", 60)
        assert [tuple(r) for r in placement.greedy(vs, "s0", 10**15, 1.0, **options).collect()] == whole and len(whole) > 10
        monkeypatch.undo()


def test_plans_out_of_several_systems(spark, small):
    """Each starts from the sketches as given."""
    vs = sketch.sketches(fixtures.in_systems(fixtures.page_tags(spark, small), 4), 0)[0]
    each = [tuple(r) for r in placement.greedy_each(vs, ["s1", "s2"], 3000, 1.0).collect()]
    assert each == [tuple(r) for s in ("s1", "s2") for r in placement.greedy(vs, s, 3000, 1.0).collect()]
