from itertools import combinations

from dedupcap.operators import insights, placement


def test_widely_shared_hashes_are_paired(spark):
    held = {f"v{k}": {"all", "too", f"own{k}", *(["half"] if k % 2 else []), f"third{k % 3}"} for k in range(9)}
    vs = spark.createDataFrame([("s0", v, fp) for v, own in held.items() for fp in own], "system_id string, volume string, fp string")
    want = {(a, b): (len(held[a] & held[b]), round(len(held[a] & held[b]) / len(held[a] | held[b]), 4)) for a, b in combinations(sorted(held), 2)}
    for most in (1, 2, 4, 1000):
        assert {(r.a, r.b): (r.shared, r.jaccard) for r in insights.overlap(vs, most_volumes=most).collect()} == want


def test_units_do_not_depend_on_the_number_of_volumes(spark):
    rows = [("s0", f"v{k:04}", fp) for k in range(1100) for fp in ("all", f"pair{k // 2}", *(f"own{k}-{j}" for j in range(0 if k < 2 else 9)))]
    vs = spark.createDataFrame(rows, "system_id string, volume string, fp string")
    assert {(r.volume, r.unit) for r in placement.correlated_units(vs, "s0", 0.9).collect()} == {("v0000", "v0000+v0001"), ("v0001", "v0000+v0001")}


def test_best_partners_without_all_pairs(spark):
    """Mutual pairs are those of all pairs, ties included, though hashes that all volumes hold pair only a few of them."""
    import random

    dice = random.Random(5)
    rows = {("s0", f"v{k:03}", fp) for k in range(120) for fp in (*(f"hub{j}" for j in range(6)), *(f"own{k}-{j}" for j in range(dice.randrange(5))), *(f"some{dice.randrange(60)}" for _ in range(3)))}
    vs = spark.createDataFrame(sorted(rows), "system_id string, volume string, fp string")
    pairs = {(r.a, r.b): r.jaccard for r in insights.overlap(vs).collect()}
    for least in (0.01, 0.5, 0.6):
        best = {}
        for (a, b), j in pairs.items():
            for v, p in ((a, b), (b, a)):
                best[v] = min(best.get(v, (0, "")), (-j, p)) if j >= least else best.get(v, (0, ""))
        mutual = {v for v, (_, p) in best.items() if p and best[p][1] == v}
        assert {r.volume for r in placement.mutual_pairs(vs, least).collect()} == mutual and mutual
    assert len(pairs) == 120 * 119 // 2 and placement._near(vs, 0.01).count() // 2 < len(pairs) / 2
