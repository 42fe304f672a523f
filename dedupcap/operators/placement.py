"""Greedy space reclamation over several systems.

Each round scores every (volume, target) of the full source system by freed bytes
over needed bytes plus a penalty that keeps small volumes from winning, moves the
best and goes on until enough is freed. Sketches stay distributed; hashes with the same
holders are folded there, and what is left, a few numbers a volume, comes to the driver,
where all rounds are played. If there are more than ``BATCH_LINKS`` of those, only the best
volumes come, and rounds are played as long as no other volume's score can have changed or
be the best; then the state is written to the shared checkpoint folder, so lineage stays
short and a lost executor costs no round.
"""

from __future__ import annotations

import math
import tempfile
import warnings

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from dedupcap.operators import estimate
from dedupcap.operators.sketch import system_sketch

BATCH, BATCH_LINKS = 500_000, 2_000_000  # volumes, and their links to sets of holders, that the driver takes at once
SMALL = 200_000  # hashes that are broadcast
PLAN = "round int, volume string, source string, target string, freed long, needed long"


def checkpoint(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the cluster's folder; a local one only in local mode with none set."""
    spark, sc = df.sparkSession, df.sparkSession.sparkContext
    if not sc.getCheckpointDir():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and (not sc.master.startswith("local") or sc.master.startswith("local-cluster")):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoint-"))
    return df.checkpoint()


def scores(vs: DataFrame, source: str, factor: float, penalty: float = 0.0, weight: DataFrame | None = None, conservative: bool = False, unit: float = 0.0, systems: DataFrame | None = None) -> DataFrame:
    """(volume, target, freed, needed, score) of every move out of a system.

    ``weight`` (source, target, transfer_weight) multiplies the need; ``conservative``
    scores by freed less and need plus one standard deviation of the sample (``unit``
    bytes a sampled chunk). A move that needs nothing scores highest. ``systems`` names the
    targets where the sketches at hand may not hold a chunk of each.
    """
    ss = system_sketch(vs)
    freed = estimate.reclaimable(vs.where(F.col("system_id") == source), ss, factor, ["system_id", "volume"])
    need = estimate.target_matrix(vs.where(F.col("system_id") == source), ss, factor, ["volume"], systems)
    s = need.join(freed.select("volume", F.col("bytes").alias("freed")), "volume").select("volume", F.col("system_id").alias("source"), "target", "freed", F.col("bytes").alias("needed"))
    cost = F.col("needed").cast("double")
    gain = F.col("freed").cast("double")
    if conservative:
        gain, cost = gain - F.sqrt(gain * unit), cost + F.sqrt(cost * unit)
    if weight is not None:
        s = s.join(weight, ["source", "target"], "left").withColumn("transfer_weight", F.coalesce("transfer_weight", F.lit(1.0)))
        cost = cost * F.col("transfer_weight")
    cost = cost + penalty
    return s.withColumn("score", F.when(cost > 0, gain / F.when(cost > 0, cost)))


def pick(scored: DataFrame) -> DataFrame:
    """The best move: no need first, then score, then name."""
    return scored.orderBy(F.col("score").isNull().desc(), F.when(F.col("score").isNull(), F.col("freed")).desc_nulls_last(), F.col("score").desc_nulls_last(), "volume", "target").limit(1)


def _moved(vs: DataFrame, moves: dict[str, str]) -> DataFrame:
    to = F.broadcast(vs.sparkSession.createDataFrame(list(moves.items()), "volume string, _to string"))  # one row a move
    return vs.join(to, "volume", "left").withColumn("system_id", F.coalesce("_to", "system_id")).select(vs.columns)


def apply_moves(vs: DataFrame, moves: dict[str, str]) -> DataFrame:
    """The sketches as if volumes had moved: each chunk has one copy a system, at its first volume."""
    moved = _moved(vs, moves)
    order = Window.partitionBy("system_id", "fp").orderBy("volume")
    return moved.withColumn("phys", (F.row_number().over(order) == 1).cast("long"))


def apply_move(vs: DataFrame, volume: str, target: str) -> DataFrame:
    return apply_moves(vs, {volume: target})


def _key(score: float | None, freed: int, volume: str, target: str) -> tuple:
    """The order of ``pick``: the least is the best."""
    return (score is not None, -freed if score is None else 0, 0.0 if score is None else -score, volume, target)


def _score(gain, need, weight, penalty: float, conservative: bool, unit: float):
    """The score of ``scores`` for arrays of moves; infinite where nothing is needed."""
    cost = need
    if conservative:
        gain, cost = gain - np.sqrt(gain * unit), cost + np.sqrt(np.maximum(0.0, cost) * unit)
    cost = cost * weight + penalty
    return np.where(cost > 0, gain / np.where(cost > 0, cost, 1.0), np.inf)


class _Batch:
    """Volumes of the source, the sets of holders they belong to, and what else is known of those.

    Hashes that the same volumes hold and that lie in the same systems are one link a volume, with
    their bytes; each link costs a few additions in the whole plan, when its hashes reach a target or
    are down to one holder. Holds only while each chunk has one copy a system.
    """

    BLOCK = 256  # volumes whose best one is remembered

    def __init__(self, held, targets: list[str], factor: float, weight: dict[str, float], score, candidates: list[str] | None):
        """``held``: Arrow rows (volume, links of k0, k1, m, there, c); ``score`` of (gain, need, weight) as arrays."""
        names = held["volume"].to_pylist()
        order = np.array(sorted(range(len(names)), key=names.__getitem__), dtype=np.int64)
        lists = held["links"].combine_chunks().take(pa.array(order))
        links = lists.flatten()
        part = {f: links.field(f) for f in ("k0", "k1", "m", "there", "c")}
        self.names, self.targets, self.factor, self.score = [names[k] for k in order], targets, factor, score
        self.weight = np.array([weight.get(t, 1.0) for t in targets])
        sizes = lists.value_lengths().to_numpy(zero_copy_only=False)
        self.off = np.concatenate(([0], np.cumsum(sizes)))
        self.vol = np.repeat(np.arange(len(names), dtype=np.int32), sizes)
        self.c = part["c"].to_numpy(zero_copy_only=False)
        keys = np.empty(len(self.vol), dtype=[("k0", "i8"), ("k1", "i8")])
        keys["k0"], keys["k1"] = (part[k].to_numpy(zero_copy_only=False) for k in ("k0", "k1"))
        _, first, at = np.unique(keys, return_index=True, return_inverse=True)
        self.cls = at.astype(np.int32).ravel()
        self.by_cls = np.argsort(self.cls, kind="stable").astype(np.int32)
        self.inside = np.bincount(self.cls, minlength=len(first))
        self.cls_off = np.concatenate(([0], np.cumsum(self.inside)))
        self.count = part["m"].to_numpy(zero_copy_only=False)[first].copy()
        flags = "".join(part["there"].take(pa.array(first)).to_pylist()).encode()
        self.there = np.frombuffer(flags, dtype=np.uint8).reshape(len(first), len(targets)) == ord("1")
        c = self.c.astype(np.longdouble)  # sums are whole bytes for all practical purposes, whatever their order
        self.freed = np.add.reduceat(np.where(self.count[self.cls] == 1, c, 0), self.off[:-1])
        self.need = np.stack([np.add.reduceat(np.where(self.there[self.cls, t], 0, c), self.off[:-1]) for t in range(len(targets))], axis=1)
        movable = set(self.names if candidates is None else candidates)
        self.open, self.here = np.array([v in movable for v in self.names]), np.ones(len(names), dtype=bool)
        blocks = -(-len(names) // self.BLOCK)
        self.top, self.tie = np.full(blocks * self.BLOCK, -np.inf), np.zeros(blocks * self.BLOCK)
        self.goal = np.zeros(len(names), dtype=np.int32)
        self.block_top, self.block_tie, self.block_best = np.full(blocks, -np.inf), np.zeros(blocks), np.zeros(blocks, dtype=np.int64)
        self._rescore(np.arange(len(names)))

    def _whole(self, x):
        return np.floor(x * self.factor + 0.5).astype(np.float64)

    def _rescore(self, volumes) -> None:
        """Each volume's best target, and the best volume of each of their blocks, in the order of ``pick``."""
        freed = self._whole(self.freed[volumes])
        s = self.score(freed[:, None], self._whole(self.need[volumes]), self.weight)
        self.goal[volumes] = goal = s.argmax(axis=1)
        s = s[np.arange(len(volumes)), goal]
        may = self.open[volumes] & (freed > 0)
        self.top[volumes], self.tie[volumes] = np.where(may, s, -np.inf), np.where(may & np.isposinf(s), freed, 0.0)
        b = np.unique(volumes // self.BLOCK)
        top = self.top.reshape(-1, self.BLOCK)[b]
        tie = np.where(top == top.max(axis=1, keepdims=True), self.tie.reshape(-1, self.BLOCK)[b], -1.0)
        self.block_top[b], self.block_tie[b], self.block_best[b] = top.max(axis=1), tie.max(axis=1), b * self.BLOCK + tie.argmax(axis=1)

    def best(self) -> tuple[int, tuple, int, int] | None:
        """(volume's number, its key, freed, needed) of the best move."""
        top = self.block_top.max(initial=-np.inf)
        if np.isneginf(top):
            return None
        v = int(self.block_best[np.where(self.block_top == top, self.block_tie, -1.0).argmax()])
        freed, needed = int(self._whole(self.freed[v])), int(self._whole(self.need[v, self.goal[v]]))
        return v, _key(None if np.isposinf(top) else float(top), freed, self.names[v], self.targets[self.goal[v]]), freed, needed

    def _holders(self, classes):
        """Links of sets, of the volumes that are still there."""
        starts, n = self.cls_off[classes], self.cls_off[classes + 1] - self.cls_off[classes]
        links = self.by_cls[np.repeat(starts - np.cumsum(n) + n, n) + np.arange(n.sum())]
        return links[self.here[self.vol[links]]]

    def move(self, v: int) -> bool:
        """Whether the scores of all volumes outside the batch are as before."""
        t, own = self.goal[v], self.cls[self.off[v] : self.off[v + 1]]
        self.open[v] = self.here[v] = False
        self.count[own] -= 1
        self.inside[own] -= 1
        fresh = own[(self.count[own] > 0) & ~self.there[own, t]]
        alone = own[self.count[own] == 1]
        self.there[own, t] = True
        nearer, freeing = self._holders(fresh), self._holders(alone)
        np.subtract.at(self.need, (self.vol[nearer], t), self.c[nearer])
        np.add.at(self.freed, self.vol[freeing], self.c[freeing])
        self._rescore(np.unique(np.concatenate((self.vol[nearer], self.vol[freeing], [v])).astype(np.int64)))
        changed = np.concatenate((fresh, alone))
        return bool((self.count[changed] == self.inside[changed]).all())


def _links(vs: DataFrame, source: str, targets: list[str]) -> DataFrame:
    """(volume, k0, k1, m, there, copies, c): the source's volumes and the sets of holders of their hashes.

    A set is told by its number of volumes ``m``, two 64-bit sums of their names' hashes, and one
    digit a target, 1 where that has the hashes already; ``c`` is what the volume has in it.
    """
    here = F.col("system_id") == source
    own = lambda c: F.when(here, c)
    sums = [F.bit_xor(own(F.xxhash64(F.lit(k), "volume"))).alias(f"x{k}") for k in (0, 1)]
    around = vs.groupBy("fp").agg(F.count(own(F.lit(1))).alias("m"), F.sum(own(F.col("phys"))).alias("copies"), *sums, F.collect_set("system_id").alias("at")).where("m > 0")
    there = F.concat(*[F.when(F.array_contains("at", t), "1").otherwise("0") for t in targets])
    sets = around.select("fp", "m", "copies", there.alias("there"), "x0", "x1").withColumns({f"k{k}": F.xxhash64(F.lit(k), "m", "there", f"x{k}") for k in (0, 1)})
    mine = vs.where(here).select("volume", "fp", estimate.comp().alias("c")).join(sets, "fp")
    return mine.groupBy("volume", "k0", "k1", "m", "there").agg(F.max("copies").alias("copies"), F.sum("c").alias("c"))


def _best_volumes(scored: DataFrame, links: DataFrame, batch: int) -> tuple[list[str], tuple | None]:
    """As many of the best volumes as the driver takes, and the key of the best move of any other."""
    order = F.struct(F.col("score").isNotNull().alias("s"), F.when(F.col("score").isNull(), -F.col("freed")).otherwise(0).alias("f"), F.when(F.col("score").isNotNull(), -F.col("score")).otherwise(0.0).alias("g"), "volume", "target")
    sizes = links.groupBy("volume").agg(F.count("*").alias("n"))
    first = scored.where("freed > 0").groupBy("volume").agg(F.min(order).alias("key")).join(sizes, "volume").orderBy("key").limit(batch + 1).select("key.*", "n").toArrow()
    n = min(batch, int((np.cumsum(first["n"].to_numpy()) <= BATCH_LINKS).sum()))
    other = tuple(first.slice(n, 1).drop(["n"]).to_pylist()[0].values()) if n < first.num_rows else None
    return first["volume"].slice(0, n).to_pylist(), other


def _batch(vs: DataFrame, source: str, factor: float, penalty: float, batch: int, begun: bool, candidates, scoring: dict) -> tuple[_Batch, tuple | None, bool] | None:
    """State of all volumes of the source, or of the best ones, the key of the best move of any other, and whether it holds all.

    None where the round is one for the cluster: a volume lies in several systems, a chunk in several copies (sketches
    with a cap, before the first move), or two volumes are too much for the driver.
    """
    targets = sorted(r.system_id for r in vs.select("system_id").distinct().collect() if r.system_id != source)  # one row a system
    if not targets:
        return None
    links = checkpoint(_links(vs, source, targets))
    size = links.agg(F.count("*").alias("n"), F.count_distinct("volume").alias("volumes"), F.min("copies").alias("least"), F.max("copies").alias("most")).first()
    if size.n == 0 or not begun and (size.least, size.most) != (1, 1):
        return None
    spread = vs.groupBy("volume").agg(F.min("system_id").alias("a"), F.max("system_id").alias("b"), F.max((F.col("system_id") == source).cast("int")).alias("mine")).where("a <> b and mine = 1")
    if not spread.isEmpty():
        return None
    whole, other = size.n <= BATCH_LINKS and size.volumes <= batch, None
    if not whole:
        scored = _scored(vs, source, factor, penalty, candidates, scoring)
        names, other = _best_volumes(checkpoint(scored), links, batch)
        if len(names) < 2:
            return None
        links = links.join(F.broadcast(vs.sparkSession.createDataFrame(pa.table({"volume": names}))), "volume", "left_semi")
    held = links.groupBy("volume").agg(F.collect_list(F.struct("k0", "k1", "m", "there", "c")).alias("links")).toArrow()
    weight = scoring.get("weight")
    given = [] if weight is None else weight.where(F.col("source") == source).groupBy("target").agg(F.min(F.coalesce("transfer_weight", F.lit(1.0))).alias("w")).collect()  # one row a system
    score = lambda gain, need, w: _score(gain, need, w, penalty, scoring.get("conservative", False), scoring.get("unit", 0.0))
    return _Batch(held, targets, factor, {r.target: r.w for r in given}, score, candidates), other, whole


def _scored(vs: DataFrame, source: str, factor: float, penalty: float, candidates: list[str] | None, scoring: dict) -> DataFrame:
    s = scores(vs, source, factor, penalty, **scoring)
    return s if candidates is None else s.where(F.col("volume").isin(candidates))


def greedy(vs: DataFrame, source: str, wanted: int, factor: float, penalty: float = 0.0, max_rounds: int | None = None, candidates: list[str] | None = None, batch: int = BATCH, **scoring) -> DataFrame:
    """Plan as a DataFrame of rounds, until ``wanted`` is freed or no move frees anything.

    ``candidates`` limits the volumes that may move. A plan that ``max_rounds`` cuts short warns.
    """
    return greedy_each(vs, [source], wanted, factor, penalty, max_rounds, candidates, batch, **scoring)


def greedy_each(vs: DataFrame, sources: list[str], wanted: int, factor: float, penalty: float = 0.0, max_rounds: int | None = None, candidates: list[str] | None = None, batch: int = BATCH, checkpointed: bool = False, **scoring) -> DataFrame:
    """The plan of ``greedy`` out of each of the sources, each from the sketches as given."""
    spark = vs.sparkSession
    vs = vs if checkpointed else checkpoint(vs)
    columns: list[list] = [[] for _ in range(8)]
    for source in sources:
        freed = needed = 0
        for n, (volume, target, gain, need) in enumerate(_plan(vs, source, wanted, factor, penalty, max_rounds, candidates, batch, scoring)):
            freed, needed = freed + gain, needed + need
            for column, x in zip(columns, (n + 1, volume, source, target, gain, need, freed, needed), strict=True):
                column.append(x)
    types = {"round": pa.int32(), "volume": pa.string(), "source": pa.string(), "target": pa.string(), **dict.fromkeys(("freed", "needed", "cum_freed", "cum_needed"), pa.int64())}
    return spark.createDataFrame(pa.table([pa.array(c, t) for c, t in zip(columns, types.values(), strict=True)], names=list(types)))


def _plan(vs: DataFrame, source: str, wanted: int, factor: float, penalty: float, max_rounds: int | None, candidates: list[str] | None, batch: int, scoring: dict) -> list[tuple[str, str, int, int]]:
    """(volume, target, freed, needed) of each round; ``vs`` is checkpointed."""
    plan, freed = [], 0
    most = math.inf if max_rounds is None else max_rounds
    while freed < wanted and len(plan) < most:
        several = _batch(vs, source, factor, penalty, batch, bool(plan), candidates, scoring) if batch > 1 and most - len(plan) > 1 else None
        moves = {}
        if several is None:
            best = pick(_scored(vs, source, factor, penalty, candidates, scoring).where("freed > 0")).first()
            if best is not None:
                moves[best.volume] = best.target
                plan.append((best.volume, best.target, best.freed, best.needed))
                freed += best.freed
        else:
            state, other, whole = several
            while freed < wanted and len(plan) < most and (best := state.best()) and (other is None or best[1] < other):
                v, _, gain, needed = best
                moves[state.names[v]] = target = state.targets[state.goal[v]]
                plan.append((state.names[v], target, gain, needed))
                freed += gain
                if not state.move(v) and not whole:
                    break
            if whole:
                break
        if not moves:
            break
        if freed < wanted and len(plan) < most:
            vs = checkpoint(apply_moves(vs, moves))
    if freed < wanted and max_rounds is not None and len(plan) >= max_rounds:
        warnings.warn(f"plan stopped after {max_rounds} rounds with {freed} of {wanted} bytes freed", stacklevel=4)
    return plan


def progress(plan: DataFrame) -> DataFrame:
    """Running sums of what a plan frees and needs; one row a round."""
    upto = Window.orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
    return plan.withColumn("cum_freed", F.sum("freed").over(upto)).withColumn("cum_needed", F.sum("needed").over(upto))


def replay(writes: DataFrame, plan: DataFrame) -> DataFrame:
    """The same moves on exact data: physical bytes of every system before and after."""
    last = plan.groupBy("volume").agg(F.max_by("target", "round").alias("to"))
    after = writes.join(F.broadcast(last), "volume", "left").withColumn("after", F.coalesce("to", "system_id"))  # one row a round
    size = lambda c: after.groupBy(F.col(c).alias("system_id"), "fp").agg(F.max("comp_bytes").alias("b")).groupBy("system_id").agg(F.sum("b").alias(c))
    before = size("system_id").toDF("system_id", "before")
    return before.join(size("after"), "system_id", "full").select("system_id", F.coalesce("before", F.lit(0)).alias("before"), F.coalesce("after", F.lit(0)).alias("after"))


def home_system(vs: DataFrame, factor: float) -> DataFrame:
    """For each volume the system where it would need least: where its data already is."""
    need = estimate.target_matrix(vs, system_sketch(vs), factor, ["volume"])
    first = Window.partitionBy("volume").orderBy("bytes", "target")
    return need.withColumn("_n", F.row_number().over(first)).where("_n = 1").select("volume", F.col("system_id").alias("now"), F.col("target").alias("best_other"), "bytes")


def rebalance(vs: DataFrame, factor: float, max_rounds: int | None = None, tolerance: float = 0.05, **scoring) -> DataFrame:
    """Moves from the fullest system until it is within the tolerance of the mean.

    A move must leave its target below what the fullest system had, so that plans end.
    One that ``max_rounds`` cuts short warns.
    """
    spark = vs.sparkSession
    vs = checkpoint(vs)
    plan = []
    while True:
        sizes = {r.system_id: r.bytes for r in estimate.standalone_space(system_sketch(vs), factor, ["system_id"]).collect()}  # one row a system
        full = max(sizes, key=lambda s: (sizes[s], s), default=None)
        if full is None or sizes[full] <= (1 + tolerance) * sum(sizes.values()) / len(sizes):
            break
        if max_rounds is not None and len(plan) >= max_rounds:
            warnings.warn(f"plan stopped after {max_rounds} rounds with {sizes[full]} bytes in {full}", stacklevel=2)
            break
        room = F.broadcast(spark.createDataFrame([(s, sizes[full] - n) for s, n in sizes.items()], "target string, _room long"))
        fits = scores(vs, full, factor, **scoring).join(room, "target").where("freed > 0 and needed < _room")
        best = pick(fits).first()
        if best is None:
            break
        plan.append((len(plan) + 1, best.volume, best.source, best.target, best.freed, best.needed))
        vs = checkpoint(apply_move(vs, best.volume, best.target))
    return progress(spark.createDataFrame(plan, PLAN))


def as_units(vs: DataFrame, units: DataFrame) -> DataFrame:
    """Sketches with volumes joined to units (volume, unit) that move together; others stay alone."""
    named = vs.join(units, "volume", "left").withColumn("volume", F.coalesce("unit", "volume"))
    sums = [F.sum(c).alias(c) for c in ("refs", "phys", "comp_sum", "comp_n")]
    return named.groupBy("system_id", "volume", "fp").agg(*sums, F.max("chunk_bytes").alias("chunk_bytes"))


CHAMPIONS = 4  # of each set of holders, the volumes that all others are first compared with


def _bound(ca, cb, na, nb):
    """What the Jaccard index of two volumes can't exceed if they share at most ``ca`` and ``cb`` hashes of theirs."""
    most = F.least(ca, cb)
    return F.round(most / (na + nb - most), 4)


def _near(vs: DataFrame, min_jaccard: float) -> DataFrame:
    """(system_id, v, p, jaccard): pairs of volumes, each both ways, among them the best of every volume that has one.

    Hashes of a volume are ranked by how many hold them. Two volumes share no more than what either has from their rarest
    common one up, so a first comparison with the smallest holders of each hash gives a volume an index, and only
    those that may exceed it, or equal it and come first by name, are compared with it then. No pair is left out otherwise.
    """
    from dedupcap.operators.insights import holder_sets

    at, size = ["system_id", "cls"], vs.groupBy("system_id", F.col("volume").alias("v")).agg(F.count("*").alias("n"))
    held = vs.select("system_id", "fp", F.col("volume").alias("v")).join(holder_sets(vs).select("system_id", "fp", "m", "weight"), ["system_id", "fp"])
    upto = Window.partitionBy("system_id", "v").orderBy(F.desc("m"), "fp").rowsBetween(Window.unboundedPreceding, 0)
    links = checkpoint(held.join(size, ["system_id", "v"]).select("system_id", F.col("fp").alias("cls"), "v", "n", "weight", F.sum("weight").over(upto).alias("c")))
    x = links.where(F.round(F.col("c") / F.col("n"), 4) >= min_jaccard).drop("weight")
    y = x.select(*at, F.col("v").alias("p"), F.col("n").alias("n_p"), F.col("c").alias("c_p"))
    bound = _bound(F.col("c"), F.col("c_p"), F.col("n"), F.col("n_p"))

    def compared(pairs: DataFrame) -> DataFrame:
        up = F.col("v") < F.col("p")
        one = pairs.select("system_id", *(F.when(up, F.col(a)).otherwise(F.col(b)).alias(c) for a, b, c in (("v", "p", "a"), ("p", "v", "b"), ("n", "n_p", "n_a"), ("n_p", "n", "n_b")))).distinct()
        ours, theirs = (links.select("system_id", F.col("v").alias(c), "cls", *more) for c, more in (("a", ["weight"]), ("b", [])))
        both = one.join(ours, ["system_id", "a"]).join(theirs, ["system_id", "b", "cls"]).groupBy("system_id", "a", "b", "n_a", "n_b").agg(F.sum("weight").alias("shared"))
        j = both.select("system_id", "a", "b", F.round(F.col("shared") / (F.col("n_a") + F.col("n_b") - F.col("shared")), 4).alias("jaccard")).where(F.col("jaccard") >= min_jaccard)
        return checkpoint(j.select("system_id", F.col("a").alias("v"), F.col("b").alias("p"), "jaccard").union(j.select("system_id", "b", "a", "jaccard")))

    least = Window.partitionBy(*at).orderBy("n_p", "p")
    champions = y.withColumn("_n", F.row_number().over(least)).where(F.col("_n") <= CHAMPIONS).drop("_n")
    some = compared(x.join(champions, at).where((F.col("v") != F.col("p")) & (bound >= min_jaccard)))
    known = some.groupBy("system_id", "v").agg(F.min(F.struct((-F.col("jaccard")).alias("j"), "p")).alias("k")).select("system_id", "v", (-F.col("k.j")).alias("j"), F.col("k.p").alias("first"))
    asks = x.join(known, ["system_id", "v"], "left").withColumn("j", F.coalesce("j", F.lit(min_jaccard)))
    sizes = y.select(*at, "n_p").distinct()
    asks = asks.join(sizes, at).where(_bound(F.col("c"), F.col("n_p"), F.col("n"), F.col("n_p")) >= F.col("j"))
    better = (bound > F.col("j")) | (bound == F.col("j")) & (F.col("first").isNull() | (F.col("p") < F.col("first")))
    return some.union(compared(asks.join(y, [*at, "n_p"]).where((F.col("v") != F.col("p")) & better))).distinct()


def mutual_pairs(vs: DataFrame, min_jaccard: float) -> DataFrame:
    """(volume, unit): pairs of volumes that are each other's best by shared hashes; one row a volume pair is ranked."""
    best = _near(vs, min_jaccard).withColumn("_n", F.row_number().over(Window.partitionBy("v").orderBy(F.desc("jaccard"), "p"))).where("_n = 1").select("v", "p")
    mutual = best.join(best.toDF("p", "v"), ["v", "p"])
    return mutual.select(F.col("v").alias("volume"), F.concat_ws("+", F.least("v", "p"), F.greatest("v", "p")).alias("unit"))


def correlated_units(vs: DataFrame, source: str, min_jaccard: float = 0.1, levels: int = 3) -> DataFrame:
    """(volume, unit): groups of volumes of the source that share much and should move together.

    Each level joins pairs that are each other's best, volumes or units of the level
    before, so a unit has up to 2**levels volumes and a volume is in one unit at most.
    """
    now = vs.where(F.col("system_id") == source).select("system_id", "volume", "fp")
    named = None
    for _ in range(levels):
        pairs = checkpoint(mutual_pairs(now, min_jaccard))
        if pairs.isEmpty():
            break
        now = checkpoint(now.join(pairs, "volume", "left").select("system_id", F.coalesce("unit", "volume").alias("volume"), "fp").distinct())
        if named is None:
            named = pairs
        else:
            up = named.join(pairs.toDF("unit", "_up"), "unit", "left").select("volume", F.coalesce("_up", "unit").alias("unit"))
            named = checkpoint(up.union(pairs.join(named.select(F.col("unit").alias("volume")).distinct(), "volume", "left_anti")))
    return vs.sparkSession.createDataFrame([], "volume string, unit string") if named is None else named


def rescored(old: DataFrame, before: DataFrame, after: DataFrame, moved: str, source: str, factor: float, **scoring) -> DataFrame:
    """Scores behind a move, worked out anew only for volumes that share a hash with the moved one.

    Other volumes' freed and needed bytes can't have changed.
    """
    touched = before.where(F.col("volume") == moved).select("fp")
    changed = after.where(F.col("system_id") == source).join(touched, "fp", "left_semi").select("volume").distinct()
    kept = old.where(F.col("volume") != moved).join(changed, "volume", "left_anti")
    # Only hashes of changed volumes are scored, and only what any system holds of those.
    near = after.where(F.col("system_id") == source).join(changed, "volume", "left_semi").select("fp").distinct()
    systems = after.select(F.col("system_id").alias("target")).distinct()
    fresh = scores(after.join(near, "fp", "left_semi"), source, factor, systems=systems, **scoring).join(changed, "volume", "left_semi")
    return kept.unionByName(fresh)


def greedy_incremental(vs: DataFrame, source: str, wanted: int, factor: float, max_rounds: int | None = None, **scoring) -> DataFrame:
    """The plan of ``greedy``, re-scoring after each move only the volumes that share a hash with the moved one.

    For sketches in which a chunk has one copy a system. Scores are checkpointed each round;
    the sketches are read from where they lie, with a table of moves beside them.
    """
    spark = vs.sparkSession
    vs = checkpoint(apply_moves(vs, {}))
    old = checkpoint(scores(vs, source, factor, **scoring))
    plan, freed, moves = [], 0, {}
    while freed < wanted and (max_rounds is None or len(plan) < max_rounds):
        best = pick(old.where("freed > 0")).first()
        if best is None:
            break
        plan.append((len(plan) + 1, best.volume, best.source, best.target, best.freed, best.needed))
        freed += best.freed
        before = _moved(vs, moves)
        moves[best.volume] = best.target
        touched = before.where(F.col("volume") == best.volume).select("fp")
        now = _moved(vs, moves)
        old = checkpoint(rescored(old, before, one_copy(now, touched), best.volume, source, factor, **scoring))
    return progress(spark.createDataFrame(plan, PLAN))


def one_copy(vs: DataFrame, touched: DataFrame) -> DataFrame:
    """Sketches in which each chunk counts as one copy a system, whichever volume holds it; ``touched`` hashes may have met a copy."""
    holders = vs.join(F.broadcast(touched) if touched.count() <= SMALL else touched, "fp", "left_semi")
    first = holders.groupBy("system_id", "fp").agg(F.min("volume").alias("_first"))
    both = vs.join(first, ["system_id", "fp"], "left")
    return both.withColumn("phys", F.when(F.col("_first").isNull(), F.col("phys")).otherwise((F.col("volume") == F.col("_first")).cast("long"))).select(vs.columns)
