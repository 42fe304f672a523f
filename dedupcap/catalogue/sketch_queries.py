"""Chunking, sampling, ingest, merging and the capacities."""

from __future__ import annotations

from pyspark.sql import functions as F

from dedupcap.catalogue.registry import GONE, LANGS, LOGS, NATIONS, base, beside, grouped, kept, log, pair, query, system, volumes, writes
from dedupcap.functions.fingerprint import keep, keep_factor, part16
from dedupcap.operators import baselines, estimate, sketch
from dedupcap.sources import fixtures, packed

SV = ["system_id", "volume"]


def _chunks(key, fixture):
    @query(key, f"SELECT volume, count(*)::BIGINT AS writes, count(DISTINCT fp)::BIGINT AS distinct_chunks, sum(chunk_bytes)::BIGINT AS bytes FROM ({LOGS[fixture]}) GROUP BY volume")
    def chunks(spark, sf):
        w = getattr(fixtures, fixture)(spark, sf)
        return w.groupBy("volume").agg(F.count("*").alias("writes"), F.count_distinct("fp").alias("distinct_chunks"), F.sum("chunk_bytes").alias("bytes"))


for _key, _fixture in (("chunk_fixed", "doc_blocks"), ("chunk_lines", "doc_lines"), ("chunk_tags", "page_tags"), ("chunk_rows", "supplier_rows")):
    _chunks(_key, _fixture)


@query("sample_threshold", "WITH " + writes("doc_blocks") + " " + " UNION ALL ".join(f"SELECT {k} AS k, count(*)::BIGINT AS kept_writes, count(DISTINCT fp)::BIGINT AS kept_hashes FROM w WHERE {kept(k)}" for k in range(7)))
def sample_threshold(spark, sf):
    """One aggregate over hashes, then one row a level."""
    w = log(spark, sf, "doc_blocks").groupBy("fp").agg(F.count("*").alias("n"))
    at = [F.struct(F.lit(k).alias("k"), F.sum(F.when(keep("fp", k), F.col("n")).otherwise(0)).alias("w"), F.sum(keep("fp", k).cast("long")).alias("h")) for k in range(7)]
    return w.agg(F.array(*at).alias("a")).select(F.explode("a").alias("a")).select("a.k", F.col("a.w").alias("kept_writes"), F.col("a.h").alias("kept_hashes"))


@query("sample_factor", "WITH " + writes("doc_blocks") + " " + " UNION ALL ".join(f"SELECT {f} AS factor, count(DISTINCT fp)::BIGINT AS kept_hashes FROM w WHERE ('0x' || substr(fp, 1, 15))::UBIGINT < {2**60 // f}" for f in (3, 5, 10)))
def sample_factor(spark, sf):
    w = log(spark, sf, "doc_blocks").select("fp").distinct()
    at = [F.struct(F.lit(f).alias("factor"), F.sum(keep_factor("fp", f).cast("long")).alias("kept_hashes")) for f in (3, 5, 10)]
    return w.agg(F.array(*at).alias("a")).select(F.explode("a").alias("a")).select("a.*")


_RAW = f"raw AS (SELECT system_id, volume, slice_id, fp, count(*)::BIGINT AS local_refs FROM w WHERE {kept(3)} GROUP BY ALL)"


@query("collect_by_slice", f"WITH {writes('doc_blocks')}, {_RAW} SELECT slice_id, volume, fp, local_refs, (row_number() OVER (PARTITION BY slice_id, fp ORDER BY volume) = 1)::BIGINT AS local_phys FROM raw")
def collect_by_slice(spark, sf):
    return sketch.slice_first(sketch.by_slice(log(spark, sf, "doc_blocks"), 3)).select("slice_id", "volume", "fp", "local_refs", "local_phys")


@query("ingest_volume_sketch", base("supplier_rows", 3, 4) + "SELECT system_id, volume, fp, refs, phys, comp_sum, comp_n FROM vs")
def ingest_volume_sketch(spark, sf):
    return pair(spark, sf, "supplier_rows", 3, 4)[0].drop("chunk_bytes")


@query("ingest_system_sketch", base("supplier_rows", 3, 4) + "SELECT system_id, fp, refs, phys, comp_sum, comp_n, n_volumes FROM ss")
def ingest_system_sketch(spark, sf):
    return pair(spark, sf, "supplier_rows", 3, 4)[1].drop("chunk_bytes", "first_volume")


@query("packed_size", base("supplier_rows", 3) + "SELECT volume, count(*)::BIGINT AS elements, (count(*) * 19)::BIGINT AS bytes FROM vs GROUP BY volume")
def packed_size(spark, sf):
    return packed.size_report(pair(spark, sf, "supplier_rows", 3)[0], ["volume"])


@query("distinct_chunks", "WITH " + writes("doc_blocks") + f" SELECT volume, (8 * count(DISTINCT fp) FILTER (WHERE {kept(3)}))::BIGINT AS est, count(DISTINCT fp)::BIGINT AS exact FROM w GROUP BY volume")
def distinct_chunks(spark, sf):
    w = log(spark, sf, "doc_blocks")
    est = estimate.distinct_chunks(pair(spark, sf, "doc_blocks", 3)[0], 8.0, ["volume"])
    exact = w.groupBy("volume").agg(F.count_distinct("fp").alias("exact"))
    return exact.join(est, "volume", "left").select("volume", F.coalesce("distinct_chunks", F.lit(0).cast("long")).alias("est"), "exact")


@query("standalone_space", base("supplier_rows", 3) + "SELECT volume, round(sum(c) * 8)::BIGINT AS bytes FROM b GROUP BY volume")
def standalone_space(spark, sf):
    return estimate.standalone_space(pair(spark, sf, "supplier_rows", 3)[0], 8.0, ["volume"])


@query("standalone_space_var", base("doc_lines", 3) + "SELECT volume, round(sum(c) * 8)::BIGINT AS bytes FROM b GROUP BY volume")
def standalone_space_var(spark, sf):
    return estimate.standalone_space(pair(spark, sf, "doc_lines", 3)[0], 8.0, ["volume"])


@query("reduction_ratio", base("doc_lines", 2) + """, z AS (SELECT volume, round(sum(c) * 4)::BIGINT AS bytes FROM b GROUP BY volume), n AS (SELECT volume, sum(chunk_bytes)::BIGINT AS written FROM w GROUP BY volume)
SELECT volume, written, bytes, round(bytes / written, 4) AS ratio FROM z JOIN n USING (volume)""")  # fmt: skip
def reduction_ratio(spark, sf):
    w = log(spark, sf, "doc_lines")
    space = estimate.standalone_space(sketch.sketches(w, 2)[0], 4.0, SV)
    return estimate.reduction_ratio(space, sketch.volume_meta(w), SV).select("volume", F.col("written_bytes").alias("written"), "bytes", "ratio")


@query("reclaimable_by_volume", base("doc_blocks", 3, 4) + f"SELECT system_id, volume, round(sum({GONE}) * 8)::BIGINT AS bytes, sum((refs = all_refs)::INT)::BIGINT AS n_hashes FROM b GROUP BY system_id, volume")
def reclaimable_by_volume(spark, sf):
    vs, ss = pair(spark, sf, "doc_blocks", 3, 4)
    return estimate.reclaimable(vs, ss, 8.0, SV)


@query("reclaimable_window", base("doc_blocks", 3, 4) + f"SELECT system_id, volume, round(sum({GONE}) * 8)::BIGINT AS bytes, sum((refs = all_refs)::INT)::BIGINT AS n_hashes FROM b GROUP BY system_id, volume")
def reclaimable_window(spark, sf):
    """The one-pass form, for a complete set of volumes."""
    vs, ss = pair(spark, sf, "doc_blocks", 3, 4)
    return estimate.reclaimable(vs, ss, 8.0, SV, window=True)


@query("reclaimable_metadata", base("supplier_rows", 3) + f"SELECT volume, round(sum({GONE}) * 8)::BIGINT AS data_bytes, (8 * sum(16 * refs + CASE WHEN refs = all_refs THEN 64 * all_phys ELSE 0 END))::BIGINT AS metadata_bytes FROM b GROUP BY volume")
def reclaimable_metadata(spark, sf):
    vs, ss = pair(spark, sf, "supplier_rows", 3)
    return estimate.reclaimable_metadata(vs, ss, 8.0, ["volume"], 64, 16)


@query("reclaimable_phys_range", base("page_tags16", 0, cap=3) + f"SELECT volume, round(sum(CASE WHEN refs = all_refs AND all_phys = 1 THEN c ELSE 0 END))::BIGINT AS lo, round(sum({GONE}))::BIGINT AS hi FROM b GROUP BY volume")
def reclaimable_phys_range(spark, sf):
    vs, ss = pair(spark, sf, "page_tags", 0, cap=3, by="mod16")
    return estimate.reclaimable_range(vs, ss, 1.0, ["volume"])


_G = "SELECT group_id, fp, refs, phys, round(comp_sum / comp_n, 4) AS comp_avg FROM g"


@query("group_merge", f"WITH {writes('supplier_rows')}, {volumes(3)}, {grouped(NATIONS)} {_G}")
def group_merge(spark, sf):
    g = sketch.merge(pair(spark, sf, "supplier_rows", 3)[0], fixtures.supplier_nations(spark, sf))
    return g.select("group_id", "fp", "refs", "phys", F.round(F.col("comp_sum") / F.col("comp_n"), 4).alias("comp_avg"))


_ALL = "SELECT 'all' AS group_id, volume FROM vs"


@query("group_merge_all", f"WITH {writes('supplier_rows')}, {volumes(3)}, {grouped(_ALL)} {_G}")
def group_merge_all(spark, sf):
    vs = pair(spark, sf, "supplier_rows", 3)[0]
    g = sketch.merge(vs, vs.select(F.lit("all").alias("group_id"), "volume").distinct())
    return g.select("group_id", "fp", "refs", "phys", F.round(F.col("comp_sum") / F.col("comp_n"), 4).alias("comp_avg"))


@query("reclaimable_group", f"WITH {writes('supplier_rows')}, {volumes(3)}, {system()}, {grouped(NATIONS)}, {beside('g')} SELECT group_id, round(sum({GONE}) * 8)::BIGINT AS bytes FROM b GROUP BY group_id")
def reclaimable_group(spark, sf):
    vs, ss = pair(spark, sf, "supplier_rows", 3)
    return estimate.reclaimable(sketch.merge(vs, fixtures.supplier_nations(spark, sf)), ss, 8.0, ["group_id"]).select("group_id", "bytes")


@query("naive_group_sum", base("supplier_rows", 3) + f", o AS (SELECT volume, round(sum({GONE}) * 8)::BIGINT AS bytes FROM b GROUP BY volume) SELECT group_id, sum(bytes)::BIGINT AS bytes FROM o JOIN ({NATIONS}) USING (volume) GROUP BY group_id")
def naive_group_sum(spark, sf):
    vs, ss = pair(spark, sf, "supplier_rows", 3)
    return baselines.naive_group_sum(estimate.reclaimable(vs, ss, 8.0, ["volume"]), fixtures.supplier_nations(spark, sf))


@query("pairwise_group", base("supplier_rows", 3) + f""", f AS (SELECT group_id, fp, sum(refs) AS refs, max(all_refs) AS all_refs, max(c * all_phys) AS z FROM b JOIN ({NATIONS}) USING (volume) WHERE all_volumes <= 2 GROUP BY group_id, fp)
SELECT group_id, round(sum(CASE WHEN refs = all_refs THEN z ELSE 0 END) * 8)::BIGINT AS bytes FROM f GROUP BY group_id""")  # fmt: skip
def pairwise_group(spark, sf):
    vs, ss = pair(spark, sf, "supplier_rows", 3)
    return baselines.pairwise_group(vs, ss, fixtures.supplier_nations(spark, sf), 8.0)


@query("all_volume_report", base("doc_blocks", 2) + f""", n AS (SELECT volume, sum(chunk_bytes)::BIGINT AS written FROM w GROUP BY volume), z AS (
SELECT volume, round(sum(c) * 4)::BIGINT AS standalone, round(sum({GONE}) * 4)::BIGINT AS reclaimable, round(sum(refs / all_refs * c * all_phys) * 4, 2) AS attributed, round(sum(refs / all_refs * chunk_bytes * all_phys) * 4, 2) AS dedupe_only FROM b GROUP BY volume)
SELECT volume, written, coalesce(standalone, 0) AS standalone, coalesce(reclaimable, 0) AS reclaimable, coalesce(attributed, 0) AS attributed, coalesce(dedupe_only, 0) AS dedupe_only FROM n LEFT JOIN z USING (volume)""")  # fmt: skip
def all_volume_report(spark, sf):
    w = log(spark, sf, "doc_blocks")
    vs, ss = sketch.sketches(w, 2)
    return estimate.all_volumes(vs, ss, sketch.volume_meta(w), 4.0).select("volume", "written", "standalone", "reclaimable", "attributed", "dedupe_only")


_ATT = "SELECT volume, round(sum(refs / all_refs * c * all_phys) * 8, 2) AS attributed, round(sum(refs / all_refs * chunk_bytes * all_phys) * 8, 2) AS dedupe_only FROM b GROUP BY volume"


def _att(spark, sf):
    vs, ss = pair(spark, sf, "supplier_rows", 3, 4)
    return estimate.attributed(vs, ss, 8.0, SV)


@query("attributed", base("supplier_rows", 3, 4) + f"SELECT volume, attributed FROM ({_ATT})")
def attributed(spark, sf):
    return _att(spark, sf).select("volume", "attributed")


@query("dedupe_only", base("supplier_rows", 3, 4) + f"SELECT volume, dedupe_only FROM ({_ATT})")
def dedupe_only(spark, sf):
    return _att(spark, sf).select("volume", "dedupe_only")


@query("savings_breakdown", base("supplier_rows", 3, 4) + f""", n AS (SELECT volume, sum(chunk_bytes)::BIGINT AS written FROM w GROUP BY volume)
SELECT volume, attributed, dedupe_only, round(written - dedupe_only, 2) AS dedup_saving, round(dedupe_only - attributed, 2) AS compression_saving FROM ({_ATT}) JOIN n USING (volume)""")  # fmt: skip
def savings_breakdown(spark, sf):
    w = log(spark, sf, "supplier_rows", 4)
    vs, ss = sketch.sketches(w, 3)
    return estimate.savings(estimate.attributed(vs, ss, 8.0, SV), sketch.volume_meta(w), SV).drop("system_id", "written_bytes")


@query("attributed_equal", base("doc_blocks", 3) + "SELECT volume, round(sum(1 / all_volumes * c * all_phys) * 8, 2) AS bytes FROM b GROUP BY volume")
def attributed_equal(spark, sf):
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    return estimate.attributed(vs, ss, 8.0, ["volume"], "equal").select("volume", F.col("attributed").alias("bytes"))


@query("attributed_first", base("doc_blocks", 3) + ", f AS (SELECT *, (row_number() OVER (PARTITION BY fp ORDER BY volume) = 1)::INT AS one FROM b) SELECT volume, round(sum(one * c * all_phys) * 8, 2) AS bytes FROM f GROUP BY volume")
def attributed_first(spark, sf):
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    return estimate.attributed(vs, ss, 8.0, ["volume"], "first").select("volume", F.col("attributed").alias("bytes"))


def _matrix(by, source, f):
    return f"""own AS (SELECT system_id, {by}, sum(comp_sum / comp_n) AS size FROM {source} GROUP BY ALL), held AS (SELECT DISTINCT system_id AS target, fp FROM ss), names AS (SELECT DISTINCT target FROM held),
sh AS (SELECT x.system_id, {by}, target, sum(comp_sum / comp_n) AS shared FROM {source} x JOIN held ON x.fp = held.fp WHERE x.system_id <> target GROUP BY ALL),
mx AS (SELECT system_id, {by}, target, round((size - coalesce(shared, 0)) * {f})::BIGINT AS bytes FROM own CROSS JOIN names LEFT JOIN sh USING (system_id, {by}, target) WHERE system_id <> target)"""


@query("target_space", base("page_tags", 0, 4) + "SELECT volume, 's1' AS target, round(sum(CASE WHEN fp IN (SELECT fp FROM ss WHERE system_id = 's1') THEN 0 ELSE c END))::BIGINT AS bytes FROM b WHERE system_id = 's0' GROUP BY volume")
def target_space(spark, sf):
    vs, ss = pair(spark, sf, "page_tags", 0, 4)
    return estimate.target_space(vs.where("system_id = 's0'"), ss.where("system_id = 's1'"), 1.0, ["volume"]).select("volume", F.lit("s1").alias("target"), "bytes")


@query("target_matrix", base("page_tags", 0, 4) + ", " + _matrix("volume", "vs", 1) + " SELECT volume, target, bytes FROM mx")
def target_matrix(spark, sf):
    vs, ss = pair(spark, sf, "page_tags", 0, 4)
    return estimate.target_matrix(vs, ss, 1.0, ["volume"]).select("volume", "target", "bytes")


@query("what_if", f"WITH {writes('doc_blocks', 4)}, {volumes(2)}, {system()}, {grouped(LANGS)}, {beside('g')}, {_matrix('group_id', 'g', 4)}, fr AS (SELECT group_id, system_id, round(sum({GONE}) * 4)::BIGINT AS freed FROM b GROUP BY ALL)"
       " SELECT group_id, system_id AS source, target, freed, bytes AS needed, freed - bytes AS net FROM mx JOIN fr USING (group_id, system_id)")  # fmt: skip
def what_if(spark, sf):
    vs, ss = pair(spark, sf, "doc_blocks", 2, 4)
    members = vs.select(F.split_part("volume", F.lit("/"), F.lit(2)).alias("group_id"), "volume").distinct()
    return estimate.what_if(sketch.merge(vs, members), ss, 4.0)


@query("new_dataset_need", f"WITH {writes('doc_blocks', 4)}, n AS (SELECT fp, max(comp_bytes) AS c FROM ({LOGS['benchmark_blocks']}) GROUP BY fp), t AS (SELECT DISTINCT system_id FROM w)"
       " SELECT system_id AS target, coalesce(sum(c), 0)::BIGINT AS bytes FROM t LEFT JOIN n ON NOT EXISTS (SELECT 1 FROM w WHERE w.system_id = t.system_id AND w.fp = n.fp) GROUP BY 1")  # fmt: skip
def new_dataset_need(spark, sf):
    ss = pair(spark, sf, "doc_blocks", 0, 4)[1]
    new = sketch.by_slice(fixtures.benchmark_blocks(spark, sf).withColumn("system_id", F.lit("outside")), 0)
    sk = sketch.volume_sketches(new)
    return estimate.target_matrix(sk, ss.unionByName(sketch.system_sketch(sk)), 1.0, ["volume"]).where("system_id = 'outside'").select("target", "bytes")


@query("unique_bytes", base("band_rows", 3) + "SELECT volume, round(sum(CASE WHEN all_refs = 1 THEN c ELSE 0 END) * 8)::BIGINT AS bytes FROM b GROUP BY volume")
def unique_bytes(spark, sf):
    vs, ss = pair(spark, sf, "band_rows", 3)
    return baselines.unique_bytes(vs, ss, 8.0).select("volume", "bytes")


@query("additive", "WITH " + writes("doc_lines") + " SELECT volume, sum(chunk_bytes)::BIGINT AS logical_bytes, sum(comp_bytes)::BIGINT AS compressed_bytes FROM w GROUP BY volume")
def additive(spark, sf):
    return baselines.additive(log(spark, sf, "doc_lines")).drop("system_id")


_EXACT = "p AS (SELECT system_id, volume, fp, count(*) AS r, max(comp_bytes) AS c FROM w GROUP BY ALL), e AS (SELECT *, sum(r) OVER (PARTITION BY system_id, fp) AS a FROM p)"


@query("exact_reclaimable", f"WITH {writes('doc_blocks')}, {_EXACT} SELECT volume, sum(CASE WHEN r = a THEN c ELSE 0 END)::BIGINT AS bytes FROM e GROUP BY volume")
def exact_reclaimable(spark, sf):
    return baselines.exact_reclaimable(log(spark, sf, "doc_blocks")).drop("system_id")


@query("exact_attributed", f"WITH {writes('doc_blocks')}, {_EXACT} SELECT volume, round(sum(r / a * c), 2) AS bytes FROM e GROUP BY volume")
def exact_attributed(spark, sf):
    return baselines.exact_attributed(log(spark, sf, "doc_blocks")).drop("system_id")


@query("exact_standalone", f"WITH {writes('doc_blocks')}, {_EXACT} SELECT volume, sum(c)::BIGINT AS bytes FROM e GROUP BY volume")
def exact_standalone(spark, sf):
    return baselines.exact_standalone(log(spark, sf, "doc_blocks")).drop("system_id")


@query("exact_target", f"WITH {writes('doc_blocks', 4)}, {_EXACT}, t AS (SELECT DISTINCT system_id AS target, fp FROM w), n AS (SELECT DISTINCT target FROM t)"
       " SELECT e.volume, n.target, sum(CASE WHEN t.fp IS NULL THEN c ELSE 0 END)::BIGINT AS bytes FROM e JOIN n ON n.target <> e.system_id LEFT JOIN t ON t.target = n.target AND t.fp = e.fp GROUP BY ALL")  # fmt: skip
def exact_target(spark, sf):
    return baselines.exact_target(log(spark, sf, "doc_blocks", 4)).drop("system_id")


@query("logical_sample", "WITH " + writes("doc_lines") + " SELECT volume, round(sum(comp_bytes) / sum(chunk_bytes), 4) AS compression_only_ratio FROM w WHERE ('0x' || substr(md5(volume || '/' || lba), 1, 8))::UBIGINT % 8 = 0 GROUP BY volume")
def logical_sample(spark, sf):
    return baselines.logical_sample(log(spark, sf, "doc_lines")).select("volume", F.col("ratio").alias("compression_only_ratio"))


def _nibble(k):
    return f"((('0x' || substr(fp, 1, 15))::UBIGINT >> {56 - k}) & 15)::INT"


@query("sparsify_j", base("supplier_rows", 1) + " UNION ALL ".join(f"SELECT {j} AS j, round(sum({GONE}) * {2 * 16 // j})::BIGINT AS est FROM b WHERE {_nibble(1)} < {j}" for j in (1, 2, 4, 8, 16)))
def sparsify_j(spark, sf):
    vs, ss = pair(spark, sf, "supplier_rows", 1)
    out = None
    for j in (1, 2, 4, 8, 16):
        one = estimate.reclaimable(sketch.sparsify(vs, 1, j), sketch.sparsify(ss, 1, j), 32 / j, ["system_id"]).select(F.lit(j).alias("j"), F.col("bytes").alias("est"))
        out = one if out is None else out.unionByName(one)
    return out


@query("coarsen", base("supplier_rows", 1) + " UNION ALL ".join(f"SELECT {k} AS k, round(sum({GONE}) * {2**k})::BIGINT AS est FROM b WHERE {kept(k)}" for k in (1, 2, 3, 4)))
def coarsen(spark, sf):
    vs, ss = pair(spark, sf, "supplier_rows", 1)
    out = None
    for k in (1, 2, 3, 4):
        one = estimate.reclaimable(sketch.coarsen(vs, k), sketch.coarsen(ss, k), 2.0**k, ["system_id"]).select(F.lit(k).alias("k"), F.col("bytes").alias("est"))
        out = one if out is None else out.unionByName(one)
    return out


@query("merge_parallel_parts", base("supplier_rows", 1) + f"SELECT {_nibble(1)} AS part16, count(*)::BIGINT AS hashes, sum(refs)::BIGINT AS refs FROM ss GROUP BY 1")
def merge_parallel_parts(spark, sf):
    ss = pair(spark, sf, "supplier_rows", 1)[1]
    return ss.groupBy(part16("fp", 1).alias("part16")).agg(F.count("*").alias("hashes"), F.sum("refs").alias("refs"))


_CONTROL = f", n AS (SELECT DISTINCT volume FROM w) SELECT volume, round(sum(c))::BIGINT AS standalone, round(sum({GONE}))::BIGINT AS reclaimable, round(sum(refs / all_refs * c * all_phys), 2) AS attributed FROM b GROUP BY volume"


def _control(key, fixture):
    @query(key, base(fixture, 0) + _CONTROL)
    def control(spark, sf):
        w = log(spark, sf, fixture)
        vs, ss = sketch.sketches(w, 0)
        return estimate.all_volumes(vs, ss, sketch.volume_meta(w), 1.0).select("volume", "standalone", "reclaimable", "attributed")


for _key, _fixture in (("no_dedup_control", "talk"), ("vector_control", "vector_blocks"), ("all_shared_control", "shared_parts")):
    _control(_key, _fixture)


_B = [f"coalesce(max(CASE WHEN u = {u} THEN z END), 0) AS b{u}" for u in range(10)]
_CLOSED = (("v0", "b1", "b0 / 2 + b1 + b2 / 2"), ("v1", "b3", "b2 / 2 + b3"), ("v2", "b4", "b4 + b5 / 2"), ("v3", "b6 + b7", "b5 / 2 + b6 + b7"), ("v4", "0", "b8 / 2"), ("v5", "0", "b8 / 2"), ("v6", "b9", "b0 / 2 + b9"))


@query(
    "synth_units_expected",
    "WITH u AS (SELECT (p_partkey % 10)::INT AS u, count(*) * 64 * 800 * ((p_partkey % 10) + 1) AS z FROM part GROUP BY p_partkey % 10), y AS (SELECT "
    + ", ".join(_B)
    + " FROM u) "
    + " UNION ALL ".join(f"SELECT '{v}' AS volume, ({r})::BIGINT AS reclaimable, ({a})::DOUBLE AS attributed FROM y" for v, r, a in _CLOSED),
)
def synth_units_expected(spark, sf):
    """The whole log against the closed form."""
    vs, ss = pair(spark, sf, "unit_catalog", 0)
    return _units(vs, ss, 1.0)


@query("synth_units_estimate", base("unit_catalog", 4) + f"SELECT volume, round(sum({GONE}) * 16)::BIGINT AS reclaimable, round(sum(refs / all_refs * c * all_phys) * 16, 2) AS attributed FROM b GROUP BY volume")
def synth_units_estimate(spark, sf):
    vs, ss = pair(spark, sf, "unit_catalog", 4)
    return _units(vs, ss, 16.0)


def _units(vs, ss, f):
    freed = estimate.reclaimable(vs, ss, f, ["volume"]).select("volume", F.col("bytes").alias("reclaimable"))
    return freed.join(estimate.attributed(vs, ss, f, ["volume"]).select("volume", "attributed"), "volume")
