"""Reports at every level, attribution of groups, slices taken away, pointers, and services."""

from __future__ import annotations

from pyspark.sql import functions as F

from dedupcap import evaluate, service
from dedupcap.catalogue.bound_queries import inverted
from dedupcap.catalogue.registry import GONE, LANGS, LOGS, NATIONS, _cut, base, beside, grouped, kept, log, pair, query, system, volumes, writes
from dedupcap.functions import bounds
from dedupcap.functions.fingerprint import fp_of, keep, keep_factor, short_fp
from dedupcap.operators import baselines, estimate, group, insights, sketch
from dedupcap.sources import fixtures
from dedupcap.sources.tables import table


def _report(by: str, written: str) -> str:
    """Every capacity from entries b, at factor 8."""
    return f"""n AS ({written}), z AS (SELECT {by}, round(sum(c) * 8)::BIGINT AS standalone, round(sum({GONE}) * 8)::BIGINT AS reclaimable, round(sum(CASE WHEN all_refs = 1 THEN c ELSE 0 END) * 8)::BIGINT AS unique_bytes,
  round(sum(refs / all_refs * c * all_phys) * 8, 2) AS attributed, round(sum(refs / all_refs * chunk_bytes * all_phys) * 8, 2) AS dedupe_only, count(*)::BIGINT AS n_hashes FROM b GROUP BY {by})
SELECT {by}, written, standalone, reclaimable, unique_bytes, attributed, dedupe_only, n_hashes, round(written - dedupe_only, 2) AS dedup_saving, round(dedupe_only - attributed, 2) AS compression_saving FROM n JOIN z USING ({by})"""


@query("system_report", f"WITH {writes('doc_blocks', 4)}, {volumes(3)}, {system()}, b AS (SELECT *, comp_sum / comp_n AS c, refs AS all_refs, phys AS all_phys FROM ss), " + _report("system_id", "SELECT system_id, sum(chunk_bytes)::BIGINT AS written FROM w GROUP BY 1"))
def system_report(spark, sf):
    w = log(spark, sf, "doc_blocks", 4)
    return service.Session(*sketch.sketches(w, 3), sketch.volume_meta(w), 3).report("system")


@query("group_report", f"WITH {writes('doc_blocks')}, {volumes(3)}, {system()}, {grouped(LANGS)}, {beside('g')}, " + _report("group_id", "SELECT split_part(volume, '/', 2) AS group_id, sum(chunk_bytes)::BIGINT AS written FROM w GROUP BY 1"))
def group_report(spark, sf):
    """Volumes by language, as groups."""
    w = log(spark, sf, "doc_blocks")
    members = w.select(F.split_part("volume", F.lit("/"), F.lit(2)).alias("group_id"), "volume").distinct()
    return service.Session(*sketch.sketches(w, 3), sketch.volume_meta(w), 3).report("group", members).drop("system_id")


@query("attributed_equal_group", f"WITH {writes('supplier_rows')}, {volumes(3)}, {system()}, {beside()} SELECT group_id, round(sum(1 / all_volumes * c * all_phys) * 8, 2) AS bytes FROM b JOIN ({NATIONS}) USING (volume) GROUP BY group_id")
def attributed_equal_group(spark, sf):
    """A chunk's size is split over the volumes that hold it; c is the mean over a group's references."""
    vs, ss = pair(spark, sf, "supplier_rows", 3)
    g = sketch.merge(vs, fixtures.supplier_nations(spark, sf))
    return estimate.attributed(g, ss, 8.0, ["group_id"], "equal").select("group_id", F.col("attributed").alias("bytes"))


_WHEN = f"""WITH {writes('doc_blocks')}, {volumes(3)}, {system()}, {beside()}, f AS (SELECT volume, fp, min(lba) AS wrote FROM w GROUP BY ALL),
o AS (SELECT b.*, (row_number() OVER (PARTITION BY b.fp ORDER BY wrote, b.volume) = 1)::INT AS one FROM b JOIN f ON f.volume = b.volume AND f.fp = b.fp)"""


def _stamped(spark, sf):
    vs = sketch.volume_sketches(sketch.by_slice(log(spark, sf, "doc_blocks"), 3, stamp="lba"))
    return vs, sketch.system_sketch(vs)


@query("attributed_first_written", _WHEN + " SELECT volume, round(sum(one * c * all_phys) * 8, 2) AS bytes FROM o GROUP BY volume")
def attributed_first_written(spark, sf):
    """All of a chunk to the volume that wrote it first."""
    vs, ss = _stamped(spark, sf)
    return estimate.attributed(vs, ss, 8.0, ["volume"], "first").select("volume", F.col("attributed").alias("bytes"))


@query("attributed_first_group", _WHEN + ", x AS (SELECT split_part(volume, '/', 2) AS group_id, fp, sum(comp_sum) / sum(comp_n) AS c, max(one) AS one, any_value(all_phys) AS all_phys FROM o GROUP BY ALL) SELECT group_id, round(sum(one * c * all_phys) * 8, 2) AS bytes FROM x GROUP BY 1")
def attributed_first_group(spark, sf):
    vs, ss = _stamped(spark, sf)
    g = sketch.merge(vs, vs.select(F.split_part("volume", F.lit("/"), F.lit(2)).alias("group_id"), "volume"))
    return estimate.attributed(g, ss, 8.0, ["group_id"], "first").select("group_id", F.col("attributed").alias("bytes"))


@query("slices_taken_away", f"WITH {writes('doc_blocks')} SELECT volume, fp, count(*)::BIGINT AS refs, sum(comp_bytes)::BIGINT AS comp_sum FROM w WHERE {kept(3)} AND slice_id >= 4 GROUP BY ALL")
def slices_taken_away(spark, sf):
    """Sketches of all slices, less those of the first four: what the others hold."""
    raw = sketch.by_slice(log(spark, sf, "doc_blocks"), 3)
    return sketch.add(sketch.volume_sketches(raw), sketch.volume_sketches(raw.where("slice_id < 4")), -1).select("volume", "fp", "refs", "comp_sum")


@query("pointer_reclaimable", base("supplier_rows", 3) + f"SELECT volume, round(sum({GONE}) * 8)::BIGINT AS bytes FROM b GROUP BY volume")
def pointer_reclaimable(spark, sf):
    """Entries that point into a dictionary of hashes: the join is on the number in place of the hash."""
    vs, ss = pair(spark, sf, "supplier_rows", 3)
    entries, dictionary = sketch.dictionary_encode(vs, ss)
    numbered = ss.join(dictionary, ["system_id", "fp"]).drop("fp").withColumnRenamed("fp_id", "fp")
    return estimate.reclaimable(entries.withColumnRenamed("fp_id", "fp"), numbered, 8.0, ["volume"]).select("volume", "bytes")


_MERGED = f"WITH {writes('supplier_rows')}, {volumes(3)}, {grouped(NATIONS)} SELECT group_id, system_id, fp, refs, phys, comp_sum, comp_n, chunk_bytes FROM g"


@query("merge_sorted", _MERGED)
def merge_sorted(spark, sf):
    return sketch.merge_sorted(pair(spark, sf, "supplier_rows", 3)[0], fixtures.supplier_nations(spark, sf))


@query("merge_by_volume", _MERGED)
def merge_by_volume(spark, sf):
    return baselines.merge_by_volume(pair(spark, sf, "supplier_rows", 3)[0], fixtures.supplier_nations(spark, sf)).drop("n_volumes", "first_volume")


_HASHES = {"md5": "md5(c)", "sha1": "sha1(c)", "sha256": "sha256(c)", "salted": "md5('s1' || c)"}


@query("hash_choice", "WITH p AS (" + _cut("documents", "doc_id", "text", 128) + ") " + " UNION ALL ".join(f"SELECT '{n}' AS hash, count(DISTINCT {h})::BIGINT AS hashes, count(DISTINCT {h}) FILTER (WHERE {kept(4, h)})::BIGINT AS kept FROM p" for n, h in _HASHES.items()))
def hash_choice(spark, sf):
    """Equal chunks are equal under any hash; which are kept depends on it, and on a salt."""
    from functools import reduce

    from dedupcap.functions import chunking

    pieces = chunking.fixed_blocks(table(spark, sf, "documents").select("doc_id", "text"), "text", 128)
    fp = {"md5": fp_of("content"), "sha1": fp_of("content", "sha1"), "sha256": fp_of("content", "sha256"), "salted": fp_of("content", salt="s1")}
    each = (pieces.agg(F.count_distinct(h).alias("hashes"), F.count_distinct(F.when(keep(h, 4), h)).alias("kept")).select(F.lit(n).alias("hash"), "hashes", "kept") for n, h in fp.items())
    return reduce(lambda a, b: a.unionAll(b), each)


@query("short_hash", "WITH " + writes("doc_blocks") + f" SELECT substr(fp, 2, 16) AS hash, count(*)::BIGINT AS refs FROM w WHERE {kept(5)} GROUP BY 1")
def short_hash(spark, sf):
    """The eight bytes that an element keeps tell chunks apart as the whole hash does."""
    return log(spark, sf, "doc_blocks").where(keep("fp", 5)).groupBy(short_fp("fp", 5).alias("hash")).agg(F.count("*").alias("refs"))


@query("anti_correlated", base("doc_blocks", 2) + """, n AS (SELECT volume, count(*) AS n FROM vs GROUP BY volume), h AS (SELECT count(*) AS h FROM ss), p AS (SELECT a.volume AS a, b.volume AS b, count(*)::BIGINT AS shared FROM vs a JOIN vs b ON a.fp = b.fp AND a.volume < b.volume GROUP BY ALL)
SELECT x.volume AS a, y.volume AS b, coalesce(shared, 0) AS shared, round(x.n * y.n / h, 4) AS expected, round(coalesce(shared, 0) * h / (x.n * y.n), 4) AS lift
FROM n x JOIN n y ON x.volume < y.volume CROSS JOIN h LEFT JOIN p ON p.a = x.volume AND p.b = y.volume WHERE x.n * y.n >= 2.0 * h AND coalesce(shared, 0) * h < x.n * y.n""")  # fmt: skip
def anti_correlated(spark, sf):
    return insights.anti_correlated(pair(spark, sf, "doc_blocks", 2)[0], 2.0).drop("system_id")


_SETS = "SELECT split_part(volume, '/', 1) AS group_id, volume FROM vs"


@query("delete_sets", f"WITH {writes('doc_blocks')}, {volumes(2)}, {system()}, {grouped(_SETS)}, {beside('g')}, pr AS (SELECT group_id, round(sum({GONE}) * 4)::BIGINT AS predicted FROM b GROUP BY 1),"
       " x AS (SELECT split_part(volume, '/', 1) AS group_id, fp, max(comp_bytes) AS z FROM w GROUP BY ALL), o AS (SELECT fp, count(*) AS m FROM x GROUP BY fp) SELECT group_id, coalesce(any_value(predicted), 0)::BIGINT AS predicted, sum(CASE WHEN m = 1 THEN z ELSE 0 END)::BIGINT AS freed FROM x JOIN o USING (fp) LEFT JOIN pr USING (group_id) GROUP BY group_id")  # fmt: skip
def delete_sets(spark, sf):
    """Each source deleted in turn: what was predicted and what that frees in the whole log."""
    w = log(spark, sf, "doc_blocks")
    members = w.select(F.split_part("volume", F.lit("/"), F.lit(1)).alias("group_id"), "volume").distinct()
    return evaluate.delete_each(w, members, 2)


@query("random_groups", base("supplier_rows", 3) + f", n AS (SELECT DISTINCT volume FROM vs), d AS (SELECT 'g12_' || i AS group_id, volume FROM n, unnest(range(20)) AS t(i)), r AS (SELECT *, row_number() OVER (PARTITION BY group_id ORDER BY md5('draw/' || group_id || '/' || volume)) AS k FROM d),"
       f" gg AS (SELECT group_id, fp, sum(refs) AS refs, max(all_refs) AS all_refs, max(all_phys) AS all_phys, sum(comp_sum) / sum(comp_n) AS c FROM b JOIN r USING (volume) WHERE k <= 12 GROUP BY group_id, fp) SELECT group_id, round(sum({GONE}) * 8)::BIGINT AS bytes, sum((refs = all_refs)::INT)::BIGINT AS n_hashes FROM gg GROUP BY group_id")  # fmt: skip
def random_groups(spark, sf):
    vs, ss = pair(spark, sf, "supplier_rows", 3)
    return estimate.reclaimable(sketch.merge(vs, group.random_groups(vs, 12, 20, "draw")), ss, 8.0, ["group_id"])


_NIBBLE = "((('0x' || substr(fp, 1, 15))::UBIGINT >> 55) & 15)::INT"


@query("progressive_answer", base("supplier_rows", 1) + " UNION ALL ".join(f"SELECT system_id, volume, round(sum({GONE}) * {32 // j})::BIGINT AS bytes, sum((refs = all_refs)::INT)::BIGINT AS n_hashes, {j} AS parts FROM b WHERE {_NIBBLE} < {j} GROUP BY ALL" for j in (1, 2, 4, 8, 16)))
def progressive_answer(spark, sf):
    w = log(spark, sf, "supplier_rows")
    out = None
    for j, answer in service.Session(*sketch.sketches(w, 1), sketch.volume_meta(w), 1).progressive():
        one = answer.withColumn("parts", F.lit(j))
        out = one if out is None else out.unionByName(one)
    return out


@query("udtf_chunks", "SELECT item_id, i::INT AS position, c AS content FROM (" + _cut("benchmark", "item_id", "text", 128) + ")")
def udtf_chunks(spark, sf):
    spark.udtf.register("explode_chunks", service.explode_chunks)
    table(spark, sf, "benchmark").createOrReplaceTempView("bench_items")
    return spark.sql("SELECT b.item_id, c.position, c.content FROM bench_items b, LATERAL explode_chunks(b.text, 128) c")


@query("sql_reclaimable", base("doc_blocks", 3) + f"SELECT system_id, volume, round(sum({GONE}) * 8)::BIGINT AS bytes FROM b GROUP BY ALL")
def sql_reclaimable(spark, sf):
    """The report of a SQL user, over the session's views."""
    w = log(spark, sf, "doc_blocks")
    service.Session(*sketch.sketches(w, 3), sketch.volume_meta(w), 3).register()
    return spark.sql(service.sql_text("reclaimable", 3)).withColumn("bytes", F.round("bytes").cast("long"))


_ASKED = (2.0e5, 1.0e6, 3.0e7)
_SHARE = f"(ln({bounds.DELTA!r}) / (e - (1 + e) * ln(1 + e)))"


@query("udtf_interval", "WITH RECURSIVE q AS (SELECT * FROM (VALUES " + ", ".join(f"({x}::DOUBLE)" for x in _ASKED) + f") AS t(bytes)), {inverted('e', 'SELECT bytes / 65536.0 AS n FROM q')}, h(bytes, lo, hi, k) AS (SELECT bytes, 1e-7::DOUBLE, 1.0::DOUBLE, 0 FROM q UNION ALL SELECT bytes, CASE WHEN up THEN e ELSE lo END, CASE WHEN up THEN hi ELSE e END, k + 1 FROM"
       f" (SELECT *, {_SHARE} * (1 - e) * 65536.0 > bytes AS up FROM (SELECT *, (lo + hi) / 2 AS e FROM h WHERE k < {bounds.STEPS}))), u AS (SELECT bytes, hi AS e FROM h WHERE k = {bounds.STEPS})"
       f" SELECT q.bytes, round(q.bytes * greatest(0, 1 - eps), 1) AS lo, round({_SHARE} * 65536.0, 1) AS hi FROM q JOIN e ON n = q.bytes / 65536.0 JOIN u ON u.bytes = q.bytes")  # fmt: skip
def udtf_interval(spark, sf):
    """The range of single numbers, as a table function for SQL users."""
    spark.udtf.register("capacity_interval", service.capacity_interval)
    spark.createDataFrame([(x,) for x in _ASKED], "bytes double").createOrReplaceTempView("asked_bytes")
    return spark.sql(f"SELECT a.bytes, round(c.lo, 1) AS lo, round(c.hi, 1) AS hi FROM asked_bytes a, LATERAL capacity_interval(a.bytes, 8192.0D, 8.0D, {bounds.DELTA!r}D) c")


_SALTS = ("s1", "s2", "s3")


def _salted(salt: str) -> str:
    return LOGS["doc_blocks"].replace("md5(c)", f"md5('{salt}' || c)")


_INSIDE = "SELECT volume, sum(CASE WHEN refs = a THEN z ELSE 0 END) * {f} AS bytes FROM (SELECT volume, fp, count(*) AS refs, max(comp_bytes) AS z, sum(count(*)) OVER (PARTITION BY fp) AS a FROM ({log}) WHERE {keep} GROUP BY volume, fp) GROUP BY volume"


@query("coverage", "WITH RECURSIVE x AS (" + _INSIDE.format(f=1, log=LOGS["doc_blocks"], keep="true") + f"), {inverted('t', 'SELECT bytes / 4096.0 AS n FROM x')} " + " UNION ALL ".join(
    f"SELECT '{s}' AS salt, count(*)::BIGINT AS n, round(avg((abs(round(round((coalesce(y.bytes, 0) - x.bytes) / x.bytes, 4) / eps, 4)) <= 1)::INT), 4) AS inside FROM x JOIN t ON t.n = x.bytes / 4096.0 LEFT JOIN ({_INSIDE.format(f=8, log=_salted(s), keep=kept(3))}) y USING (volume) WHERE x.bytes > 0" for s in _SALTS))
def coverage(spark, sf):
    """Share of volumes whose estimate is inside the guarantee, for independent samples."""
    return evaluate.coverage(lambda salt: log(spark, sf, "doc_blocks", salt=salt), list(_SALTS), 3, 512.0 * 8)


@query("factor_any", "WITH " + writes("doc_blocks") + f" SELECT count(*)::BIGINT AS writes, count(DISTINCT fp)::BIGINT AS hashes FROM w WHERE ('0x' || substr(fp, 1, 15))::UBIGINT < {int(2**60 // 10)}")
def factor_any(spark, sf):
    """One hash in ten."""
    return log(spark, sf, "doc_blocks").where(keep_factor("fp", 10)).agg(F.count("*").alias("writes"), F.count_distinct("fp").alias("hashes"))
