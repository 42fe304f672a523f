"""Insights, roll-ups, set operations and reports."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from dedupcap.catalogue.registry import GONE, base, beside, grouped, log, pair, query, system, volumes, writes
from dedupcap.operators import baselines, estimate, insights, sketch

_P = "p AS (SELECT a.volume AS a, b.volume AS b, count(*)::BIGINT AS shared FROM vs a JOIN vs b ON a.fp = b.fp AND a.volume < b.volume GROUP BY ALL), n AS (SELECT volume, count(*) AS n FROM vs GROUP BY volume), h AS (SELECT count(*) AS h FROM ss)"


@query("volume_overlap", base("doc_blocks", 2) + f", {_P} SELECT p.a, p.b, shared, round(shared / (x.n + y.n - shared), 4) AS jaccard, round(shared / least(x.n, y.n), 4) AS containment, round(shared * h / (x.n * y.n), 4) AS lift FROM p JOIN n x ON x.volume = p.a JOIN n y ON y.volume = p.b, h")
def volume_overlap(spark, sf):
    return insights.overlap(pair(spark, sf, "doc_blocks", 2)[0]).drop("system_id")


@query("explain_volume", base("doc_blocks", 2) + ", o AS (SELECT volume AS partner, count(*)::BIGINT AS shared FROM vs WHERE volume <> 'src0/en' AND fp IN (SELECT fp FROM vs WHERE volume = 'src0/en') GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10) SELECT partner, shared, row_number() OVER (ORDER BY shared DESC, partner)::INT AS rank FROM o")
def explain_volume(spark, sf):
    return insights.explain_volume(pair(spark, sf, "doc_blocks", 2)[0], "src0/en")


@query("ref_histogram", base("supplier_rows", 3) + ", h AS (SELECT refs, count(*)::BIGINT AS hashes FROM ss GROUP BY refs) SELECT refs, hashes, round(sum(hashes) OVER (ORDER BY refs ROWS UNBOUNDED PRECEDING) / sum(hashes) OVER (), 4) AS share FROM h")
def ref_histogram(spark, sf):
    return insights.ref_histogram(pair(spark, sf, "supplier_rows", 3)[1])


@query("ref_vs_compression", base("supplier_rows", 3) + "SELECT refs, count(*)::BIGINT AS hashes, round(avg(comp_sum / comp_n / chunk_bytes), 4) AS ratio FROM ss GROUP BY refs")
def ref_vs_compression(spark, sf):
    return insights.ref_vs_compression(pair(spark, sf, "supplier_rows", 3)[1])


@query("ref_vs_compression_text", base("doc_lines", 2) + "SELECT refs, count(*)::BIGINT AS hashes, round(avg(CASE WHEN chunk_bytes > 0 THEN comp_sum / comp_n / chunk_bytes END), 4) AS ratio FROM ss WHERE chunk_bytes > 0 GROUP BY refs")
def ref_vs_compression_text(spark, sf):
    return insights.ref_vs_compression(pair(spark, sf, "doc_lines", 2)[1].where("chunk_bytes > 0"))


@query("ref_compression_corr", base("supplier_rows", 3) + "SELECT system_id, round(corr(refs, comp_sum / comp_n / chunk_bytes), 4) AS corr FROM ss GROUP BY system_id")
def ref_compression_corr(spark, sf):
    return insights.ref_compression_corr(pair(spark, sf, "supplier_rows", 3)[1])


_EFF = "SELECT system_id, (count(*) * 8)::BIGINT AS chunks, (sum(refs) * 8)::BIGINT AS references_, round(sum(comp_sum / comp_n) * 8)::BIGINT AS physical_bytes, (sum(chunk_bytes * refs) * 8)::BIGINT AS logical_bytes, round(sum(refs) / count(*), 4) AS mean_refs FROM ss GROUP BY system_id"


@query("effectiveness", base("supplier_rows", 3, 4) + _EFF)
def effectiveness(spark, sf):
    return insights.effectiveness(pair(spark, sf, "supplier_rows", 3, 4)[1], 8.0).withColumnRenamed("references", "references_")


@query("callhome_json", base("supplier_rows", 3, 4) + f", e AS ({_EFF}), f AS (SELECT system_id, round(avg((refs <= 4)::INT), 4) AS share FROM ss GROUP BY system_id) SELECT system_id, chunks, share AS share_1_to_4 FROM e JOIN f USING (system_id)")
def callhome_json(spark, sf):
    """The record, read back field by field."""
    r = insights.summary(pair(spark, sf, "supplier_rows", 3, 4)[1], 8.0)
    return r.select("system_id", F.get_json_object("record", "$.chunks").cast("long").alias("chunks"), F.get_json_object("record", "$.share_1_to_4").cast("double").alias("share_1_to_4"))


def _gap(key, fixture, k, **options):
    name = fixture + ("5" if options else "")

    @query(key, base(name, k) + f", z AS (SELECT volume, round(sum({GONE}) * {2**k})::BIGINT AS reclaimable, round(sum(CASE WHEN all_refs = 1 THEN c ELSE 0 END) * {2**k})::BIGINT AS unique_bytes FROM b GROUP BY volume)"
           " SELECT volume, reclaimable, unique_bytes, round((reclaimable - unique_bytes) / reclaimable, 4) AS gap FROM z WHERE reclaimable > 0")  # fmt: skip
    def gap(spark, sf):
        vs, ss = pair(spark, sf, fixture, k, **options)
        return insights.unique_gap(estimate.reclaimable(vs, ss, 2.0**k, ["volume"]), baselines.unique_bytes(vs, ss, 2.0**k))


_gap("unique_gap", "band_rows", 3)
_gap("unique_gap_steps", "band_rows", 3, step=5)
_gap("unique_gap_text", "doc_lines", 0)

_LEVELS = {"rollup": ["source || '/' || lang", "source || '/*'", "'*/*'"], "cube": ["source || '/' || lang", "source || '/*'", "'*/' || lang", "'*/*'"]}


def _capacity(kind):
    names = "SELECT volume, split_part(volume, '/', 1) AS source, split_part(volume, '/', 2) AS lang FROM vs"
    members = " UNION ALL ".join(f"SELECT {x} AS group_id, volume FROM ({names})" for x in _LEVELS[kind])
    sql = f"WITH {writes('doc_blocks')}, {volumes(3)}, {system()}, {grouped(members)}, {beside('g')} SELECT group_id AS level, round(sum({GONE}) * 8)::BIGINT AS reclaimable, round(sum(refs / all_refs * c * all_phys) * 8, 2) AS attributed FROM b GROUP BY group_id"

    @query(f"capacity_{kind}", sql)
    def capacity(spark, sf):
        """Reclaimable is not additive, so every level is a group of its own and is evaluated again."""
        vs, ss = pair(spark, sf, "doc_blocks", 3)
        source, lang = F.split_part("volume", F.lit("/"), F.lit(1)), F.split_part("volume", F.lit("/"), F.lit(2))
        at = [F.col("volume"), F.concat(source, F.lit("/*")), F.lit("*/*")] + ([F.concat(F.lit("*/"), lang)] if kind == "cube" else [])
        g = sketch.merge(vs, vs.select("volume").distinct().select(F.explode(F.array(*at)).alias("group_id"), "volume"))
        freed = estimate.reclaimable(g, ss, 8.0, ["group_id"]).select("group_id", F.col("bytes").alias("reclaimable"))
        return freed.join(estimate.attributed(g, ss, 8.0, ["group_id"]).select("group_id", "attributed"), "group_id").withColumnRenamed("group_id", "level")


_capacity("rollup")
_capacity("cube")


@query("attributed_rollup", base("doc_blocks", 3) + "SELECT coalesce(split_part(volume, '/', 1), '*') AS source, coalesce(split_part(volume, '/', 2), '*') AS lang, round(sum(refs / all_refs * c * all_phys) * 8, 2) AS attributed FROM b GROUP BY ROLLUP(split_part(volume, '/', 1), split_part(volume, '/', 2))")
def attributed_rollup(spark, sf):
    """Attributed space is additive, so a plain roll-up is right."""
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    b = estimate.against_system(vs, ss).select(
        F.split_part("volume", F.lit("/"), F.lit(1)).alias("s"), F.split_part("volume", F.lit("/"), F.lit(2)).alias("l"), (F.col("refs") / F.col("all_refs") * F.col("comp_sum") / F.col("comp_n") * F.col("all_phys")).alias("x")
    )
    return b.rollup("s", "l").agg(F.round(F.sum("x") * 8, 2).alias("attributed")).select(F.coalesce("s", F.lit("*")).alias("source"), F.coalesce("l", F.lit("*")).alias("lang"), "attributed")


_Z = f", z AS (SELECT volume, round(sum({GONE}) * 8)::BIGINT AS bytes FROM b GROUP BY volume)"


@query("top_reclaimable", base("doc_blocks", 3) + _Z + " SELECT row_number() OVER (ORDER BY bytes DESC, volume)::INT AS rank, volume, bytes FROM z QUALIFY rank <= 10")
def top_reclaimable(spark, sf):
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    top = estimate.reclaimable(vs, ss, 8.0, ["volume"]).orderBy(F.desc("bytes"), "volume").limit(10)
    return top.select(F.row_number().over(Window.orderBy(F.desc("bytes"), "volume")).alias("rank"), "volume", "bytes")


@query("cumulative_freed", base("doc_blocks", 3) + _Z + " SELECT volume, bytes, (sum(bytes) OVER (ORDER BY bytes DESC, volume ROWS UNBOUNDED PRECEDING))::BIGINT AS running, ntile(4) OVER (ORDER BY bytes DESC, volume)::INT AS quarter FROM z")
def cumulative_freed(spark, sf):
    """Windows over one row a volume."""
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    order = Window.orderBy(F.desc("bytes"), "volume")
    z = estimate.reclaimable(vs, ss, 8.0, ["volume"]).select("volume", "bytes")
    return z.withColumn("running", F.sum("bytes").over(order.rowsBetween(Window.unboundedPreceding, 0))).withColumn("quarter", F.ntile(4).over(order))


_TWO = "FROM vs WHERE volume = '{}'"
_PAIR = ("src0/en", "src14/en")
_A, _B = (_TWO.format(v) for v in _PAIR)


def _sides(spark, sf):
    vs = pair(spark, sf, "doc_blocks", 1)[0]
    return [vs.where(F.col("volume") == v) for v in _PAIR]


@query("shared_hashes", base("doc_blocks", 1) + f"SELECT fp, refs {_A} AND fp IN (SELECT fp {_B})")
def shared_hashes(spark, sf):
    a, b = _sides(spark, sf)
    return a.join(b, "fp", "left_semi").select("fp", "refs")


@query("hash_intersect", base("doc_blocks", 1) + f"SELECT fp {_A} INTERSECT SELECT fp {_B}")
def hash_intersect(spark, sf):
    a, b = _sides(spark, sf)
    return a.select("fp").intersect(b.select("fp"))


@query("hash_except", base("doc_blocks", 1) + f"SELECT fp {_A} EXCEPT SELECT fp {_B}")
def hash_except(spark, sf):
    a, b = _sides(spark, sf)
    return a.select("fp").subtract(b.select("fp"))


@query("sketch_diff", base("doc_blocks", 1) + f"SELECT coalesce(x.fp, y.fp) AS fp, coalesce(x.refs, 0) AS left_refs, coalesce(y.refs, 0) AS right_refs FROM (SELECT fp, refs {_A}) x FULL JOIN (SELECT fp, refs {_B}) y ON x.fp = y.fp")
def sketch_diff(spark, sf):
    a, b = _sides(spark, sf)
    x, y = a.select("fp", F.col("refs").alias("l")), b.select("fp", F.col("refs").alias("r"))
    zero = F.lit(0).cast("long")
    return x.join(y, "fp", "full").select("fp", F.coalesce("l", zero).alias("left_refs"), F.coalesce("r", zero).alias("right_refs"))


@query("monthly_space", base("month_rows", 3) + "SELECT volume AS month, round(sum(c) * 8)::BIGINT AS bytes FROM b GROUP BY volume")
def monthly_space(spark, sf):
    return estimate.standalone_space(pair(spark, sf, "month_rows", 3)[0], 8.0, ["volume"]).withColumnRenamed("volume", "month")


@query("customer_target", base("customer_rows", 3) + f"SELECT volume, round(sum({GONE}) * 8)::BIGINT AS bytes FROM b GROUP BY volume")
def customer_target(spark, sf):
    vs, ss = pair(spark, sf, "customer_rows", 3)
    return estimate.reclaimable(vs, ss, 8.0, ["volume"]).select("volume", "bytes")


@query("refs_map", base("doc_blocks", 5) + "SELECT fp, string_agg(volume, ',' ORDER BY volume) AS volumes, string_agg(refs::VARCHAR, ',' ORDER BY volume) AS refs FROM vs GROUP BY fp")
def refs_map(spark, sf):
    """References by volume of each hash, through a map."""
    vs = pair(spark, sf, "doc_blocks", 5)[0]
    m = vs.groupBy("fp").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("volume", "refs")))).alias("m"))
    return m.select("fp", F.concat_ws(",", F.map_keys("m")).alias("volumes"), F.concat_ws(",", F.transform(F.map_values("m"), lambda r: r.cast("string"))).alias("refs"))


@query("filter_volume_like", "WITH " + writes("doc_blocks") + " SELECT volume, count(*)::BIGINT AS writes FROM w WHERE volume LIKE 'src1%' AND volume NOT IN ('src1/en') AND slice_id BETWEEN 2 AND 9 GROUP BY volume")
def filter_volume_like(spark, sf):
    w = log(spark, sf, "doc_blocks").where(F.col("volume").like("src1%") & ~F.col("volume").isin("src1/en") & F.col("slice_id").between(2, 9))
    return w.groupBy("volume").agg(F.count("*").alias("writes"))
