"""Sources and sinks: what is written is read back and compared."""

from __future__ import annotations

from pyspark.sql import functions as F

from dedupcap.catalogue.registry import GONE, base, kept, log, pair, query, writes
from dedupcap.catalogue.stream_queries import _folder
from dedupcap.operators import estimate, sketch
from dedupcap.sources import export, packed, packed_source

_REPORT = base("doc_blocks", 3) + f"SELECT volume, round(sum({GONE}) * 8)::BIGINT AS bytes, sum((refs = all_refs)::INT)::BIGINT AS n_hashes FROM b GROUP BY volume"


def _round_trip(kind):
    @query(f"src_{kind}", _REPORT)
    def trip(spark, sf):
        """A report, saved and loaded."""
        vs, ss = pair(spark, sf, "doc_blocks", 3)
        report, path = estimate.reclaimable(vs, ss, 8.0, ["volume"]), f"{_folder(spark)}/report"
        export.save(report, path, kind)
        return export.load(spark, path, kind, report.schema)


for _kind in export.FORMATS:
    _round_trip(_kind)

_FIELDS = base("supplier_rows", 3, 4) + "SELECT system_id, volume, substr(fp, 1, 16) AS hash, round(round(least(comp_sum / comp_n / chunk_bytes, 1) * 255) / 255, 4) AS ratio, refs, phys FROM vs"


def _fields(elements, owners):
    return packed.decode(elements, owners).select("system_id", "volume", "hash", F.round("ratio", 4).alias("ratio"), "refs", "phys")


@query("packed_codec", _FIELDS)
def packed_codec(spark, sf):
    vs = pair(spark, sf, "supplier_rows", 3, 4)[0]
    owners = packed.owner_numbers(vs)
    return _fields(packed.encode(vs, owners, 3), owners)


@query("src_packed", _FIELDS)
def src_packed(spark, sf):
    """Packed elements, saved as blocks and loaded."""
    vs = pair(spark, sf, "supplier_rows", 3, 4)[0]
    owners, path = packed.owner_numbers(vs), f"{_folder(spark)}/packed"
    packed_source.save(packed.encode(vs, owners, 3), path)
    return _fields(packed_source.load(spark, path), owners)


@query("src_offline_scan", "WITH " + writes("supplier_rows") + f" SELECT volume, slice_id, fp, count(*)::BIGINT AS local_refs FROM w WHERE {kept(4)} GROUP BY ALL")
def src_offline_scan(spark, sf):
    """Collection from a write log at rest: the sample's range predicate reaches the files."""
    path = f"{_folder(spark)}/log"
    log(spark, sf, "supplier_rows").write.parquet(path)
    return sketch.by_slice(spark.read.parquet(path), 4).select("volume", "slice_id", "fp", "local_refs")


@query("src_bucketed", _REPORT)
def src_bucketed(spark, sf):
    """Frozen sketches: joined on the hash where they lie."""
    vs, ss = pair(spark, sf, "doc_blocks", 3)
    frozen = sketch.freeze(vs, "frozen_volume_sketch"), sketch.freeze(ss, "frozen_system_sketch")
    return estimate.reclaimable(*frozen, 8.0, ["volume"])
