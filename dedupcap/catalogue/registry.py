"""Registration, and the shared parts of queries and of their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from dedupcap.functions.fingerprint import threshold
from dedupcap.operators import sketch
from dedupcap.sources import fixtures

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return put


def log(spark: SparkSession, sf_dir: str, fixture: str, systems: int = 1, **options) -> DataFrame:
    names = fixtures.volume_names(spark, sf_dir, fixture, **options) if systems > 1 else None
    return fixtures.in_systems(getattr(fixtures, fixture)(spark, sf_dir, **options), systems, names)


def pair(spark: SparkSession, sf_dir: str, fixture: str, k: int, systems: int = 1, cap: int | None = None, **options) -> tuple[DataFrame, DataFrame]:
    return sketch.sketches(log(spark, sf_dir, fixture, systems, **options), k, cap)


def _text(pieces: str, volume: str, key: str) -> str:
    return f"""SELECT {volume} AS volume, ({key} % 16)::INT AS slice_id, ({key} * 1000000 + i)::BIGINT AS lba, md5(c) AS fp,
  strlen(c)::BIGINT AS chunk_bytes, least(strlen(c), 4 * len(list_distinct(string_split(c, ''))))::BIGINT AS comp_bytes FROM ({pieces})"""


def _cut(table: str, columns: str, col: str, size: int) -> str:
    return f"SELECT {columns}, i, substr({col}, i * {size} + 1, {size}) AS c FROM {table}, unnest(range(0, ceil(length({col}) / {size}.0)::BIGINT)) AS t(i)"


def _split(table: str, columns: str, col: str, mark: str) -> str:
    return f"SELECT {columns}, i - 1 AS i, string_split({col}, {mark})[i] AS c FROM {table}, unnest(range(1, len(string_split({col}, {mark})) + 1)) AS t(i)"


def _rows(volume: str, content: str, more: str = "") -> str:
    return f"""SELECT {volume} AS volume, (l_orderkey % 16)::INT AS slice_id, (l_orderkey * 10 + l_linenumber)::BIGINT AS lba, md5({content}) AS fp,
  8192::BIGINT AS chunk_bytes, ((8192 * p_size) // 50)::BIGINT AS comp_bytes FROM lineitem JOIN part ON l_partkey = p_partkey {more}"""


_QUANTITY = "l_partkey || '|' || l_quantity::INT"
LOGS = {
    "doc_blocks": _text(_cut("documents", "doc_id, source, lang", "text", 128), "source || '/' || lang", "doc_id"),
    "doc_lines": _text(_split("documents", "doc_id, source, lang", "text", "chr(10)"), "source || '/' || lang", "doc_id"),
    "page_tags": _text(_split("pages", "page_id", "html", "'<'"), "'p' || page_id", "page_id"),
    "page_tags16": _text(_split("pages", "page_id", "html", "'<'"), "'p' || (page_id % 16)", "page_id"),
    "supplier_rows": _rows("'s' || l_suppkey", _QUANTITY),
    "month_rows": _rows("strftime(l_shipdate, '%Y-%m')", "l_partkey || '|' || l_suppkey"),
    "customer_rows": _rows("'c' || (o_custkey % 96)", _QUANTITY, "JOIN orders ON l_orderkey = o_orderkey"),
    "band_rows": _rows("'b' || (l_partkey % 32)", _QUANTITY),
    "band_rows5": _rows("'b' || (l_partkey % 32)", "l_partkey || '|' || (l_quantity::INT // 5) * 5"),
    "shared_parts": _rows("'s' || l_suppkey", "l_partkey::VARCHAR"),
    "talk": _text("SELECT conv_id, turn AS i, text AS c FROM conversations", "'t' || (conv_id % 8)", "conv_id"),
    "vector_blocks": _text(
        "SELECT vec_id, label, i, array_to_string(list_transform(embedding[i * 8 + 1:i * 8 + 8], lambda x: printf('%.6f', x::DOUBLE)), ',') AS c FROM embeddings, unnest(range(0, ceil(len(embedding) / 8.0)::BIGINT)) AS t(i)",
        "'l' || label",
        "vec_id",
    ),
    "benchmark_blocks": _text(_cut("benchmark", "item_id", "text", 128), "'benchmark'", "item_id"),
    "unit_catalog": """SELECT volume, (p_partkey % 16)::INT AS slice_id, ((copy * 1000000000 + p_partkey) * 64 + i)::BIGINT AS lba,
  md5(unit || '|' || p_partkey || '|' || i) AS fp, 8000::BIGINT AS chunk_bytes, (800 * (unit + 1))::BIGINT AS comp_bytes
  FROM (SELECT p_partkey, (p_partkey % 10)::INT AS unit FROM part) JOIN (VALUES """
    + ", ".join(f"('{v}', {k}, {u})" for v, us in fixtures.UNITS.items() for k, u in enumerate(us))
    + ") AS h(volume, copy, unit) USING (unit), unnest(range(0, 64)) AS t(i)",
}
CHANGES = """SELECT 'u' || (user_id % 16) AS volume, (user_id % 16)::INT AS slice_id, user_id || '/' || json_extract_string(props, '$.k') AS address,
  md5(c) AS fp, strlen(c)::BIGINT AS chunk_bytes, CASE WHEN event_type = 'error' THEN 'trim' ELSE 'write' END AS op, ts, event_id
  FROM (SELECT *, floor(value)::BIGINT || props AS c FROM events)"""


def kept(k: int, col: str = "fp") -> str:
    return f"{col} < '{threshold(k)}'" if k else "true"


def writes(fixture: str, systems: int = 1, name: str = "w") -> str:
    """CTEs up to the write log with systems."""
    if systems == 1:
        return f"{name} AS (SELECT *, 's0' AS system_id FROM ({LOGS[fixture]}))"
    return f"""{name}0 AS ({LOGS[fixture]}),
{name}s AS (SELECT volume, 's' || ((row_number() OVER (ORDER BY md5(volume), volume) - 1) % {systems}) AS system_id FROM (SELECT DISTINCT volume FROM {name}0)),
{name} AS (SELECT {name}0.*, system_id FROM {name}0 JOIN {name}s USING (volume))"""


def volumes(k: int, cap: int | None = None, source: str = "w", name: str = "vs", condition: str | None = None) -> str:
    """CTEs of the volume sketches."""
    order = "PARTITION BY system_id, fp ORDER BY volume"
    upto = f"sum(refs) OVER ({order} ROWS UNBOUNDED PRECEDING)"
    phys = f"(row_number() OVER ({order}) = 1)::BIGINT" if cap is None else f"(ceil({upto} / {cap}.0) - ceil(({upto} - refs) / {cap}.0))::BIGINT"
    return f"""{name}0 AS (SELECT system_id, volume, fp, count(*)::BIGINT AS refs, sum(comp_bytes)::BIGINT AS comp_sum, count(*)::BIGINT AS comp_n, max(chunk_bytes) AS chunk_bytes
  FROM {source} WHERE {condition or kept(k)} GROUP BY ALL),
{name} AS (SELECT *, {phys} AS phys FROM {name}0)"""


def system(source: str = "vs", name: str = "ss") -> str:
    return f"""{name} AS (SELECT system_id, fp, sum(refs)::BIGINT AS refs, sum(phys)::BIGINT AS phys, sum(comp_sum)::BIGINT AS comp_sum, sum(comp_n)::BIGINT AS comp_n,
  max(chunk_bytes) AS chunk_bytes, count(*)::BIGINT AS n_volumes FROM {source} GROUP BY system_id, fp)"""


def beside(source: str = "vs", full: str = "ss", name: str = "b") -> str:
    """Entries with the system's counts and the chunk's compressed size c."""
    return f"{name} AS (SELECT v.*, v.comp_sum / v.comp_n AS c, s.refs AS all_refs, s.phys AS all_phys, s.n_volumes AS all_volumes FROM {source} v JOIN {full} s ON v.system_id = s.system_id AND v.fp = s.fp)"


def grouped(members: str, source: str = "vs", name: str = "g") -> str:
    """Group sketches; ``members`` is a query of (group_id, volume)."""
    return f"""m AS (SELECT DISTINCT group_id, volume FROM ({members})),
{name} AS (SELECT group_id, system_id, fp, sum(refs)::BIGINT AS refs, sum(phys)::BIGINT AS phys, sum(comp_sum)::BIGINT AS comp_sum, sum(comp_n)::BIGINT AS comp_n, max(chunk_bytes) AS chunk_bytes
  FROM {source} JOIN m USING (volume) GROUP BY group_id, system_id, fp)"""


def base(fixture: str, k: int, systems: int = 1, cap: int | None = None) -> str:
    """WITH clause: write log w, volume sketches vs, system sketch ss and entries b."""
    return "WITH " + ",\n".join([writes(fixture, systems), volumes(k, cap), system(), beside()]) + "\n"


GONE = "CASE WHEN refs = all_refs THEN c * all_phys ELSE 0 END"
NATIONS = "SELECT n_name AS group_id, 's' || s_suppkey AS volume FROM supplier JOIN nation ON s_nationkey = n_nationkey"
LANGS = "SELECT split_part(volume, '/', 2) AS group_id, volume FROM vs"
