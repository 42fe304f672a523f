"""Write logs made from the given tables: one function a fixture.

All give volume, slice_id, lba (an address that is unique in the volume), fp,
chunk_bytes and comp_bytes; ``in_systems`` adds the system.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from dedupcap.functions import chunking
from dedupcap.functions.compress import distinct_chars_bytes
from dedupcap.functions.fingerprint import fp_of
from dedupcap.sources.tables import table

ROW_BYTES, UNIT_BYTES, SLICES = 8192, 8000, 16
# Units that each synthetic volume holds; a repeat is duplicated data.
UNITS = {"v0": (0, 1, 2), "v1": (2, 3), "v2": (4, 4, 5), "v3": (5, 6, 7), "v4": (8,), "v5": (8,), "v6": (9, 0, 9)}
HOST = r"^[a-z]+://([^/?#]+)"


def _text_log(pieces: DataFrame, volume: Column, key: str, salt: str | None = None) -> DataFrame:
    return pieces.select(
        volume.alias("volume"),
        (F.col(key) % SLICES).cast("int").alias("slice_id"),
        (F.col(key) * 1_000_000 + F.col("position")).alias("lba"),
        fp_of("content", salt=salt).alias("fp"),
        F.octet_length("content").cast("long").alias("chunk_bytes"),
        distinct_chars_bytes("content").alias("comp_bytes"),
    )


def doc_blocks(spark: SparkSession, sf_dir: str, salt: str | None = None) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    return _text_log(chunking.fixed_blocks(docs, "text", 128), F.concat_ws("/", "source", "lang"), "doc_id", salt)


def doc_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "source", "lang")
    return _text_log(chunking.lines(docs, "text"), F.concat_ws("/", "source", "lang"), "doc_id")


def page_tags(spark: SparkSession, sf_dir: str, by: str = "page") -> DataFrame:
    """Volumes by ``page``, ``host`` or ``mod16``."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    name = {"page": F.concat(F.lit("p"), "page_id"), "host": F.regexp_extract("url", HOST, 1), "mod16": F.concat(F.lit("p"), F.col("page_id") % 16)}[by]
    return _text_log(chunking.split_on(pages, "html", "<"), name, "page_id")


def _row_log(rows: DataFrame, spark: SparkSession, sf_dir: str, volume: Column, content: Column) -> DataFrame:
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_size")
    return rows.join(part, "l_partkey").select(
        volume.alias("volume"),
        (F.col("l_orderkey") % SLICES).cast("int").alias("slice_id"),
        (F.col("l_orderkey") * 10 + F.col("l_linenumber")).cast("long").alias("lba"),
        fp_of(content).alias("fp"),
        F.lit(ROW_BYTES).cast("long").alias("chunk_bytes"),
        F.expr(f"({ROW_BYTES} * p_size) div 50").cast("long").alias("comp_bytes"),
    )


def _lineitem(spark: SparkSession, sf_dir: str, *more: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", *more)


def _part_quantity(step: int = 1) -> Column:
    q = F.col("l_quantity").cast("int")
    return F.concat_ws("|", "l_partkey", q if step == 1 else F.floor(q / step) * step)


def supplier_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _row_log(_lineitem(spark, sf_dir, "l_suppkey", "l_quantity"), spark, sf_dir, F.concat(F.lit("s"), "l_suppkey"), _part_quantity())


def month_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _row_log(_lineitem(spark, sf_dir, "l_suppkey", "l_shipdate"), spark, sf_dir, F.date_format("l_shipdate", "yyyy-MM"), F.concat_ws("|", "l_partkey", "l_suppkey"))


def customer_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    rows = _lineitem(spark, sf_dir, "l_quantity").join(orders, "l_orderkey")
    return _row_log(rows, spark, sf_dir, F.concat(F.lit("c"), F.col("o_custkey") % 96), _part_quantity())


def band_rows(spark: SparkSession, sf_dir: str, step: int = 1) -> DataFrame:
    return _row_log(_lineitem(spark, sf_dir, "l_quantity"), spark, sf_dir, F.concat(F.lit("b"), F.col("l_partkey") % 32), _part_quantity(step))


def shared_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _row_log(_lineitem(spark, sf_dir, "l_suppkey"), spark, sf_dir, F.concat(F.lit("s"), "l_suppkey"), F.col("l_partkey").cast("string"))


def unit_catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Synthetic units of ten compression ratios, with answers in closed form."""
    held = [(v, k, u) for v, us in UNITS.items() for k, u in enumerate(us)]
    volumes = spark.createDataFrame(held, "volume string, copy int, unit int")
    parts = table(spark, sf_dir, "part").select("p_partkey", (F.col("p_partkey") % 10).cast("int").alias("unit"))
    rows = parts.join(F.broadcast(volumes), "unit").withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(63))))
    return rows.select(
        "volume",
        (F.col("p_partkey") % SLICES).cast("int").alias("slice_id"),
        ((F.col("copy") * 1_000_000_000 + F.col("p_partkey")) * 64 + F.col("i")).cast("long").alias("lba"),
        fp_of(F.concat_ws("|", "unit", "p_partkey", "i")).alias("fp"),
        F.lit(UNIT_BYTES).cast("long").alias("chunk_bytes"),
        (F.lit(UNIT_BYTES // 10) * (F.col("unit") + 1)).cast("long").alias("comp_bytes"),
    )


def event_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Change log: the address is (user, key); an error event trims its address."""
    return as_changes(table(spark, sf_dir, "events"))


def as_changes(events: DataFrame) -> DataFrame:
    """Events, batch or stream, as changes."""
    content = F.concat(F.floor("value").cast("long").cast("string"), F.col("props"))
    return events.select(
        F.concat(F.lit("u"), F.col("user_id") % 16).alias("volume"),
        (F.col("user_id") % SLICES).cast("int").alias("slice_id"),
        F.concat_ws("/", "user_id", F.get_json_object("props", "$.k")).alias("address"),
        fp_of(content).alias("fp"),
        F.octet_length(content).cast("long").alias("chunk_bytes"),
        distinct_chars_bytes(content).alias("comp_bytes"),
        F.when(F.col("event_type") == "error", "trim").otherwise("write").alias("op"),
        "ts",
        "event_id",
    )


def talk(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.col("text").alias("content"), F.col("turn").alias("position"))
    return _text_log(rows, F.concat(F.lit("t"), F.col("conv_id") % 8), "conv_id")


def vector_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label")
    return _text_log(chunking.vector_blocks(rows, "embedding", 8), F.concat(F.lit("l"), "label"), "vec_id")


def benchmark_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A data set from outside: blocks of the benchmark items."""
    rows = table(spark, sf_dir, "benchmark").select("item_id", "text")
    return _text_log(chunking.fixed_blocks(rows, "text", 128), F.lit("benchmark"), "item_id")


def supplier_nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(group_id, volume): supplier volumes by nation."""
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_name").alias("group_id"))
    return table(spark, sf_dir, "supplier").join(nation, "s_nationkey").select("group_id", F.concat(F.lit("s"), "s_suppkey").alias("volume"))


def replicated(writes: DataFrame, times: int) -> DataFrame:
    """A log ``times`` as long: each volume many times, half of its chunks shared by all of them."""
    copy = writes.withColumn("_c", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    own = F.substring("fp", 32, 1) < "8"
    fp = F.when(own & (F.col("_c") > 0), F.md5(F.concat_ws("/", "fp", "_c"))).otherwise(F.col("fp"))
    return copy.withColumn("volume", F.concat_ws("~", "volume", "_c")).withColumn("fp", fp).drop("_c")


def volume_names(spark: SparkSession, sf_dir: str, fixture: str, **options) -> DataFrame | None:
    """The volumes of a fixture from a narrow scan, without cutting any content; None where only the log tells."""
    if options or fixture not in ("doc_blocks", "supplier_rows", "page_tags"):
        return None
    if fixture == "doc_blocks":
        return table(spark, sf_dir, "documents").where("text != ''").select(F.concat_ws("/", "source", "lang").alias("volume")).distinct()
    if fixture == "page_tags":
        return table(spark, sf_dir, "pages").where("html is not null").select(F.concat(F.lit("p"), "page_id").alias("volume")).distinct()
    rows = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey")), "l_partkey", "left_semi")
    return rows.select(F.concat(F.lit("s"), "l_suppkey").alias("volume")).distinct()


def in_systems(writes: DataFrame, systems: int = 1, names: DataFrame | None = None) -> DataFrame:
    """Adds ``system_id``: volumes dealt out in the order of their name's md5.

    The rank is over the table of volumes, not of writes. ``names`` spares the log a scan.
    """
    if systems == 1:
        return writes.withColumn("system_id", F.lit("s0"))
    names = writes.select("volume").distinct() if names is None else names
    place = (F.row_number().over(Window.orderBy(F.md5("volume"), "volume")) - 1) % systems
    return writes.join(names.withColumn("system_id", F.concat(F.lit("s"), place)), "volume")
