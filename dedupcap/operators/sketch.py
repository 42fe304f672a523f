"""Collection, ingest and merging of capacity sketches.

Sketches are clustered by fingerprint, which is random, so no volume, however large,
makes a task large. Before any shuffle the sample drops all but one in ``2**k`` writes
and partial aggregates fold repeated chunks.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from dedupcap.functions.fingerprint import keep, keep_factor, part16

KEYS = ["system_id", "volume", "fp"]


def by_slice(writes: DataFrame, k: int, factor: float | None = None, stamp: str | None = None) -> DataFrame:
    """Raw sketch: local counts of each slice's kept chunks. ``factor`` samples by any number.

    ``stamp`` names a column that grows with the time of writing; its least value is kept as ``first_at``.
    """
    kept = writes.where(keep("fp", k) if factor is None else keep_factor("fp", factor))
    return kept.groupBy("system_id", "volume", "slice_id", "fp").agg(
        F.count("*").alias("local_refs"),
        F.sum("comp_bytes").alias("comp_sum"),
        F.count("comp_bytes").alias("comp_n"),
        F.max("chunk_bytes").alias("chunk_bytes"),
        *([F.min(stamp).alias("first_at")] if stamp else []),
    )


def slice_first(raw: DataFrame) -> DataFrame:
    """Raw sketch with local_phys: each slice stores its own first copy (missed deduplication)."""
    first = Window.partitionBy("system_id", "slice_id", "fp").orderBy("volume")
    return raw.withColumn("local_phys", (F.row_number().over(first) == 1).cast("long"))


def volume_sketches(raw: DataFrame, cap: int | None = None) -> DataFrame:
    """Volume sketches from raw ones.

    Physical copies: those the slices report (``local_phys``), else one copy of a chunk
    a system, held by its first volume, or with ``cap`` a new copy each ``cap``
    references in volume order. The window sees one row a volume and chunk.
    """
    own, stamped = "local_phys" in raw.columns, ["first_at"] if "first_at" in raw.columns else []
    sums = [F.sum("local_refs").alias("refs"), F.sum("comp_sum").alias("comp_sum"), F.sum("comp_n").alias("comp_n"), F.max("chunk_bytes").alias("chunk_bytes")]
    vs = raw.groupBy(*KEYS).agg(*sums, *([F.sum("local_phys").alias("phys")] if own else []), *(F.min(c).alias(c) for c in stamped))
    vs = vs if own else with_copies(vs, cap)
    return vs.select(*KEYS, "refs", "phys", "comp_sum", "comp_n", "chunk_bytes", *stamped)


def with_copies(vs: DataFrame, cap: int | None = None) -> DataFrame:
    order = Window.partitionBy("system_id", "fp").orderBy("volume")
    if cap is None:
        return vs.withColumn("phys", (F.row_number().over(order) == 1).cast("long"))
    upto = F.sum("refs").over(order.rowsBetween(Window.unboundedPreceding, 0))
    return vs.withColumn("phys", (F.ceil(upto / cap) - F.ceil((upto - F.col("refs")) / cap)).cast("long"))


def system_sketch(vs: DataFrame) -> DataFrame:
    """All volumes of each system together; ``vs`` has one row a volume and chunk."""
    return _merged(vs, ["system_id", "fp"], *_holders(vs))


def _holders(vs: DataFrame) -> list[Column]:
    """How many volumes hold a chunk, and the first of them: by time of writing if that is kept, else by name."""
    place = F.struct("first_at", "volume") if "first_at" in vs.columns else F.struct("volume")
    return [F.count("*").alias("n_volumes"), F.min(place)["volume"].alias("first_volume")]


def _merged(sk: DataFrame, keys: list[str], *more: Column) -> DataFrame:
    sums = [F.sum(c).alias(c) for c in ("refs", "phys", "comp_sum", "comp_n")]
    return sk.groupBy(*keys).agg(*sums, F.max("chunk_bytes").alias("chunk_bytes"), *more)


def sketches(writes: DataFrame, k: int, cap: int | None = None, factor: float | None = None) -> tuple[DataFrame, DataFrame]:
    """(volume sketches, system sketch) of a write log.

    Slices are not asked for, so writes are folded by volume and chunk at once: one shuffle
    for that, one by chunk, which the window, the system sketch and their join share.
    """
    kept = writes.where(keep("fp", k) if factor is None else keep_factor("fp", factor))
    own = kept.groupBy(*KEYS).agg(F.count("*").alias("refs"), F.sum("comp_bytes").alias("comp_sum"), F.count("comp_bytes").alias("comp_n"), F.max("chunk_bytes").alias("chunk_bytes"))
    vs = with_copies(own, cap).select(*KEYS, "refs", "phys", "comp_sum", "comp_n", "chunk_bytes")
    return vs, system_sketch(vs)


def volume_meta(writes: DataFrame, unhashed: Column | None = None) -> DataFrame:
    """What was written to each volume; needs no sample. ``unhashed`` is a sum of bytes outside chunks."""
    return writes.groupBy("system_id", "volume").agg(
        F.sum("chunk_bytes").alias("written_bytes"), (unhashed if unhashed is not None else F.lit(0).cast("long")).alias("unhashed_bytes"), F.count("*").alias("n_writes")
    )


def merge(vs: DataFrame, members: DataFrame) -> DataFrame:
    """Group sketches: each member counts once. ``members`` has group_id and volume."""
    return _merged(vs.join(members.select("group_id", "volume").distinct(), "volume"), ["group_id", "system_id", "fp"], *_holders(vs))


def merge_sorted(vs: DataFrame, members: DataFrame, parts: int = 16) -> DataFrame:
    """The same by k-way merging sorted runs within hash ranges, one Arrow group a range.

    For comparison with ``merge``: a range is bounded by the sketch's size over ``parts``.
    """
    import pyarrow as pa

    rows = vs.join(members.select("group_id", "volume").distinct(), "volume").withColumn("part", F.pmod(F.xxhash64("fp"), F.lit(parts)))
    schema = "group_id string, system_id string, fp string, refs long, phys long, comp_sum long, comp_n long, chunk_bytes long"

    def fold(t: pa.Table) -> pa.Table:
        from heapq import merge as kway

        runs: dict = {}
        for r in t.select(["group_id", "system_id", "fp", "volume", "refs", "phys", "comp_sum", "comp_n", "chunk_bytes"]).to_pylist():
            runs.setdefault((r["group_id"], r["volume"]), []).append(tuple(r.values()))
        out: list[list] = []
        for r in kway(*(sorted(x) for x in runs.values())):
            if out and out[-1][:3] == list(r[:3]):
                out[-1][3:7] = [a + b for a, b in zip(out[-1][3:7], r[4:8], strict=True)]
                out[-1][7] = max(out[-1][7], r[8])
            else:
                out.append([*r[:3], *r[4:]])
        names = [c.split()[0] for c in schema.split(", ")]
        return pa.table({n: pa.array([o[k] for o in out], pa.string() if k < 3 else pa.int64()) for k, n in enumerate(names)})

    return rows.groupBy("part").applyInArrow(fold, schema)


def coarsen(sk: DataFrame, k: int) -> DataFrame:
    """A coarser sketch from a finer one."""
    return sk.where(keep("fp", k))


def sparsify(sk: DataFrame, k: int, parts: int) -> DataFrame:
    """The first ``parts`` of 16 hash ranges; the factor grows by 16 / parts."""
    return sk.where(part16("fp", k) < parts)


def add(a: DataFrame, b: DataFrame, sign: int = 1) -> DataFrame:
    """Volume sketches with those of ``b`` added, or with sign -1 taken away."""
    columns = [*KEYS, "refs", "phys", "comp_sum", "comp_n", "chunk_bytes"]
    signed = b.select(*KEYS, *[(F.col(c) * sign).alias(c) for c in ("refs", "phys", "comp_sum", "comp_n")], "chunk_bytes")
    return _merged(a.select(*columns).unionByName(signed), KEYS).where("refs > 0")


def dictionary_encode(vs: DataFrame, ss: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(volume entries with fp_id in place of fp, dictionary): ids are dense within a hash range."""
    place = Window.partitionBy("part").orderBy("system_id", "fp")
    d = ss.select("system_id", "fp", part16("fp").alias("part"))
    d = d.withColumn("fp_id", (F.row_number().over(place) * 16 + F.col("part")).cast("long")).drop("part")
    return vs.join(d, ["system_id", "fp"]).drop("fp"), d


def freeze(vs: DataFrame, name: str, buckets: int = 16) -> DataFrame:
    """Bucketed and sorted table: later joins on fp need no shuffle."""
    vs.write.bucketBy(buckets, "fp").sortBy("fp").mode("overwrite").saveAsTable(name)
    return vs.sparkSession.table(name)
