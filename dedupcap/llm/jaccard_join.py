"""Exact n-gram Jaccard join over size bands with bitmap signatures.

Let sets A and B have a Jaccard similarity of at least t. Then they differ in at
most (1 - t) / t * min(|A|, |B|) members, and their sizes lie in the same band or in
neighbouring ones when a band spans a factor of 1 / t. For a band whose sizes end at
s, cut the hash space into more than (1 - t) / t * s ranges: some ranges then hold
exactly the same members in A as in B. So documents are filed under (band, range,
digest of the members there), once in their own band and once in the band below, and
every linked pair meets in some file. No link can be lost, and a passage that many
documents share does not bring them together unless it fills a whole range.

1. Documents with equal sets collapse to the one with the least id; only it is filed.
2. Files are shuffled as compressed blocks of sorted digests, one block for each
   task and bucket. A task first joins what meets in its own documents and sends
   one id a file, so no file is larger than the number of tasks. In each file, the
   others become candidates of its least id; the file's band goes with the pair.
3. Each document is compared with its least candidate: linear work that settles
   groups of copies, however large.
4. A linked pair whose smaller set lies in band b shares a file of band b. So
   candidates are clustered band by band, and a cluster holds documents of its own
   band (the lower side) and of the next one (the upper side). Clusters that still
   hold more than one component are cut into tiles of bounded size; tiles of the
   lower side are compared with each other and with those of the upper side: first
   by bitmaps, whose bit counts bound the overlap from above, then by exact
   intersection of sorted arrays. A tile returns a spanning forest of its links,
   never all pairs.

Edge cases: null, empty and blank texts have an empty set and link with nothing; a
text shorter than a shingle is one shingle; rows that share an id are one document
for the components and each get a row; null ids get a row with a null component.
Ids are integers.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from dedupcap.llm.components import connected_components, contracted, forest_roots
from dedupcap.llm.listing import flagged, fresh, lookup, only, without
from dedupcap.llm.runtime import Scratch, per_document, ship
from dedupcap.llm.words import mixed, shingle_set

WIDTH, PERCENT = 3, 90
LEAST, SPARE_PERCENT = 2, 15  # members of a range that is filed; ranges to spare
TILE = 512  # members of a tile, unless their sets are large:
TILE_ENTRIES = 1 << 19  # members of their sets, about
CHUNK = 1_000_000  # filed entries that a task sorts at once
BUCKET = 4_000_000  # filed entries of a bucket, about
CROWD = 4096  # documents that are compared with a copy of their least candidate's set
BAND_BITS = 8  # low bits of a file's key that name its band
BITMAP_WORDS = (4, 64)  # 64-bit words of a bitmap: at least, at most
_U = np.uint64


def band_of(size: int, percent: int) -> int:
    """Bands partition sizes; sizes of a band differ by a factor of at most 100 / percent."""
    return int(math.floor(math.log(size) / math.log(100 / percent) + 1e-9)) if size > 1 else 0


def most_differences(size: int, percent: int) -> int:
    """Members that a linked pair may differ in, when the smaller set has this size."""
    return (100 - percent) * size // percent


def ranges_of(band: int, percent: int) -> tuple[int, int]:
    """(ranges, most differences) of a band: more ranges than differences, and some to spare for small ranges."""
    top = math.floor((100 / percent) ** (band + 1) * (1 + 1e-6)) + 1
    d = most_differences(top, percent)
    return d + 1 + (d + 1) * (SPARE_PERCENT if percent >= 88 else 50) // 100, d


def file_keys(members: np.ndarray, percent: int) -> np.ndarray:
    """Files of a set: ranges of its own band and of the band below.

    ``members`` are sorted hashes, so a range of the hash space is a run of them.
    Ranges with fewer than ``LEAST`` members bring together what is not alike, so
    they are left out where that is safe: of m ranges at least m - d are equal in a
    linked pair, so a set with fewer small ranges than that shares a larger one. A
    set with more small ranges files them all, and so does its partner if that has
    as many; if it has not, the pair meets in a larger one again.
    """
    n = len(members)
    if not n:
        return np.empty(0, np.int64)
    out = []
    band, own = band_of(n, percent), most_differences(n, percent)
    with np.errstate(over="ignore"):
        sums = np.concatenate([np.zeros(1, _U), np.cumsum(mixed(members), dtype=_U)])
        for b in (band, band - 1):
            if b < 0:
                continue
            m, d = ranges_of(b, percent)
            at = ((members >> _U(32)) * _U(m)) >> _U(32)
            ends = np.searchsorted(at, np.arange(1, m + 1, dtype=_U))
            starts = np.concatenate([[0], ends[:-1]])
            digest = sums[ends] - sums[starts] + (ends - starts).astype(_U)
            keys = mixed(digest ^ mixed(np.arange(m, dtype=_U) + _U(b) * _U(1 << 32) + _U(1)))
            keys = keys >> _U(BAND_BITS) << _U(BAND_BITS) | _U(b % (1 << BAND_BITS))
            small = ends - starts < LEAST
            out.append(keys if small.sum() >= m - min(d, own) else keys[~small])
    return np.concatenate(out).view(np.int64)


def bitmap(members: np.ndarray, words: int) -> np.ndarray:
    out = np.zeros(words, _U)
    at = mixed(members) % _U(words * 64)
    np.bitwise_or.at(out, (at >> _U(6)).astype(np.int64), _U(1) << (at & _U(63)))
    return out


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Exact test on sorted distinct arrays."""
    if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    both = np.concatenate([a, b])
    both.sort(kind="stable")
    common = int((both[1:] == both[:-1]).sum())
    return 100 * common >= percent * (len(a) + len(b) - common) > 0


def _sets(column: pa.Array) -> list[np.ndarray]:
    offsets = column.offsets.to_numpy()
    values = column.values.to_numpy(zero_copy_only=False).view(_U)
    return [values[offsets[k] : offsets[k + 1]] for k in range(len(column))]


def tile_links(ids: list, comps: list, sides: list[int], sets: list[np.ndarray], percent: int) -> list[tuple]:
    """Spanning links between components within one tile pair.

    ``sides`` says which of the two tiles a member is of; those of side 2 are also
    compared with each other.
    """
    order = sorted(range(len(ids)), key=lambda k: len(sets[k]))
    parent = {c: c for c in comps}

    def root(c):
        while parent[c] != c:
            parent[c] = c = parent[parent[c]]
        return c

    sizes = np.array([len(sets[k]) for k in order])
    words = int(min(max(BITMAP_WORDS[0], 2 ** math.ceil(math.log2(max(1, 4 * int(np.median(sizes)) / 64)))), BITMAP_WORDS[1]))
    bits = np.array([bitmap(sets[k], words) for k in order])
    side = np.array([sides[k] for k in order])
    code = {c: n for n, c in enumerate(parent)}
    comp = np.array([code[comps[k]] for k in order])
    out = []
    for i in range(len(order)):
        end = np.searchsorted(sizes, 100 * sizes[i] / percent, side="right")
        near = np.arange(i + 1, end)
        near = near[(comp[near] != comp[i]) & ((side[near] != side[i]) | (side[i] == 2))]
        if not len(near):
            continue
        over = bits[i] & ~bits[near]
        extra = ~bits[i] & bits[near]
        most = np.minimum(sizes[i] - np.bitwise_count(over).sum(axis=1, dtype=np.int64), sizes[near] - np.bitwise_count(extra).sum(axis=1, dtype=np.int64))
        for j in near[100 * most >= percent * (sizes[i] + sizes[near] - most)]:
            x, y = root(comps[order[i]]), root(comps[order[j]])
            if x != y and linked(sets[order[i]], sets[order[j]], percent):
                parent[max(x, y)] = min(x, y)
                out.append((ids[order[i]], ids[order[j]]))
    return out


FEATURES = T.StructType([T.StructField("n_shingles", T.LongType()), T.StructField("d1", T.LongType()), T.StructField("d2", T.LongType())])


def _features(df: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """(id, size, 128-bit digest) of every row's set."""

    def make():
        def score(texts):
            n, d1, d2 = [], [], []
            for t in texts:
                s = shingle_set(t, width)
                n.append(len(s))
                d1.append(int(mixed(s).sum(dtype=_U).astype(np.int64)))
                d2.append(int(mixed(s ^ _U(0x5851F42D4C957F2D)).sum(dtype=_U).astype(np.int64)))
            return [n, d1, d2]

        return score

    return per_document(df, id_col, text_col, make, FEATURES)


def _planes(values: np.ndarray) -> bytes:
    """64-bit values, bytes of equal weight together."""
    return np.ascontiguousarray(values.view(np.uint8).reshape(-1, 8).T).tobytes()


def pack(files: np.ndarray, ids: np.ndarray) -> bytes:
    """Compressed block of entries sorted by file."""
    steps = np.diff(files, prepend=_U(0))
    return zlib.compress(_planes(steps) + _planes(ids.view(_U)), 1)


def unpack(block: bytes) -> tuple[np.ndarray, np.ndarray]:
    raw = np.frombuffer(zlib.decompress(block), np.uint8).reshape(2, 8, -1)
    steps, ids = (np.ascontiguousarray(x.T).reshape(-1).view(_U) for x in raw)
    return np.cumsum(steps, dtype=_U), ids.view(np.int64)


def met(files: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, ...]:
    """(files, least id of each; ids, candidate of each, band of the file), each part distinct and sorted."""
    order = np.lexsort((ids, files))
    files, ids = files[order], ids[order]
    first = np.ones(len(files), bool)
    first[1:] = files[1:] != files[:-1]
    hub = ids[first][np.cumsum(first) - 1]
    other = ids != hub
    band = (files[other] & _U((1 << BAND_BITS) - 1)).astype(np.int64)
    return files[first], ids[first], *distinct_rows(ids[other], hub[other], band)


def distinct_rows(*columns: np.ndarray) -> tuple[np.ndarray, ...]:
    order = np.lexsort(columns[::-1])
    columns = tuple(c[order] for c in columns)
    new = np.ones(len(order), bool)
    new[1:] = np.any([c[1:] != c[:-1] for c in columns], axis=0)
    return tuple(c[new] for c in columns)


def _candidates(docs: DataFrame, width: int, percent: int, bits: int) -> DataFrame:
    """Distinct (a, b, band), b < a: b is the least id of a file that a is in, among its task's or all tasks' documents."""
    block_schema = "bucket long, met boolean, block binary"
    pair_schema = "a long, b long, band long"

    def file_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        files, ids, held, turn = [], [], 0, 0

        def flush():
            f, i, *pairs = met(np.concatenate(files), np.concatenate(ids))
            bucket = (f >> _U(64 - bits)).astype(np.int64) if bits else np.zeros(len(f), np.int64)
            cuts = np.flatnonzero(np.diff(bucket, prepend=-1, append=-1))
            for x, y in zip(cuts[:-1], cuts[1:], strict=True):
                yield int(bucket[x]), False, pack(f[x:y], i[x:y])
            for x in range(0, len(pairs[0]), 100_000):  # spread like the others
                yield (int(pairs[0][x]) * 31 + turn) % (1 << bits), True, zlib.compress(b"".join(_planes(p[x : x + 100_000].view(_U)) for p in pairs), 1)

        def batch(rows):
            return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.int64(), pa.bool_(), pa.binary()))], names=["bucket", "met", "block"])

        for rows in batches:
            for doc, text in zip(rows.column(0).to_pylist(), rows.column(1).to_pylist(), strict=True):
                keys = file_keys(shingle_set(text, width), percent).view(_U)
                files.append(keys)
                ids.append(np.full(len(keys), doc, np.int64))
                held += len(keys)
                if held >= CHUNK:
                    yield batch(list(flush()))
                    files, ids, held, turn = [], [], 0, turn + 1
        if held:
            yield batch(list(flush()))

    def look_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks, now, found, held = [], None, [], 0

        def close():
            if blocks:
                f, i = (np.concatenate(x) for x in zip(*blocks, strict=True))
                found.append(met(f, i)[2:])
                blocks.clear()
                return len(found[-1][0])
            return 0

        def pairs():
            columns = distinct_rows(*(np.concatenate(x) for x in zip(*found, strict=True)))
            found.clear()
            return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["a", "b", "band"])

        for rows in batches:
            for bucket, was_met, block in zip(*(c.to_pylist() for c in rows.columns), strict=True):
                if bucket != now:
                    held += close()
                    now = bucket
                if was_met:
                    raw = np.frombuffer(zlib.decompress(block), np.uint8).reshape(3, 8, -1)
                    found.append(tuple(np.ascontiguousarray(x.T).reshape(-1).view(np.int64) for x in raw))
                    held += len(found[-1][0])
                else:
                    blocks.append(unpack(block))
                if held >= CHUNK:
                    yield pairs()
                    held = 0
        close()
        if found:
            yield pairs()

    slim = docs.where("id is not null").select(F.col("id").cast("long"), "text")
    blocks = slim.mapInArrow(file_up, block_schema).repartition("bucket").sortWithinPartitions("bucket")
    return blocks.mapInArrow(look_up, pair_schema).distinct()


def _with_sets(df: DataFrame, nodes: DataFrame, width: int, percent: int) -> DataFrame:
    """(id, band, members) of the rows of ``df`` (id, text) whose id may be in ``nodes``: no text is shuffled, and a
    row that only shares its bit with a node is a harmless extra."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                batch = whole.slice(at, 500)
                sets = [shingle_set(t, width).view(np.int64) for t in batch.column(1).to_pylist()]
                offsets = np.concatenate([[0], np.cumsum([len(s) for s in sets], dtype=np.int64)]).astype(np.int32)
                bands = pa.array([band_of(len(s), percent) for s in sets], pa.int64())
                yield pa.RecordBatch.from_arrays([batch.column(0), bands, pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(sets)))], names=["id", "band", "members"])

    near = flagged(df.where("id is not null").select("id", "text"), F.col("id"), nodes, "asked").where("asked")
    return near.select("id", "text").mapInArrow(run, "id long, band long, members array<long>").where(F.size("members") > 0)


def _verified(pairs: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of (a, sa, b, sb) that link; exact, on sets of hashes."""
    common = F.size(F.array_intersect("sa", "sb"))
    return pairs.where(100 * common >= percent * (F.size("sa") + F.size("sb") - common)).select("a", "b")


def _lines(hubs: DataFrame, sets: DataFrame) -> DataFrame:
    """(a, sa, b, sb) of each (a, b) of ``hubs``; a candidate of very many gets a copy of its set for each crowd."""
    parts = hubs.groupBy("b").agg(F.ceil(F.count("*") / CROWD).cast("int").alias("parts"))
    own = sets.select(F.col("id").alias("a"), F.col("members").alias("sa"))
    own = lookup(own, hubs, ["a"]).join(parts, "b").withColumn("part", F.pmod(F.xxhash64("a"), F.col("parts")).cast("int")).drop("parts")
    of_hub = lookup(sets.select(F.col("id").alias("b"), F.col("members").alias("sb")), parts, ["b"])
    of_hub = of_hub.select("b", "sb", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"))
    return own.join(of_hub, ["b", "part"])


def jaccard_components(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = WIDTH, percent: int = PERCENT, tile: int = TILE) -> DataFrame:
    """id, n_shingles and component_id of every row."""
    return _components(df, id_col, text_col, width, percent, tile)[0]


def _components(df: DataFrame, id_col: str, text_col: str, width: int, percent: int, tile: int = TILE) -> tuple[DataFrame, Scratch]:
    """The rows of ``jaccard_components``, and the tables that they are read from."""
    ship(df.sparkSession)
    tables = Scratch()
    docs = df.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"))
    features = tables(_features(docs, "id", "text", width), "features")
    docs = docs.withColumn("id", F.col("id").cast("long"))
    full = features.where("n_shingles > 0 and id is not null")
    key = ["n_shingles", "d1", "d2"]
    classes = tables(full.groupBy(*key).agg(F.min("id").cast("long").alias("rep")), "classes")
    # An id with several texts is one document: its classes belong together, and it stands for none of them alone.
    whole = F.struct(*key)
    several = tables(full.groupBy(F.col("id").cast("long").alias("id")).agg(F.min(whole).alias("x"), F.max(whole).alias("y")).where("x != y").select("id"), "several")
    named_rows = full.withColumn("id", F.col("id").cast("long")).join(classes, key)
    copies = tables(named_rows.where("id != rep").select("id").distinct().join(several, "id", "left_anti"), "copies")
    filed = full.agg(F.sum("n_shingles")).first()[0] or 0
    bits = max(0, math.ceil(math.log2(max(1.0, filed * 3 * (100 - percent) / percent / BUCKET))))
    docs = without(docs, F.col("id"), copies)  # of equal sets one is filed
    pairs = tables(_candidates(docs, width, percent, bits), "pairs")
    nodes = tables(pairs.select(F.col("a").alias("id")).union(pairs.select("b")).distinct(), "nodes")
    sets = tables(_with_sets(docs, nodes, width, percent), "sets")
    hubs = tables(pairs.groupBy("a").agg(F.min("b").alias("b")), "hubs")
    links = _verified(_lines(hubs, sets), percent).groupBy("a").agg(F.min("b").alias("b"))
    comps = tables(forest_roots(links), "components")
    more = named_rows.join(several, "id").select(F.col("id").alias("a"), F.col("rep").alias("b"))
    more = tables(contracted(more.union(_tile_links(tables, pairs, hubs, comps, sets, percent, tile)), comps), "more")
    merged = connected_components(more)
    tables.held.append(merged)
    lone = lookup(merged.select("node"), comps.select("node").distinct(), ["node"], "left_anti")
    own = comps.union(lone.select("node", F.col("node").alias("component")))
    final = tables(lookup(own.toDF("rep", "node"), merged, ["node"], "left").select("rep", F.coalesce("component", "node").alias("c")), "final")
    named = tables(lookup(classes, final, ["rep"], "left").select(*key, F.coalesce("c", "rep").alias("component_id")), "named")
    tables.clear(features, named)
    linking = full.join(named, key)
    alone = features.where("n_shingles = 0 or id is null").withColumn("component_id", F.col("id").cast("long"))
    columns = [F.col("id").alias(id_col), "n_shingles", "component_id"]
    return linking.select(*columns).unionByName(alone.select(*columns)), tables


def _tile_links(tables: Scratch, pairs: DataFrame, hubs: DataFrame, comps: DataFrame, sets: DataFrame, percent: int, tile: int) -> DataFrame:
    """Spanning links (a, b) between components that candidates join, tile pair by tile pair."""
    node = lambda c: F.xxhash64("band", c)  # noqa: E731  a clash of two only makes a cluster larger
    known = lookup(pairs, hubs.withColumn("line", F.lit(True)), ["a", "b"], "left")
    ends = known.select("band", F.col("a").alias("id"), F.col("line").isNull().alias("new")).union(pairs.select("band", "b", F.lit(False)))
    ends = ends.groupBy("band", "id").agg(F.max("new").alias("new")).withColumn("node", node("id"))
    clusters = connected_components(pairs.select(node("a").alias("a"), node("b").alias("b")))
    tables.held.append(clusters)
    ends = lookup(ends, clusters.toDF("node", "cluster"), ["node"])
    ends = lookup(ends, comps.toDF("id", "c"), ["id"], "left").withColumn("c", F.coalesce("c", "id"))
    own = sets.select("id", F.col("band").alias("own"))
    members = tables(lookup(ends, own, ["id"]).select("band", "cluster", "id", "c", "new", (F.col("own") == F.col("band")).alias("lower")), "clustered")
    size = F.pow(F.lit(100 / percent), F.col("band") + 1)  # of the band's largest set
    most = F.greatest(F.lit(8.0), F.least(F.lit(float(tile)), TILE_ENTRIES / size))
    cut = lambda side: F.ceil(F.count_if(side) / F.first(most)).cast("int")
    several = members.groupBy("band", "cluster").agg(F.count("*").alias("n"), F.max("new").alias("new"), F.min("c").alias("c0"), F.max("c").alias("c1"), cut(F.col("lower")).alias("lowers"), cut(~F.col("lower")).alias("uppers"))
    several = several.where("c0 < c1 and lowers > 0 and (n > 2 or new)").select("band", "cluster", "lowers", "uppers")  # one pair that is a line is settled
    placed = lookup(members, tables(several, "several"), ["band", "cluster"])
    spread = lambda n, f: F.when(F.col(n) > 0, F.transform(F.sequence(F.lit(0), F.col(n) - 1), f))
    at = F.pmod(F.xxhash64("id"), F.when(F.col("lower"), F.col("lowers")).otherwise(F.col("uppers"))).cast("int")
    place = lambda kind, x, y, side: F.struct(F.lit(kind).alias("kind"), x.alias("x"), y.alias("y"), side.cast("int").alias("side"))
    # A tile of the lower side meets itself beside the first tile of the upper side, where there is one.
    beside = lambda k: place(0, F.least("at", k), F.greatest("at", k), F.when(k == F.col("at"), F.when(F.col("uppers") > 0, -1).otherwise(2)).when(k > F.col("at"), 0).otherwise(1))
    above = lambda k: place(1, F.col("at"), k, F.when(k == 0, 2).otherwise(0))
    below = lambda k: place(1, k, F.col("at"), F.lit(1))
    none = F.array().cast("array<struct<kind:int,x:int,y:int,side:int>>")
    places = F.when(F.col("lower"), F.concat(spread("lowers", beside), F.coalesce(spread("uppers", above), none))).otherwise(spread("lowers", below))
    dealt = placed.withColumn("at", at).select("id", "c", "band", "cluster", F.explode(places).alias("p")).select("id", "c", "band", "cluster", "p.*").where("side >= 0")
    tiles = lookup(sets.select("id", "members"), tables(dealt, "dealt"), ["id"])

    def compare(group: pa.Table) -> pa.Table:
        group = group.combine_chunks()
        chunk = group.column("members").chunk(0) if group.num_rows else pa.array([], pa.list_(pa.int64()))
        found = tile_links(group.column("id").to_pylist(), group.column("c").to_pylist(), group.column("side").to_pylist(), _sets(chunk), percent)
        return pa.table({"a": pa.array([f[0] for f in found], pa.int64()), "b": pa.array([f[1] for f in found], pa.int64())})

    return tiles.groupBy("band", "cluster", "kind", "x", "y").applyInArrow(compare, "a long, b long")


def one_of_each(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """Rows of ``df``, columns unchanged: of each component the document with the least id.

    Documents without words link with nothing and stay, as do all rows with a null id.
    Rows that share an id are one document, which stays or goes as a whole; of its rows
    with equal texts one stays, the least by all columns. Texts are only shuffled for
    ids that repeat and, where those that go are more than can be broadcast, for ids that
    may be among them.
    """
    named, tables = _components(df.select(id_col, text_col), id_col, text_col, width, percent)
    marks = Scratch()
    marked = marks(named.where(F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("id")).agg(F.min("component_id").alias("c"), F.count("*").alias("n")).where("c != id or n > 1"), "marks")
    tables.clear()
    out = without(df, F.col(id_col), marked.select("id"))
    repeated = marked.where("c = id").select("id")
    if repeated.isEmpty():
        return out
    one, two, row = fresh(df, "_h1", "_h2", "_row")
    rows = only(df, F.col(id_col), repeated)
    keyed = rows.select(F.col(id_col), F.xxhash64(text_col).alias(one), F.xxhash64(F.lit(7), F.col(text_col)).alias(two), F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias(row))
    return out.union(keyed.groupBy(id_col, one, two).agg(F.min(row).alias(row)).select(f"{row}.*"))
