"""Benchmark decontamination by spaced-seed hashing.

A mask selects some token positions of a short window and ignores the rest, so a
window still hashes the same when a token that the mask ignores was replaced. An
item's masks follow from its length, so that every overlap that the check below
accepts is hit by one of them (``masks_for``). The hashes of all windows of all
documents are joined with those of the benchmark items; around the first of hits in a
row the item is laid over the document and compared token by token, and the document is contaminated where a stretch of ``STRETCH`` aligned tokens
(the whole item, if it is shorter) differs in at most a fifth.

Only DataFrame and SQL functions are used. A document stays one row up to the
join, its windows are generated and hashed inside one compiled stage, and only
verified hits leave it: documents are never shuffled. The benchmark is broadcast in
parts of about ``PART`` tokens, counted first: keys with their places, and each distinct
item's tokens once. A larger benchmark takes several passes and no other path.

Tokens: runs of letters and digits, lower-cased. Edge cases: null and empty texts
have no tokens; an item without tokens reports nothing; items of up to four tokens
are only found verbatim, as one replaced token is over a fifth of them; a null id of a document is reported as null; repeated rows are reported once; items
that are equal each report.
"""

from __future__ import annotations

import math
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dedupcap.llm.listing import without
from dedupcap.llm.runtime import saved

STRETCH, LEAST_SHARE = 13, 0.8
PART = 2_000_000  # tokens of the benchmark that are broadcast at once


def tokens(text: Column) -> Column:
    """64-bit hashes of the tokens of a text, in order."""
    parts = F.split(F.lower(F.coalesce(text.cast("string"), F.lit(""))), r"[^\p{L}\p{N}]+")
    return F.transform(F.filter(parts, lambda t: t != ""), lambda t: F.xxhash64(t))


def masks_for(length: int, least_share: float = LEAST_SHARE) -> set[str]:
    """Masks (1: position selected, 0: ignored) that hit every good enough copy of so many tokens.

    With e replaced tokens at most, two of e + 2 equal blocks are whole: there is a mask for
    each distance of two blocks. Where a block would be one token, a mask leaves out e tokens
    instead. Masks begin and end with a selected token, so they fit where a copy is cut off.
    """
    wrong = length - math.ceil(least_share * length - 1e-9)
    block = length // (wrong + 2)
    if wrong == 0:
        return {"1" * length}
    if block > 1:
        return {"1" * block + "0" * block * gap + "1" * block for gap in range(wrong + 1)}
    return {"".join("01"[k not in out] for k in range(length)).strip("0") for out in combinations(range(length), wrong)} - {""}


def window_hash(mask: str, start: str) -> Column:
    """Hash of the selected tokens of the window that begins at ``start``; null past the end."""
    chosen = [f"get(toks, {start} + {k})" for k, c in enumerate(mask) if c == "1"]
    return F.when(F.expr(f"{start} + {len(mask)} <= size(toks)"), F.expr(f"xxhash64('{mask}', {', '.join(chosen)})"))


def seeds(rows: DataFrame, masks: dict[str, Column | bool]) -> DataFrame:
    """Each window and mask of ``rows`` (toks and others) for which the mask's condition holds: columns at, mask (its number) and key."""
    shortest = min(map(len, masks))
    # A condition inside the generator, as a filter would be pushed down and tokenize once more.
    starts = rows.withColumn("at", F.explode(F.when(F.size("toks") >= shortest, F.sequence(F.lit(0), F.size("toks") - shortest))))
    keys = (window_hash(m, "at") if on is True else F.when(on, window_hash(m, "at")) for m, on in masks.items())
    return starts.select("*", F.posexplode(F.array(*keys)).alias("mask", "key")).where("key is not null")


def before(masks: dict) -> Column:
    """Hash of the same mask's window one token earlier; null at the beginning."""
    out = F.lit(None).cast("long")
    for k, m in enumerate(masks):
        out = F.when(F.col("mask") == k, window_hash(m, "(at - 1)")).otherwise(out)
    return F.when(F.col("at") > 0, out)


def find_overlaps(
    docs: DataFrame,
    items: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text: str = "text",
    stretch: int = STRETCH,
    least_share: float = LEAST_SHARE,
    part: int = PART,
) -> DataFrame:
    """(document id, item, matched tokens, item tokens) of each verified overlap, one row a pair."""
    bench = items.select(F.col(item_col).alias("item"), tokens(F.col(item_text)).alias("toks")).where(F.size("toks") > 0).withColumn("t", F.xxhash64("toks"))
    length = F.least(F.size("toks"), F.lit(stretch))
    sizes = {r.n: r.total for r in bench.groupBy(length.alias("n")).agg(F.sum(F.size("toks")).alias("total")).collect()}  # `stretch` rows and one
    parts = max(1, math.ceil(sum(sizes.values()) / part))
    lengths: dict[str, list[int]] = {}
    for n in sorted(sizes):
        for m in sorted(masks_for(n, least_share)):
            lengths.setdefault(m, []).append(n)
    lengths = lengths or {"1": []}  # an empty benchmark
    rows = docs.select(F.col(id_col).alias("id"), tokens(F.col(text_col)).alias("toks"))
    found = []
    for k in range(parts):
        own = bench.where(F.pmod("t", F.lit(parts)) == k).groupBy("t").agg(F.first("toks").alias("toks")).withColumn("n", F.size("toks"))
        keys = seeds(own, {m: length.isin(ns) for m, ns in lengths.items()})
        # A key carries places and numbers only, so what is broadcast grows with the tokens: `part` at most, times masks.
        keys = keys.select("key", "t", "n", F.col("at").alias("item_at"), before(lengths).alias("item_before"))
        hits = seeds(rows, dict.fromkeys(lengths, True)).join(F.broadcast(keys), "key")
        # Of hits in a row the first is enough: the one before it lies on the same diagonal, of which all is checked.
        hits = hits.where(~F.coalesce(before(lengths) == F.col("item_before"), F.lit(False)))
        # The item's place in the document is cut out inside the join's compiled stage, so that a hit never carries a whole
        # document. The condition is always true; as it is not a fixed one, the check below stays above this cut.
        hits = hits.select("id", "t", "n", F.expr("greatest(item_at - at, 0)").alias("skip"), F.when(F.spark_partition_id() >= 0, F.expr("slice(toks, greatest(at - item_at, 0) + 1, n - greatest(item_at - at, 0))")).alias("place"))
        hits = hits.join(F.broadcast(own.select("t", F.col("toks").alias("item_toks"))), "t")
        hits = hits.withColumn("same", F.expr("transform(item_toks, (t, k) -> coalesce(k >= skip and get(place, k - skip) = t, false))"))
        width = f"least({stretch}, n)"
        near = f"exists(sequence(0, n - {width}), s -> size(filter(slice(same, s + 1, {width}), x -> x)) >= {least_share} * {width})"
        hits = hits.where(F.expr(near)).select("id", "t", F.expr("size(filter(same, x -> x))").alias("matched"), F.col("n").alias("item_tokens"))
        found.append(hits)
    every = reduce(DataFrame.unionAll, found)
    best = every.groupBy("id", "t").agg(F.max("matched").alias("matched"), F.first("item_tokens").alias("item_tokens"))
    best = best.join(bench.select("t", "item"), "t").groupBy("id", "item").agg(F.max("matched").alias("n_matched"), F.max("item_tokens").alias("n_item_tokens"))
    return best.select(F.col("id").alias(id_col), F.col("item").alias(item_col), F.col("n_matched").cast("long"), F.col("n_item_tokens").cast("long"))


def without_overlaps(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """Rows of ``docs`` that hold no benchmark passage, columns unchanged.

    Decided row by row: rows that share an id, or have none, go or stay by their own text.
    Texts are not shuffled, except those that may be meant by a list too long to broadcast.
    """
    row = F.struct(F.col(id_col), F.xxhash64(text_col), F.xxhash64(F.lit(7), F.col(text_col)))
    slim = docs.select(row.alias("row"), F.col(text_col).alias("text"))
    bad = saved(find_overlaps(slim, items, "row", "text", item_col, item_text).select("row").distinct(), "overlaps")
    return without(docs, row, bad)
