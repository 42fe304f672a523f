"""Connected components over an edge table, with DataFrame operations only.

In a round every node with a smaller neighbour takes the smallest one as its parent.
That is a forest, as parents are smaller; pointer jumping finds its roots, and the edges
are drawn between roots. Rounds go on until no edge is left. Neighbourhoods are never
gathered: a round is a minimum for each node and a few equi-joins, which broadcast the
roots up to a counted size and may be split by adaptive execution beyond it. What a
round needs is written to the shared folder, so lineage stays one round long.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dedupcap.llm.listing import BROADCAST_ROWS, lookup
from dedupcap.llm.runtime import Scratch, dropped, saved


def contracted(edges: DataFrame, roots: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """Distinct edges (a, b), b < a, between the roots (node, component) of edges' ends; other ends are their own root."""
    for side in "ab":
        edges = lookup(edges, roots.toDF(side, "_c"), [side], "left", most).withColumn(side, F.coalesce("_c", side)).drop("_c")
    return edges.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()


def connected_components(edges: DataFrame, most_rounds: int = 60, most: int = BROADCAST_ROWS) -> DataFrame:
    """(node, component) of every node of ``edges``; the component is its least node.

    ``edges`` has two columns of one ordered type. Nulls and loops are ignored; an
    empty table gives an empty one. Up to ``most`` nodes are broadcast.
    """
    tables = Scratch()
    a, b = edges.columns
    now = edges.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))).select(F.greatest(a, b).alias("a"), F.least(a, b).alias("b")).distinct()
    now = tables(now, "edges")
    labels = tables(now.select(F.col("a").alias("node")).union(now.select("b")).distinct().withColumn("component", F.col("node")), "labels")
    for _ in range(most_rounds):
        if now.isEmpty():
            break
        roots = tables(forest_roots(now.groupBy("a").agg(F.min("b").alias("b")), most_rounds, most), "roots")
        moved = lookup(labels, roots.toDF("component", "_r"), ["component"], "left", most)
        labels = tables(moved.select("node", F.coalesce("_r", "component").alias("component")), "labels")
        now = tables(contracted(now, roots, most), "edges")
        tables.clear(now, labels)
    else:
        raise RuntimeError("components did not settle")
    tables.clear(labels)
    return labels


def forest_roots(parents: DataFrame, most_rounds: int = 60, most: int = BROADCAST_ROWS) -> DataFrame:
    """(node, component) of a forest (a, b) in which each node has one parent, b < a.

    Pointer jumping: every round halves the way to the root with one equi-join, so
    this takes far fewer shuffles than components of a general edge table.
    """
    now = saved(parents.toDF("a", "b").withColumn("moved", F.lit(True)), "parents")
    for _ in range(most_rounds):
        if now.where("moved").isEmpty():
            break
        up = now.select(F.col("a").alias("b"), F.col("b").alias("_up"))
        jumped = lookup(now.select("a", "b"), up, ["b"], "left", most)
        after = saved(jumped.select("a", F.coalesce("_up", "b").alias("b"), F.col("_up").isNotNull().alias("moved")), "parents")
        dropped(now)
        now = after
    else:
        raise RuntimeError("the forest did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(now.select("b", "b").distinct())
