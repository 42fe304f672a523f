"""Bounded samples of labelled rows, and calibration, for the trained operators."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def fold(id_col: str) -> Column:
    """crc32 of the id as text, mod 3; fold 1 is held out. A null id is fold 0."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % 3


def sample(rows: DataFrame, key: str, value: str, most: int) -> DataFrame:
    """The ``most`` rows first in the order of a hash of their key, one a key."""
    return rows.where(F.col(key).isNotNull() & F.col(value).isNotNull()).groupBy(key).agg(F.min(value).alias(value)).orderBy(F.xxhash64(key), key).limit(most)


def sample_each(rows: DataFrame, key: str, value: str, most: int) -> DataFrame:
    """The same for each value. Keys with a large hash are dropped first, so that no task ranks all rows of a value."""
    known = rows.where(F.col(key).isNotNull() & F.col(value).isNotNull()).groupBy(key).agg(F.min(value).alias(value))
    counts = known.groupBy(value).agg(F.count("*").alias("_n"))
    rank = F.xxhash64(key)
    upto = F.col("_n") <= 2 * most  # else about twice as many as are asked for pass
    near = known.join(F.broadcast(counts), value).where(upto | (rank.cast("double") < -(2.0**63) + 2.0**64 * (2 * most + 100) / F.col("_n")))
    order = Window.partitionBy(value).orderBy(rank, key)
    return near.withColumn("_place", F.row_number().over(order)).where(F.col("_place") <= most).select(key, value)


def with_texts(docs: DataFrame, chosen: DataFrame, key: str, text: str, value: str) -> DataFrame:
    """Texts and values of the chosen keys; ``chosen`` is bounded, so it is broadcast."""
    return docs.select(F.col(key), F.col(text).cast("string").alias(text)).join(F.broadcast(chosen.select(key, value)), key)


def platt(z: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None) -> tuple[float, float]:
    """Slope and offset that make sigmoid(slope * z + offset) fit 0/1 labels."""
    y = np.where(y > 0, (y.sum() + 1) / (y.sum() + 2), 1 / (len(y) - y.sum() + 2))
    weight = np.ones(len(z)) if weight is None else weight
    a, b = 1.0, 0.0
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(a * z + b, -30, 30)))
        g = np.array([(weight * (p - y) * z).sum() + 1e-3 * a, (weight * (p - y)).sum()])
        v = weight * p * (1 - p) + 1e-9
        h = np.array([[(v * z * z).sum() + 1e-3, (v * z).sum()], [(v * z).sum(), v.sum() + 1e-6]])
        step = np.linalg.solve(h, g)
        a, b = a - np.clip(step[0], -2, 2), b - np.clip(step[1], -2, 2)
        if abs(step).max() < 1e-6:
            break
    return float(a), float(b)


def sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))
