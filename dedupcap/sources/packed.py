"""The packed sketch element: 19 bytes a chunk.

Eight bytes of hash behind the zero bits, one of compression ratio in 1/255, four of
references, two of physical copies and four of owner number. Counters saturate, and so
does the ratio at 1 (what does not compress is stored as it is). Owners are numbered in
a dictionary (``owner_numbers``) that goes with the elements.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

ELEMENT = np.dtype([("hash", ">u8"), ("ratio", "u1"), ("refs", ">u4"), ("copies", ">u2"), ("owner", ">u4")])
ELEMENT_BYTES = ELEMENT.itemsize


def owner_numbers(sk: DataFrame) -> DataFrame:
    """(volume, owner): dense numbers in the order of names; one row a volume is ordered."""
    return sk.select("volume").distinct().withColumn("owner", F.row_number().over(Window.orderBy("volume")) - 1)


def encode(sk: DataFrame, owners: DataFrame, k: int = 0) -> DataFrame:
    """(system_id, element): one binary of 19 bytes an entry."""

    @F.pandas_udf("binary")
    def pack(fp: pd.Series, ratio: pd.Series, refs: pd.Series, phys: pd.Series, owner: pd.Series) -> pd.Series:
        rows = np.zeros(len(fp), ELEMENT)
        rows["hash"] = [int(h, 16) for h in fp]
        rows["ratio"] = np.rint(np.clip(ratio, 0, 1) * 255)
        rows["refs"], rows["copies"], rows["owner"] = np.minimum(refs, 2**32 - 1), np.minimum(phys, 2**16 - 1), owner
        raw = rows.tobytes()
        return pd.Series([raw[i : i + ELEMENT_BYTES] for i in range(0, len(raw), ELEMENT_BYTES)])

    ratio = F.coalesce(F.col("comp_sum") / F.col("comp_n") / F.greatest("chunk_bytes", F.lit(1)), F.lit(0.0))
    short = F.rpad(F.substring("fp", 1 + k // 4, 16), 16, "0")  # a fingerprint of 16 digits has fewer behind its zeros
    return sk.join(F.broadcast(owners), "volume").select("system_id", pack(short, ratio, "refs", "phys", "owner").alias("element"))  # one row a volume


def decode(packed: DataFrame, owners: DataFrame) -> DataFrame:
    """The fields of packed elements, with the volume's name."""

    @F.pandas_udf("hash string, ratio double, refs long, phys long, owner long")
    def unpack(element: pd.Series) -> pd.DataFrame:
        rows = np.frombuffer(b"".join(element), ELEMENT)
        whole = {n: rows[n].astype(np.int64) for n in ("refs", "copies", "owner")}
        return pd.DataFrame({"hash": [format(h, "016x") for h in rows["hash"].tolist()], "ratio": rows["ratio"] / 255, "refs": whole["refs"], "phys": whole["copies"], "owner": whole["owner"]})

    return packed.select("system_id", unpack("element").alias("e")).select("system_id", "e.*").join(F.broadcast(owners), "owner").drop("owner")


def size_report(sk: DataFrame, by: list[str]) -> DataFrame:
    """Elements and bytes of each sketch."""
    return sk.groupBy(*by).agg(F.count("*").alias("elements"), (F.count("*") * ELEMENT_BYTES).alias("bytes"))


def false_collision(n_elements: float) -> float:
    """Chance that any two of so many 64-bit hashes are equal by accident."""
    return -math.expm1(-(n_elements**2) / 2**65)
