from __future__ import annotations

import sys
from pathlib import Path

import pytest
from pyspark.sql import SparkSession

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    s = (
        SparkSession.builder.master("local[8]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "4g")
        .config("spark.sql.warehouse.dir", str(tmp_path_factory.mktemp("warehouse")))
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("checkpoint")))
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s


@pytest.fixture(scope="session")
def small():
    return SMALL


@pytest.fixture(scope="session")
def same_rows():
    def rows(df):
        """Rows as sorted strings, columns by name, floats as numbers."""
        import pandas as pd

        df = df.reindex(sorted(df.columns), axis=1)
        text = lambda x: "null" if x is None or x is pd.NA or (isinstance(x, float) and x != x) else repr(float(x)) if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x)
        return sorted(tuple(text(x.item() if hasattr(x, "item") else x) for x in r) for r in df.itertuples(index=False, name=None))

    return rows
