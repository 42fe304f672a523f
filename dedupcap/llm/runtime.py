"""Shared plumbing of the training-data operators.

* ``per_document`` / ``filter_documents`` / ``rewrite_documents`` stream a table
  through Arrow batches, one document at a time, so that memory is bounded by a
  batch and a lost executor only costs its own tasks again.
* ``saved`` cuts lineage with a Parquet table in the folder that the cluster
  names in ``spark.checkpoint.dir``.
* ``ship`` sends this package to the Python workers once per application.
"""

from __future__ import annotations

import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator
from pathlib import Path

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Make the package importable in every Python worker (idempotent)."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    package = Path(__file__).resolve().parents[1]
    folder = tempfile.mkdtemp(prefix="pkg-")
    copy = Path(folder, "tree", package.name)
    shutil.copytree(package, copy, ignore=shutil.ignore_patterns("__pycache__"))
    archive = shutil.make_archive(str(Path(folder, f"{package.name}_{uuid.uuid4().hex[:8]}")), "zip", copy.parent)
    sc.addPyFile(archive)
    _SHIPPED.add(sc.applicationId)


def shared_folder(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; a local one only in local mode with none set."""
    sc = spark.sparkContext
    folder = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not folder:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="checkpoint-")
        sc.setCheckpointDir(folder)
    return folder.rstrip("/")


def saved(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends here."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._saved_path = path  # for dropped()
    return out


def dropped(df: DataFrame) -> None:
    """Delete a table that ``saved`` wrote and nothing reads any more."""
    path = getattr(df, "_saved_path", None)
    if path:
        jvm = df.sparkSession._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(target, True)


class Scratch:
    """Tables of one computation in the shared folder; ``clear`` deletes all but the named ones."""

    def __init__(self):
        self.held: list[DataFrame] = []

    def __call__(self, df: DataFrame, name: str) -> DataFrame:
        self.held.append(saved(df, name))
        return self.held[-1]

    def clear(self, *but: DataFrame) -> None:
        for t in self.held:
            if not any(t is x for x in but):
                dropped(t)
        self.held = list(but)


Scorer = Callable[[list], list]


def per_document(df: DataFrame, id_col: str, text_col: str, make: Callable[[], Scorer], schema: T.StructType) -> DataFrame:
    """``id`` and the columns of ``schema`` for every row of ``df``.

    ``make`` runs once per task in the worker and returns a function that maps
    one batch's texts (``None`` where null) to one list per output column.
    """
    ship(df.sparkSession)
    slim = df.select(F.col(id_col), F.col(text_col).cast("string"))
    full = T.StructType([T.StructField(id_col, slim.schema[0].dataType), *schema.fields])
    arrow = to_arrow_schema(full)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = make()
        for batch in batches:
            outs = score(batch.column(1).to_pylist())
            cols = [batch.column(0).cast(arrow.field(0).type)]
            cols += [o if isinstance(o, pa.Array) else pa.array(o, type=arrow.field(k).type, from_pandas=False) for k, o in enumerate(outs, 1)]
            yield pa.RecordBatch.from_arrays(cols, schema=arrow)

    return slim.mapInArrow(run, full)


def filter_documents(df: DataFrame, text_col: str, make: Callable[[], Scorer]) -> DataFrame:
    """Rows of ``df``, columns unchanged, for whose text the scorer says true."""
    ship(df.sparkSession)
    at = df.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep = make()
        for batch in batches:
            yield batch.filter(pa.array(keep(batch.column(at).to_pylist()), pa.bool_()))

    return df.mapInArrow(run, df.schema)


def rewrite_documents(df: DataFrame, text_col: str, make: Callable[[], Scorer], length_col: str | None = None) -> DataFrame:
    """Rows of ``df`` with the text replaced, and its length where one is kept."""
    ship(df.sparkSession)
    at = df.columns.index(text_col)
    length_at = df.columns.index(length_col) if length_col in df.columns else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rewrite = make()
        for batch in batches:
            cols = list(batch.columns)
            new = pa.array(rewrite(batch.column(at).to_pylist()), pa.string())
            cols[at] = new.cast(batch.schema.field(at).type)
            if length_at is not None:
                cols[length_at] = pc.utf8_length(new).cast(batch.schema.field(length_at).type)
            yield pa.RecordBatch.from_arrays(cols, schema=batch.schema)

    return df.mapInArrow(run, df.schema)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
