"""The corpus pipeline: quality, near duplicates, benchmark, personal data, mix.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last
return the columns of ``documents``. ``run`` writes each stage's rows to the shared
folder and reads them back as the next one's documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from dedupcap.llm import decontamination, jaccard_join, mixing, personal_data, quality_rules
from dedupcap.llm.runtime import dropped, saved, table


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the base rules and the trained verdict keep; a null or empty text goes, as it has too few words.

    The model is fitted on labelled rows of this stage's own input; without labels of both classes the base rules decide alone.
    """
    return quality_rules.keep_good(docs, quality_rules.train(docs, table(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Five-word shingles, similarity of at least 0.8; the least id of a group stays.

    Texts without words, and rows without an id, stay. Rows of one id stay or go together; equal texts of an id count once.
    """
    return jaccard_join.one_of_each(docs)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows without a benchmark passage; each row is judged by its own text, whatever its id. An empty benchmark keeps all."""
    return decontamination.without_overlaps(docs, table(spark, sf_dir, "benchmark"))


def private(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row, personal data replaced by its kind and n_chars set to the new length; null texts stay null."""
    return personal_data.redact(docs)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The manifest of the mix: how many words of each document it takes, where any. A null source is the last one."""
    return mixing.mix(docs).where("taken > 0")


STAGES = [("quality", quality), ("near_duplicates", near_duplicates), ("benchmark", benchmark), ("private", private), ("mix", mix)]

#: Trained verdicts and seeded selection are beyond SQL; tests hold each stage against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows. A stage's table is deleted once the next one's is written; the last one read stays."""
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            before, out = docs, saved(out, name)
            dropped(before)
        docs = out
    return docs
