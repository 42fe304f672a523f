from dedupcap.functions.fingerprint import keep
from dedupcap.operators import estimate, sketch
from dedupcap.plans import checks
from dedupcap.sources import fixtures


def test_threshold_reaches_the_scan(spark, small, tmp_path):
    fixtures.doc_blocks(spark, small).write.parquet(str(tmp_path / "w"))
    df = spark.read.parquet(str(tmp_path / "w")).where(keep("fp", 6)).select("fp")
    assert "LessThan(fp,04)" in checks.pushed(df)[0]


def test_no_python_and_no_cross_join(spark, small):
    w = fixtures.in_systems(fixtures.doc_blocks(spark, small))
    vs, ss = sketch.sketches(w, 3)
    for df in (vs, ss, estimate.all_volumes(vs, ss, sketch.volume_meta(w), 8.0), estimate.attributed(vs, ss, 8.0, ["volume"])):
        assert not checks.has_python(df) and not checks.cross_joins(df)


def test_bucketed_join_shuffles_only_the_answer(spark, small):
    vs, ss = sketch.sketches(fixtures.in_systems(fixtures.supplier_rows(spark, small)), 1)
    v, s = sketch.freeze(vs, "frozen_v"), sketch.freeze(ss, "frozen_s")
    full = s.withColumnRenamed("refs", "all_refs").withColumnRenamed("phys", "all_phys").select("fp", "all_refs", "all_phys")
    from pyspark.sql import functions as F

    df = v.join(full.hint("merge"), "fp").groupBy("volume").agg(F.sum(F.when(F.col("refs") == F.col("all_refs"), 1)))
    assert checks.exchanges(df) == 1
    spark.sql("DROP TABLE frozen_v")
    spark.sql("DROP TABLE frozen_s")
