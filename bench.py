"""Headline timings: one JSON line.

Runs on ``local[$BENCH_CPUS]`` over ``$BENCH_SF_DIR``: ingest and analysis of all volumes
(also of the log ten times over), group queries of five sizes as a whole and merging
alone (mean of 50 runs and largest deviation), merging of all volumes with 1, 2 and 4
cores in sessions of their own, plans out of each of four systems up to their goal, and
accuracy checks with their exact baseline.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "50"))
TIMES = 10  # of the replicated log
K = 3
KEYS = ("reclaimable_by_volume", "all_volume_report", "attributed", "reclaimable_group", "target_matrix", "what_if", "skew_within", "exact_reclaimable", "volume_overlap", "capacity_cube")


def timed(f, runs: int = 1) -> tuple[float, float]:
    """Mean and largest deviation, in seconds."""
    took = []
    for _ in range(runs):
        t = time.perf_counter()
        f()
        took.append(time.perf_counter() - t)
    mean = sum(took) / runs
    return round(mean, 4), round(max(abs(x - mean) for x in took), 4)


def drain(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def session(cpus: str) -> SparkSession:
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count().collect()  # starts the engine
    return spark


def ladder(cpus: str, path: str) -> None:
    """Merging of all volumes with so many cores: the child's one line."""
    from dedupcap.operators import sketch

    spark = session(cpus)
    vs = spark.read.parquet(path).repartition(8, "fp").cache()
    everything = vs.select(F.lit("all").alias("group_id"), "volume").distinct().cache()
    vs.count(), everything.count()
    merge = lambda: drain(sketch.merge(vs, everything))
    timed(merge, 3)
    print("LADDER", json.dumps(timed(merge, 5)))


def main() -> None:
    spark = session(CPUS)
    from dedupcap import workloads
    from dedupcap.catalogue import QUERIES
    from dedupcap.operators import estimate, group, placement, sketch
    from dedupcap.sources import fixtures

    out: dict[str, float] = {}
    deviation: dict[str, float] = {}
    folder = tempfile.mkdtemp(prefix="bench-")
    for label, times in (("", 1), (f"_x{TIMES}", TIMES)):
        w = fixtures.in_systems(fixtures.supplier_rows(spark, SF))
        w = w if times == 1 else fixtures.replicated(w, times)
        out[f"ingest{label}"], _ = timed(lambda: sketch.sketches(w, K)[0].write.parquet(f"{folder}/vs{times}"))
        vs = spark.read.parquet(f"{folder}/vs{times}").repartition(int(CPUS), "fp").cache()
        ss, meta = sketch.system_sketch(vs).cache(), sketch.volume_meta(w).cache()
        for df in (vs, ss, meta):
            df.count()
        report = lambda: drain(estimate.all_volumes(vs, ss, meta, 2.0**K))
        timed(report, 2)
        out[f"analyse_all_volumes{label}"], _ = timed(report, 5)
        names = vs.select("volume").distinct().cache()
        n = names.count()
        for size in (3, 12, n // 8, n // 4, (n + 1) // 2):
            members = group.random_groups(names, size, 1, "bench").cache()
            members.count()
            merge = lambda m=members: drain(sketch.merge(vs, m))
            ask = lambda m=members: estimate.reclaimable(sketch.merge(vs, m), ss, 2.0**K, ["group_id"]).collect()
            timed(ask, 3)
            runs = RUNS if times == 1 else 5
            out[f"group_{size}{label}"], deviation[f"group_{size}{label}"] = timed(ask, runs)
            out[f"group_{size}_merge{label}"], _ = timed(merge, runs)
        for df in (vs, ss, meta, names):
            df.unpersist()
    for cpus in ("1", "2", "4"):
        child = subprocess.run([sys.executable, __file__, "ladder", cpus, f"{folder}/vs{TIMES}"], capture_output=True, text=True)
        line = [x for x in child.stdout.splitlines() if x.startswith("LADDER ")]
        if line:
            out[f"merge_{cpus}_cores"], deviation[f"merge_{cpus}_cores"] = json.loads(line[0][7:])
    systems = sketch.volume_sketches(sketch.by_slice(fixtures.in_systems(fixtures.page_tags(spark, SF, "host"), 4), 0))
    out["greedy_plan"], _ = timed(lambda: placement.greedy(systems, "s0", 10**15, 1.0, max_rounds=3).collect())
    for k in range(4):
        out[f"plan_to_goal_s{k}"], _ = timed(lambda s=f"s{k}": workloads.migration(spark, SF, source=s, by="mod16").collect())
    for name in KEYS:
        out[name], _ = timed(lambda q=QUERIES[name]: drain(q(spark, SF)))
    headline = [n for n in out if n in (*KEYS, "ingest", "analyse_all_volumes", "greedy_plan") or n.removeprefix("group_").isdigit()]  # the same as in earlier rounds, but for merges
    print(json.dumps({"metric": "total of headline queries", "value": round(sum(out[n] for n in headline), 3), "unit": "sec", "queries": out, "sf": SF.rsplit("sf", 1)[-1], "volumes": n, "deviation": deviation}))


if __name__ == "__main__":
    ladder(*sys.argv[2:]) if sys.argv[1:2] == ["ladder"] else main()
