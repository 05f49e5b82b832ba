"""Headline timings: one JSON line. Directory and cores come from BENCH_SF_DIR and BENCH_CPUS.

With --scaling, further JSON lines: strong scaling (all records on 1, 2, 4, 8 cores), weak scaling
(records in step with cores) and data scaling (1/8 to all records), each run in a process of its
own for the number of cores it has.
"""

import json
import os
import subprocess
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
# workers import the package too
os.environ["PYTHONPATH"] = os.pathsep.join([HERE, *filter(None, [os.environ.get("PYTHONPATH")])])


def session(cpus: str):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", str(2 * int(cpus)))
        .config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def discover(spark, sf: str, share: float, cpus: int) -> tuple[int, float]:
    """(records, seconds) of range motifs with known sets: records of 4,096 bits, 32 lanes of 2^25 slots, 4 sets.

    The records' slots are made and written first; only the scoring of every record is timed.
    """
    from pyspark.sql import functions as F

    from rangesieve.operators import motifs
    from rangesieve.sources.planted import CONFIG_ZERO, centres, plant
    from rangesieve.sources.tables import committed, load
    from rangesieve.spec import FilterSpec

    spec = FilterSpec(k=32, slot_bits=25, record_bits=4096, n_sets=4)
    rows = load(spark, sf, "lineitem").select(F.xxhash64("*").alias("rid")).where(F.pmod(F.xxhash64("rid"), F.lit(1000)) < round(1000 * share))
    slots = committed(plant(rows.repartition(4 * cpus), "rid", F.pmod("rid", F.lit(4)), CONFIG_ZERO, spec), "bench")
    n, known = slots.count(), centres(spark, CONFIG_ZERO, spec)
    motifs.frozen(slots.limit(1000), known, spec).write.format("noop").mode("overwrite").save()
    began = time.time()
    motifs.frozen(slots, known, spec).write.format("noop").mode("overwrite").save()
    return n, time.time() - began


def line(metric: str, sf: str, cpus: int, share: float, n: int, seconds: float) -> str:
    return json.dumps({
        "metric": metric, "value": round(seconds, 3), "unit": "sec", "sf": sf, "cpus": cpus, "share": share, "records": n,
        "records_per_second": round(n / seconds), "megabits_per_second": round(n * 4096 / seconds / 1e6, 1),
    })


def scaling(sf: str) -> None:
    runs = [("strong", c, 1.0) for c in (1, 2, 4, 8)] + [("weak", c, c / 8) for c in (1, 2, 4, 8)] + [("data", 8, x) for x in (0.125, 0.25, 0.5, 1.0)]
    for metric, cpus, share in runs:
        done = subprocess.run([sys.executable, os.path.abspath(__file__), "--one", metric, str(cpus), str(share)], capture_output=True, text=True, env=os.environ | {"BENCH_SF_DIR": sf})
        print((done.stdout.strip().splitlines() or [done.stderr[-500:]])[-1], flush=True)


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    if sys.argv[1:] == ["--scaling"]:
        return scaling(sf)
    if sys.argv[1:2] == ["--one"]:
        metric, cpus, share = sys.argv[2], int(sys.argv[3]), float(sys.argv[4])
        spark = session(str(cpus))
        print(line(metric, sf, cpus, share, *discover(spark, sf, share, cpus)))
        return spark.stop()

    from rangesieve.plans import catalog

    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = session(cpus)
    found = catalog.queries()
    times = {}
    for name in ("q_near_dedup_docs", "q_exact_dedup", "q_bloom_dedup", "q_motifs_frozen", "q_error_summary", "q_star_after_dedup"):
        began = time.time()
        found[name](spark, sf).write.format("noop").mode("overwrite").save()
        times[name] = round(time.time() - began, 3)
    n, seconds = discover(spark, sf, 1.0, int(cpus))
    times["range_motifs_4096_bits"] = round(seconds, 3)
    print(json.dumps({
        "metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": sf,
        "records_per_second": round(n / seconds), "megabits_per_second": round(n * 4096 / seconds / 1e6, 1), "cpus": int(cpus),
    }))
    spark.stop()


if __name__ == "__main__":
    main()
