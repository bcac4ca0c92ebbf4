"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import math
import os
import sys
import tempfile
import time
from pathlib import Path
from statistics import median

ROOT = str(Path(__file__).resolve().parent)
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, os.environ.get("PYTHONPATH")) if x)

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
MATRICES = tuple(os.environ.get("BENCH_MATRICES", "SP UH SD CS EM OP").split())


def main() -> None:
    from pyspark.sql import SparkSession

    from slicemm.config import EngineConfig
    from slicemm.operators.multiply import CALIBRATION, multiply
    from slicemm.operators.sparse_path import join_aggregate
    from slicemm.plans import calibrate
    from slicemm.plans.kernel_table import KernelTable
    from slicemm.sources.io import sink_noop
    from slicemm.workloads import matrix

    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g")).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    # the least dense work that pays on this machine, measured once as `calibrate` does, and read by every product
    limit = calibrate.tune_min_dense(spark)
    path = f"{tempfile.mkdtemp()}/table.json"
    KernelTable(KernelTable.closed_form(EngineConfig().buckets).kernel, limit).save(path)
    spark.conf.set(CALIBRATION, path)

    seconds: dict[str, float] = {}

    def timed(name, make, runs=2):
        best = float("inf")
        for _ in range(runs):
            began = time.perf_counter()
            sink_noop(make())
            best = min(best, time.perf_counter() - began)
        seconds[name] = round(best, 3)

    for name in MATRICES:
        m = matrix(spark, SF, name)
        m.df.persist().count()
        timed(f"auto_{name}", lambda m=m: multiply(m, m))
        timed(f"plain_{name}", lambda m=m: join_aggregate(m.df, m.df))
        m.df.unpersist()
    m = matrix(spark, SF, "SP")
    timed("q1_end_to_end", lambda: multiply(m, m))
    timed("q2_value_filter", lambda: (lambda x: multiply(x, x))(m.where("v >= 60")))
    timed("q3_band_filter", lambda: (lambda x: multiply(x, x))(m.where("abs(20 * row - col) <= 2000")))
    timed("q4_hash_rows", lambda: (lambda x: multiply(x, x))(m.where("((row * 2654435761) % 4294967296) div 65536 % 4 = 0")))
    speedups = [seconds[f"plain_{n}"] / seconds[f"auto_{n}"] for n in MATRICES]
    print(json.dumps({"metric": "products_total", "value": round(sum(v for k, v in seconds.items() if not k.startswith("plain_")), 3), "unit": "sec", "queries": seconds, "sf": Path(SF).name, "mean_speedup_over_plain": round(sum(speedups) / len(speedups), 3), "median_speedup": round(median(speedups), 3), "geometric_mean_speedup": round(math.exp(sum(map(math.log, speedups)) / len(speedups)), 3), "share_below_1": round(sum(s < 1 for s in speedups) / len(speedups), 3), "min_dense": limit if math.isfinite(limit) else None}))


if __name__ == "__main__":
    main()
