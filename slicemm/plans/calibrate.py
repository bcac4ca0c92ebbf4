"""One-time calibration: strip width, band, kernel tournament, and the least dense work that pays.  Timings run in tasks."""

from __future__ import annotations

import time

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession

from ..functions import kernels
from .kernel_table import KERNELS, KernelTable


def best_of(f, runs: int = 3) -> float:
    out = []
    for _ in range(runs):
        began = time.perf_counter()
        f()
        out.append(time.perf_counter() - began)
    return min(out)


def tune_kc(n: int = 4096, widths: tuple[int, ...] = (16, 32, 64, 128, 256, 512, 1024, 2048, 4096)) -> tuple[int, dict[int, float]]:
    """Strip width with the least time for a dense n x n product, strip by strip."""
    x = np.ones((n, n))
    seconds = {}
    for k in (w for w in widths if w <= n):
        seconds[k] = best_of(lambda k=k: sum(x[:64, s : s + k] @ x[:, s : s + k].T for s in range(0, n, k)))
    return min(seconds, key=seconds.get), seconds


def tune_band(n: int = 4096, k_c: int = 512, bands: tuple[int, ...] = (64, 128, 256, 512, 1024, 2048, 4096)) -> tuple[int, dict[int, float]]:
    """Rows of a tile: here the band plays the part of the column block of a cache-level product."""
    x = np.ones((n, min(n, k_c)))
    seconds = {b: best_of(lambda b=b: [x[:256] @ x[s : s + b].T for s in range(0, n, b)]) for b in bands if b <= n}
    return min(seconds, key=seconds.get), seconds


def tournament(spark: SparkSession, buckets: int = 100, n: int = 256, k_c: int = 64, grid: int | None = None, runs: int = 2, seed: int = 1) -> np.ndarray:
    """seconds[kernel, a, b] of one strip pair of n rows at densities (a+1)/buckets and (b+1)/buckets.

    grid: densities measured per side; the others are interpolated in the logarithm.  Task (a, b) times all four kernels.
    """
    at = np.unique(np.linspace(0, buckets - 1, min(grid or buckets, buckets)).round().astype(int))
    jobs = spark.createDataFrame([(int(i), int(j)) for i in at for j in at], "a int, b int").repartition(spark.sparkContext.defaultParallelism)

    def run(batches):
        for batch in batches:
            rows = []
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                rng = np.random.default_rng(seed + a * 1000 + b)
                x, y = (rng.random((n, k_c)) * (rng.random((n, k_c)) < (d + 1) / buckets) for d in (a, b))
                work = {"SS": lambda: kernels.kernel_ss(x, y), "SD": lambda: kernels.kernel_sd(x, y), "DS": lambda: kernels.kernel_ds(x, y), "DD": lambda: kernels.kernel_dd(x, y)}  # noqa: B023
                rows += [(a, b, KERNELS.index(k), best_of(f, runs)) for k, f in work.items()]
            columns = list(zip(*rows, strict=True)) or [[], [], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.int32(), pa.int32(), pa.float64()), strict=True)], names=["a", "b", "kernel", "seconds"])

    measured = np.zeros((4, len(at), len(at)))
    place = {int(d): i for i, d in enumerate(at)}
    for a, b, k, s in jobs.mapInArrow(run, "a int, b int, kernel int, seconds double").collect():  # 4 * grid**2 rows
        measured[k, place[a], place[b]] = s
    full, logs = np.arange(buckets), np.log(np.maximum(measured, 1e-9))
    rows = np.apply_along_axis(lambda v: np.interp(full, at, v), 1, logs)
    return np.exp(np.apply_along_axis(lambda v: np.interp(full, at, v), 2, rows))


def tune_min_dense(spark: SparkSession, n: int = 1024, densities: tuple[float, ...] = (0.02, 0.05, 0.1, 0.2, 0.5)) -> float:
    """Multiplications at the first density from which the dense route stays faster than the join-aggregate."""
    from ..config import EngineConfig
    from ..functions.patterns import pattern
    from ..operators.matrix import RelMatrix
    from ..operators.multiply import multiply
    from .measures import time_multiply

    found = None
    for d in densities:
        m = RelMatrix(pattern(spark, "uniform", max(1, round(100 * d)), n).where(f"pmod(xxhash64(row, col), 1000) < {round(1000 * d / max(0.01, round(d, 2)))}").persist(), n, n)
        dense, sparse = (time_multiply(lambda mode=mode, m=m: multiply(m, m, EngineConfig(), mode=mode), 1) for mode in ("dense_only", "spgemm"))
        m.df.unpersist()
        if dense < sparse:
            found = d if found is None else found
        else:
            found = None
    return float("inf") if found is None else float(n) ** 3 * found * found


def calibrate(spark: SparkSession, path: str, buckets: int = 100, n: int = 256, grid: int = 12, route_rows: int = 1024) -> KernelTable:
    """Tournament, closure, the least dense work that pays, and one metadata file, which multiply() reads where the session's
    spark.slicemm.calibration names it."""
    table = KernelTable.measured(tournament(spark, buckets, n, grid=grid))
    table = KernelTable(table.kernel, tune_min_dense(spark, route_rows))
    table.save(path, note=f"rows {n}, grid {grid}")
    return table


def sweep_buckets(spark: SparkSession, counts: tuple[int, ...] = (2, 10, 50, 100, 200), n: int = 128) -> dict[int, float]:
    """Largest border loss of the closed-form table for each number of classes."""
    from .measures import border_loss

    return {b: border_loss(tournament(spark, b, n, grid=8), KernelTable.closed_form(b)) for b in counts}
