"""Cost and accuracy measures.  A run log is (workload, left, right, method, dtype, threads, run, step, seconds, fallback)."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import EngineConfig
from ..operators import layout
from ..operators.matrix import RelMatrix, profile
from ..sources.io import sink_noop
from . import cost
from .kernel_table import KernelTable


def time_multiply(make: Callable[[], DataFrame], runs: int = 5) -> float:
    """Median seconds of the product alone; operands are prepared before."""
    out = []
    for _ in range(runs):
        df = make()
        began = time.perf_counter()
        sink_noop(df)
        out.append(time.perf_counter() - began)
    return median(out)


def time_e2e(make: Callable[[], DataFrame], runs: int = 5) -> float:
    """Median seconds with layout, estimate and planning."""
    out = []
    for _ in range(runs):
        began = time.perf_counter()
        sink_noop(make())
        out.append(time.perf_counter() - began)
    return median(out)


def speedup(runs: DataFrame, ours: str = "auto") -> DataFrame:
    """(workload, speedup): time of the fastest other method over ours; runs(workload, method, seconds)."""
    best = F.min(F.when(F.col("method") != ours, F.col("seconds")))
    own = F.min(F.when(F.col("method") == ours, F.col("seconds")))
    return runs.groupBy("workload").agg((best / own).alias("speedup"))


def summarise(speedups: DataFrame) -> DataFrame:
    """One row from (workload, speedup, fallback): mean, shares and means above and below 1, share of fallbacks."""
    s = F.col("speedup")
    share = lambda c: F.count_if(c) / F.count(F.lit(1))
    return speedups.agg(
        F.avg(s).alias("mean"), share(s > 1).alias("share_faster"), F.avg(F.when(s > 1, s)).alias("mean_faster"),
        share(s < 1).alias("share_slower"), F.avg(F.when(s < 1, s)).alias("mean_slower"), share(F.col("fallback")).alias("share_fallback"),
    )


def mean_from_shares(p1: float, s1: float, p2: float, s2: float) -> float:
    """Mean speedup when those that are neither faster nor slower tie at 1."""
    return p1 * s1 + p2 * s2 + (1 - p1 - p2)


def breakdown(steps: DataFrame, border: int = 5000) -> DataFrame:
    """Share of each step in percent, for matrices below and from `border`; steps(workload, dim, step, seconds)."""
    total = steps.withColumn("large", F.col("dim") >= border)
    whole = total.groupBy("large").agg(F.sum("seconds").alias("_t"))
    return total.groupBy("large", "step").agg(F.sum("seconds").alias("_s")).join(whole, "large").select("large", "step", F.round(100 * F.col("_s") / F.col("_t"), 6).alias("percent"))


def density(m: RelMatrix) -> DataFrame:
    return profile(m).select("n_rows", "n_cols", "nnz", F.round("density", 8).alias("density"))


def memory_model(m: RelMatrix, cfg: EngineConfig, value_bytes: int = 8, index_bytes: int = 4) -> DataFrame:
    """(structure, bytes) of the compressed operand, its subrow and slice index, and one worker's packed slices."""
    sub = layout.subrows(m.df, cfg.k_c)
    sl = layout.slices(sub, cfg.m_r, cfg, None)
    cells = m.df.agg((F.count(F.lit(1)) * (value_bytes + index_bytes) + (F.max("row") + 2) * 8).alias("b")).select(F.lit("compressed").alias("structure"), F.col("b").alias("bytes"))
    index = sub.agg((F.count(F.lit(1)) * 3 * index_bytes).alias("b")).select(F.lit("subrow index"), "b")
    slice_index = sl.agg((F.count(F.lit(1)) * 2 * index_bytes + F.sum("n_sub") * index_bytes).alias("b")).select(F.lit("slice index"), "b")
    packed = m.df.sparkSession.range(1).select(F.lit("packed buffers"), F.lit((cfg.m_r + cfg.n_r) * cfg.k_c * value_bytes + 2 * cfg.k_c // 8).cast("long").alias("bytes"))
    return cells.union(index).union(slice_index).union(packed)


def op_counts(left: DataFrame, right: DataFrame, a: DataFrame, b: DataFrame, table: KernelTable) -> DataFrame:
    """One row: estimated multiplications of either route, and the exact number of partial products."""
    return cost.estimate(left, right, table).select("dense_m", F.round("sparse_m", 6).alias("sparse_m")).crossJoin(cost.exact_products(a, b))


def estimator_error(left: DataFrame, right: DataFrame, a: DataFrame, b: DataFrame, table: KernelTable) -> DataFrame:
    """One row: expected over exact products when every pair is taken as sparse: 1 for evenly spread columns, less for skew."""
    every = cost.estimate(left, right, table.without("dense")).select("sparse_m")
    return every.crossJoin(cost.exact_products(a, b)).select(F.round(F.col("sparse_m") / F.col("products"), 6).alias("ratio"))


def error(c: DataFrame, reference: DataFrame) -> DataFrame:
    from ..operators.baselines import same_cells

    return same_cells(c, reference)


def spark_cost(df: DataFrame) -> dict[str, int]:
    """Exchanges, joins and Python operators of the physical plan, and its Python-free spans."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {k: plan.count(k) for k in ("Exchange", "SortMergeJoin", "BroadcastHashJoin", "ShuffledHashJoin", "CartesianProduct", "FlatMapGroupsInArrow", "HashAggregate")}


def border_loss(seconds, table: KernelTable) -> float:
    """Largest share of time lost where the table picks another kernel than the fastest: seconds[kernel, a, b]."""
    import numpy as np

    i, j = np.indices(table.kernel.shape)
    return float((seconds[table.kernel, i, j] / seconds.min(0) - 1).max())
