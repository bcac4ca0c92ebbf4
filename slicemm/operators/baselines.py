"""Baselines that treat whole rows, whole columns or large tiles alike."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..config import EngineConfig
from ..plans.kernel_table import KernelTable
from . import dense_path, sparse_path
from .matrix import RelMatrix, canonical
from .multiply import multiply


def with_class(m: DataFrame, threshold: int) -> DataFrame:
    """Cells with `heavy`: does their row have at least `threshold` non-zeros?"""
    counts = m.groupBy("row").agg((F.count(F.lit(1)) >= threshold).alias("heavy"))
    return m.join(counts, "row")


def coarse_partition(a: RelMatrix, b: RelMatrix, threshold: int, cfg: EngineConfig = EngineConfig(), semiring: str = "plus_times") -> DataFrame:
    """Rows of either operand are heavy or light as a whole: heavy times heavy as dense blocks, the rest sparse."""
    x, y = with_class(a.df, threshold), with_class(b.df, threshold)
    a, b = a.sized(), b.sized()
    if semiring == "or_and":
        x, y = (m.withColumn("v", F.when(F.col("v") != 0, 1.0).otherwise(0.0)) for m in (x, y))
    cells = lambda m, heavy: m.where(F.col("heavy") == heavy).select("row", "col", "v")
    cfg = cfg.fitted(max(a.n_cols, b.n_cols))
    parts = [
        dense_path.block_gemm(cells(x, True), cells(y, True), cfg),
        sparse_path.join_aggregate(cells(x, True), cells(y, False)),
        sparse_path.join_aggregate(cells(x, False), y.select("row", "col", "v")),
    ]
    out = parts[0].unionByName(parts[1]).unionByName(parts[2])  # no output cell has two parts: its row and column are each of one class
    return out.withColumn("v", F.when(F.col("v") != 0, 1.0).otherwise(0.0)) if semiring == "or_and" else out


def heavy_light_self(a: RelMatrix, threshold: int, cfg: EngineConfig = EngineConfig()) -> DataFrame:
    """Self product: columns with many non-zeros through dense blocks, the others by expansion in the same tasks."""
    a = a.sized()
    counts = a.df.groupBy("col").agg((F.count(F.lit(1)) < threshold).alias("light"))
    m = a.df.join(counts, "col")
    return dense_path.block_gemm(m, m, cfg.fitted(a.n_cols), light="light")


def big_tile(a: RelMatrix, b: RelMatrix, tile: int = 1024, cfg: EngineConfig = EngineConfig()) -> DataFrame:
    """Ablation: large square tiles, each sparse or dense by itself."""
    coarse = replace(cfg, m_r=tile, n_r=tile, k_c=tile, ablate=cfg.ablate | {"pairwise"})
    return multiply(a, b, coarse, mode="hybrid", table=KernelTable.closed_form(cfg.buckets))


def row_spgemm_auto(a: RelMatrix, b: RelMatrix) -> DataFrame:
    """Row-wise sparse product with the smaller operand transposed: the larger one drives."""
    if a.df.count() < b.df.count():
        c = sparse_path.rowwise_spgemm(b.df, a.df)
        return c.select(F.col("col").alias("row"), F.col("row").alias("col"), "v")
    return sparse_path.rowwise_spgemm(a.df, b.df)


def boolean_product(a: RelMatrix, b: RelMatrix) -> DataFrame:
    """Join-project: which rows meet at all."""
    return sparse_path.join_aggregate(a.df, b.df, "or_and")


def fastest(runs: DataFrame) -> DataFrame:
    """Per workload, the baseline with the least time; runs(workload, method, seconds)."""
    return runs.groupBy("workload").agg(F.min_by("method", F.struct("seconds", "method")).alias("method"), F.min("seconds").alias("seconds"))


def same_cells(c: DataFrame, d: DataFrame) -> DataFrame:
    """One row: cells on one side only, and the largest difference."""
    c, d = canonical(c), canonical(d)
    j = c.withColumnRenamed("v", "x").join(d.withColumnRenamed("v", "y"), ["row", "col"], "full")
    return j.agg(F.count_if(F.col("x").isNull() | F.col("y").isNull()).alias("unmatched"), F.coalesce(F.max(F.abs(F.col("x") - F.col("y"))), F.lit(0.0)).alias("max_abs"), F.coalesce(F.max(F.try_divide(F.abs(F.col("x") - F.col("y")), F.abs(F.col("y")))), F.lit(0.0)).alias("max_rel"))
