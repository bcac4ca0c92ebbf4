"""Multiplications expected on either route, and the plan that follows.

Slices are folded to (strip, bucket) histograms first.  Every term of the estimate is a product of a sum over left slices
and one over right slices, so the folded figures equal those over all slice pairs, at the cost of buckets**2 rows a strip.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..config import EngineConfig
from ..operators.layout import histogram
from .kernel_table import KernelTable


def folded_pairs(left: DataFrame, right: DataFrame) -> DataFrame:
    """Bucket pairs of each strip with sums of both sides."""
    a = histogram(left).select("strip", F.col("bucket").alias("a"), F.col("slices").alias("sa"), F.col("nnz").alias("na"), F.col("n_sub").alias("ha"), "width")
    b = histogram(right).select("strip", F.col("bucket").alias("b"), F.col("slices").alias("sb"), F.col("nnz").alias("nb"), F.col("n_sub").alias("hb"))
    return a.join(b, "strip")


def cost_of(kernel: Column) -> Column:
    na, nb, ha, hb, w = (F.col(c).cast("double") for c in ("na", "nb", "ha", "hb", "width"))
    return F.when(kernel == "SS", na * nb / w).when(kernel == "SD", na * hb).when(kernel == "DS", ha * nb).otherwise(ha * hb * w)


def pair_costs(left: DataFrame, right: DataFrame, table: KernelTable) -> DataFrame:
    """(strip, a, b, kernel, pairs, cost, all_dense) from two slice tables; all_dense: the cost if no pair were sparse."""
    kernel, dense = (t.kernel_column(F.col("a"), F.col("b")) for t in (table, table.without("SS")))
    pairs = folded_pairs(left, right).withColumns({"kernel": kernel, "_dense": dense})
    return pairs.select("strip", "a", "b", "kernel", (F.col("sa") * F.col("sb")).alias("pairs"), cost_of(F.col("kernel")).alias("cost"), cost_of(F.col("_dense")).alias("all_dense"))


def totals(costs: DataFrame) -> DataFrame:
    """One row: dense_m, sparse_m, slice pairs by kernel, and all_dense_m."""
    of = lambda c, k: F.coalesce(F.sum(F.when(F.col("kernel") == k, F.col(c))), F.lit(0))
    return costs.agg(
        F.coalesce(F.sum(F.when(F.col("kernel") != "SS", F.col("cost"))), F.lit(0.0)).alias("dense_m"),
        of("cost", "SS").cast("double").alias("sparse_m"),
        *[of("pairs", k).cast("long").alias(f"pairs_{k.lower()}") for k in ("SS", "SD", "DS", "DD")],
        F.coalesce(F.sum("all_dense"), F.lit(0.0)).alias("all_dense_m"),
    )


def estimate(left: DataFrame, right: DataFrame, table: KernelTable) -> DataFrame:
    """One row: dense_m, sparse_m, and slice pairs by kernel."""
    return totals(pair_costs(left, right, table)).drop("all_dense_m")


def exact_products(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: partial products of A times B transposed, by column counts."""
    x = a.groupBy("col").agg(F.count(F.lit(1)).alias("x"))
    y = b.groupBy("col").agg(F.count(F.lit(1)).alias("y"))
    return x.join(y, "col").agg(F.coalesce(F.sum(F.col("x") * F.col("y")), F.lit(0)).alias("products"))


@dataclass(frozen=True)
class Plan:
    """mode: hybrid, dense_only, sparse_only (own routes), gemm, spgemm (the plain products it falls back to)."""

    mode: str
    reason: str
    dense_m: float
    sparse_m: float
    all_dense_m: float
    volume: float


def choose(dense_m: float, sparse_m: float, all_dense_m: float, volume: float, cfg: EngineConfig, table: KernelTable) -> Plan:
    """The two guards, then the two fallbacks."""
    limit = max(cfg.min_dense, table.min_dense)
    fall_back = "fallback" not in cfg.ablate
    if dense_m < limit or dense_m == 0:
        return Plan("spgemm" if fall_back else "sparse_only", "dense work below the limit", dense_m, sparse_m, all_dense_m, volume)
    if sparse_m < cfg.sparse_ratio * dense_m:
        if fall_back and all_dense_m > cfg.full_ratio * volume:
            return Plan("gemm", "nearly every position is multiplied", dense_m, sparse_m, all_dense_m, volume)
        return Plan("dense_only", "little sparse work", dense_m, sparse_m, all_dense_m, volume)
    return Plan("hybrid", "both routes have work", dense_m, sparse_m, all_dense_m, volume)


def plan(left: DataFrame, right: DataFrame, volume: float, cfg: EngineConfig, table: KernelTable) -> Plan:
    """left, right: slice tables.  One row reaches the driver."""
    now = totals(pair_costs(left, right, table)).first()
    return choose(now.dense_m, now.sparse_m, now.all_dense_m, volume, cfg, table)
