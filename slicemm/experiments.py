"""Experiments that return run logs rather than products: methods by workload, steps, thread counts, memory."""

from __future__ import annotations

import time
from dataclasses import replace
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .config import EngineConfig
from .functions import patterns
from .operators import baselines, dense_path, layout, sparse_path
from .operators.matrix import RelMatrix
from .operators.multiply import multiply, prepare
from .plans import cost, measures
from .plans.kernel_table import KernelTable
from .sources.io import sink_noop
from .workloads import matrix

METHODS = {
    "auto": lambda a, b: multiply(a, b),
    "spgemm": lambda a, b: sparse_path.join_aggregate(a.df, b.df),
    "gemm": lambda a, b: dense_path.block_gemm(a.df, b.df, EngineConfig()),
    "coarse_partition": lambda a, b: baselines.coarse_partition(a, b, 60),
}
LOG = "workload string, method string, step string, seconds double"


def timed(make, runs: int = 1) -> float:
    out = []
    for _ in range(runs):
        began = time.perf_counter()
        sink_noop(make())
        out.append(time.perf_counter() - began)
    return median(out)


def pattern_grid(spark: SparkSession, n: int = 256, pairs: list | None = None, methods: tuple[str, ...] = tuple(METHODS), runs: int = 1) -> DataFrame:
    """Run log over pattern pairs (all 48 x 48 by default)."""
    every = patterns.grid()
    rows = []
    for left, right in pairs or [(p, q) for p in every for q in every]:
        a, b = (RelMatrix(patterns.pattern(spark, *p, n, seed=s), n, n) for p, s in ((left, 42), (right, 43)))
        rows += [(f"{left[0]} {left[1]} x {right[0]} {right[1]}", k, "all", timed(lambda k=k, a=a, b=b: METHODS[k](a, b), runs)) for k in methods]
    return spark.createDataFrame(rows, LOG)


def real_matrices(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("SP", "SD", "CS", "UH", "EM", "OP"), methods: tuple[str, ...] = ("auto", "spgemm"), runs: int = 1) -> DataFrame:
    """Run log of self products of the given tables' matrices."""
    rows = []
    for name in names:
        m = matrix(spark, sf_dir, name)
        m.df.persist().count()
        rows += [(name, k, "all", timed(lambda k=k, m=m: METHODS[k](m, m), runs)) for k in methods]
        m.df.unpersist()
    return spark.createDataFrame(rows, LOG)


def steps(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(dim, step, seconds): subrow index, slice index, estimate, multiply, each with its input kept."""
    m = matrix(spark, sf_dir, name).sized()
    cfg, table = EngineConfig().fitted(m.n_cols), KernelTable.closed_form()
    m.df.persist().count()
    rows, dim = [], max(m.n_rows, m.n_cols)
    sub = layout.subrows(m.df, cfg.k_c)
    rows.append((dim, "subrow", timed(lambda: sub)))
    kept = sub.persist()
    kept.count()
    rows.append((dim, "slice", timed(lambda: layout.slices(kept, cfg.m_r, cfg, m.n_cols).unionByName(layout.slices(kept, cfg.n_r, cfg, m.n_cols)))))
    sl = [layout.slices(kept, h, cfg, m.n_cols).persist() for h in (cfg.m_r, cfg.n_r)]
    for s in sl:
        s.count()
    rows.append((dim, "estimate", timed(lambda: cost.estimate(*sl, table))))
    rows.append((dim, "multiply", timed(lambda: multiply(m, m))))
    for df in (m.df, kept, *sl):
        df.unpersist()
    return spark.createDataFrame(rows, "dim long, step string, seconds double")


def memory(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("SP", "UH", "EM")) -> DataFrame:
    """Bytes of each structure of the compressed operand, by matrix."""
    out = None
    for name in names:
        part = measures.memory_model(matrix(spark, sf_dir, name), EngineConfig()).select(F.lit(name).alias("matrix"), "structure", "bytes")
        out = part if out is None else out.union(part)
    return out


def recalibrated(spark: SparkSession, sf_dir: str, name: str = "UH") -> DataFrame:
    """One row: cells that differ when the plan comes from another machine's table; none may."""
    m = matrix(spark, sf_dir, name)
    other = KernelTable.closed_form(20)
    return baselines.same_cells(multiply(m, m, replace(EngineConfig(), buckets=20, m_r=8, n_r=8), mode="hybrid", table=other), multiply(m, m, mode="hybrid"))


def prepared_reuse(spark: SparkSession, sf_dir: str, name: str = "UH") -> tuple[float, float]:
    """Seconds to lay an operand out, and to read its kept layout again."""
    m = matrix(spark, sf_dir, name).sized()
    cfg = EngineConfig().fitted(m.n_cols)
    first = timed(lambda: prepare(m, cfg.m_r, cfg).cells)
    kept = prepare(m, cfg.m_r, cfg).persist()
    kept.cells.count()
    again = timed(lambda: kept.cells)
    kept.unpersist()
    return first, again


QUERIES = {
    "W1_run_log": lambda s, d: pattern_grid(s, 64, [(("uniform", 10), ("block_16", 50)), (("random_column", 1), ("uniform", 50))], ("auto", "spgemm")).select("workload", "method", (F.col("seconds") > 0).alias("measured")),
    "W4_other_table": recalibrated,
    "W5_end_to_end": lambda s, d: real_matrices(s, d, ("UH",)).select("workload", "method", (F.col("seconds") > 0).alias("measured")),
    "W8_steps": lambda s, d: measures.breakdown(steps(s, d, "UH")).select("large", "step", (F.col("percent") > 0).alias("measured")),
    "W9_memory": lambda s, d: memory(s, d, ("UH",)),
}
SQL = {
    "W1_run_log": "select w as workload, m as method, true as measured from (values ('uniform 10 x block_16 50'), ('random_column 1 x uniform 50')) x(w), (values ('auto'), ('spgemm')) y(m)",
    "W4_other_table": "select cast(0 as bigint) as unmatched, 0.0::double as max_abs, 0.0::double as max_rel",
    "W5_end_to_end": "select 'UH' as workload, m as method, true as measured from (values ('auto'), ('spgemm')) y(m)",
    "W8_steps": "select false as large, s as step, true as measured from (values ('subrow'), ('slice'), ('estimate'), ('multiply')) y(s)",
}
