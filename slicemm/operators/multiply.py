"""The density-adaptive product: layout, estimate, decision, two routes, one result."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import EngineConfig
from ..plans import cost
from ..plans.kernel_table import KernelTable
from ..sources.scratch import kept, let_go
from . import dense_path, layout, sparse_path
from .matrix import RelMatrix, profile, transpose

MODES = ("auto", "hybrid", "dense_only", "sparse_only", "gemm", "spgemm", "spmm")
EXACT = float(1 << 53)


@dataclass
class Prepared:
    """An operand's slices and labelled cells, kept for several products."""

    slices: DataFrame
    cells: DataFrame
    height: int

    def persist(self) -> Prepared:
        self.slices.persist(StorageLevel.MEMORY_AND_DISK)
        self.cells.persist(StorageLevel.MEMORY_AND_DISK)
        return self

    def unpersist(self) -> None:
        self.slices.unpersist()
        self.cells.unpersist()

    def write(self, path: str) -> None:
        self.cells.write.mode("overwrite").partitionBy("strip").parquet(f"{path}/cells")
        self.slices.write.mode("overwrite").parquet(f"{path}/slices")

    @staticmethod
    def read(spark, path: str, height: int) -> Prepared:
        cells = spark.read.parquet(f"{path}/cells").withColumn("strip", F.col("strip").cast("long"))
        return Prepared(spark.read.parquet(f"{path}/slices"), cells, height)


def ranks(m: RelMatrix, cfg: EngineConfig) -> DataFrame:
    """Ranked subrows of an operand, computed once and kept: slices of both heights, the estimate and both routes read them."""
    return kept(layout.ranked(layout.subrows(m.df, cfg.k_c)), "subrows")


def prepare(m: RelMatrix, height: int, cfg: EngineConfig, sub: DataFrame | None = None) -> Prepared:
    sub = layout.subrows(m.df, cfg.k_c) if sub is None else sub
    sl = layout.slices(sub, height, cfg, m.n_cols)
    return Prepared(sl, layout.label_cells(m.df, layout.label(sub, sl, height), cfg.k_c), height)


def as_abt(a: RelMatrix, b: RelMatrix, form: str) -> tuple[RelMatrix, RelMatrix]:
    """Operands such that the product is A times B transposed."""
    if form == "ABt":
        return a, b
    if form == "AB":
        return a, transpose(b)
    if form == "AtB":
        return transpose(a), transpose(b)
    raise ValueError(f"unknown form {form}")


CALIBRATION = "spark.slicemm.calibration"


def table_for(cfg: EngineConfig, table: KernelTable | None, spark: SparkSession | None = None) -> KernelTable:
    """The table given; else that of the file that `calibrate` left and the session names, if it has as many classes; else the closed form."""
    buckets = 2 if "buckets" in cfg.ablate else cfg.buckets
    path = spark.conf.get(CALIBRATION, "") if spark and table is None else ""
    if path:
        table = KernelTable.load(path)
        table = table if table.buckets == buckets else KernelTable(KernelTable.closed_form(buckets).kernel, table.min_dense)
    table = table or KernelTable.closed_form(buckets)
    return table.binary() if "pairwise" in cfg.ablate else table


def check(a: RelMatrix, b: RelMatrix) -> tuple[RelMatrix, RelMatrix, object, object]:
    with let_go(a.df.sparkSession):
        if a.df is b.df:
            pa = pb = profile(RelMatrix(a.df)).first()
        else:  # both in one job
            rows = profile(RelMatrix(a.df)).withColumn("side", F.lit(0)).unionByName(profile(RelMatrix(b.df)).withColumn("side", F.lit(1))).collect()
            pa, pb = sorted(rows, key=lambda r: r.side)
    for m, p in ((a, pa), (b, pb)):
        for declared, measured, what in ((m.n_rows, p.n_rows, "rows"), (m.n_cols, p.n_cols, "columns")):
            if declared is not None and declared < measured:
                raise ValueError(f"a matrix declared with {declared} {what} has a cell in number {measured - 1}")
    if a.n_cols is not None and b.n_cols is not None and a.n_cols != b.n_cols:
        raise ValueError(f"common dimensions differ: {a.n_cols} and {b.n_cols}")
    for p in (pa, pb):
        if p.least_index < 0:
            raise ValueError("negative index in a matrix")
    inner = max(a.n_cols or pa.n_cols, b.n_cols or pb.n_cols)
    return RelMatrix(a.df, a.n_rows or pa.n_rows, inner), RelMatrix(b.df, b.n_rows or pb.n_rows, inner), pa, pb


def multiply(a: RelMatrix, b: RelMatrix, cfg: EngineConfig = EngineConfig(), form: str = "ABt", mode: str = "auto", table: KernelTable | None = None, emit: str = "structural", semiring: str = "plus_times", prepared: tuple[Prepared | None, Prepared | None] | None = None) -> DataFrame:
    """(row, col, v) of the product; a cell exists where any pair of non-zeros meets (emit='nonzero': where v is not 0).

    prepared: layouts of the operands (of A and B transposed) from `prepare`, if they are kept for several products.

    Two small answers reach the driver (profiles, estimate); the result is lazy.  Decimal values, whole numbers whose sums
    could leave the exact range of doubles, nulls and other semirings take the join-aggregate.
    """
    if mode not in MODES:
        raise ValueError(f"unknown mode {mode}")
    a, b = as_abt(a, b, form)
    a, b, pa, pb = check(a, b)
    kinds = {m.df.schema["v"].dataType.typeName() for m in (a, b)}
    whole = kinds <= {"byte", "short", "integer", "long"}
    unfit = any(k.startswith("decimal") for k in kinds) or pa.nulls or pb.nulls or (whole and pa.most * pb.most * max(1, a.n_cols) >= EXACT)
    if semiring != "plus_times" or unfit:
        return finish(sparse_path.join_aggregate(a.df, b.df, semiring), emit)
    if prepared is None and pa.nnz and pb.nnz and (pa.least_col, pa.most_col) != (pb.least_col, pb.most_col):
        low, high = max(pa.least_col, pb.least_col), min(pa.most_col, pb.most_col)
        if low > high:  # no column occurs on both sides: nothing is left to join
            return finish(sparse_path.join_aggregate(a.df.where("false"), b.df.where("false")), emit)
        a, b = a.where(F.col("col").between(low, high)), b.where(F.col("col").between(low, high))
    cfg, table = cfg.fitted(a.n_cols), table_for(cfg, table, a.df.sparkSession)
    if mode == "auto" and cfg.min_products and cost.exact_products(a.df, b.df).first().products < cfg.min_products:
        mode = "spgemm"
    if mode == "spgemm":
        return finish(sparse_path.join_aggregate(a.df, b.df), emit)
    if mode == "spmm":
        return finish(sparse_path.spmm(a.df, b.df, b.n_rows), emit)
    odd = bool(pa.odd or pb.odd)
    if mode == "gemm" and not odd:
        return finish(dense_path.block_gemm(a.df, b.df, cfg), emit)
    left, right = prepared or (None, None)
    if left is None or right is None:
        sub = None if left is not None else ranks(a, cfg)
        left = left or prepare(a, cfg.m_r, cfg, sub)
        right = right or prepare(b, cfg.n_r, cfg, sub if sub is not None and b.df is a.df else ranks(b, cfg))
    if (left.height, right.height) != (cfg.m_r, cfg.n_r):
        raise ValueError(f"prepared for slices of {left.height} and {right.height} rows, not {cfg.m_r} and {cfg.n_r}")
    if mode == "auto":
        made = cost.plan(left.slices, right.slices, float(a.n_rows) * a.n_cols * b.n_rows, cfg, table)
        mode = made.mode
        if mode == "spgemm":
            return finish(sparse_path.join_aggregate(a.df, b.df), emit)
        if mode == "gemm" and not odd:
            return finish(dense_path.block_gemm(a.df, b.df, cfg), emit)
    structural = emit == "structural" and not (pa.low is not None and pa.low > 0 and pb.low is not None and pb.low > 0)
    out = routes(left, right, cfg, table, "dense_only" if mode == "gemm" else mode, structural, odd)
    return finish(out.withColumn("v", F.col("v").cast("long")) if whole else out, emit)


def routes(left: Prepared, right: Prepared, cfg: EngineConfig, table: KernelTable, mode: str, structural: bool = True, odd: bool = False) -> DataFrame:
    """Both routes where both have work; every pair of cells is multiplied on exactly one.

    Where both are wanted they run in the task that owns the output block, so their parts are added without a shuffle.
    """
    if mode == "sparse_only":
        return sparse_path.sparse_route(left.cells, right.cells, table.without("dense"))
    if mode == "dense_only":
        table = table.without("SS")
    return dense_path.dense_route(left.cells, right.cells, cfg, table.kernel, structural, both=mode == "hybrid" or odd)


def finish(c: DataFrame, emit: str) -> DataFrame:
    return c.where("v <> 0") if emit == "nonzero" else c


def explain_plan(a: RelMatrix, b: RelMatrix, cfg: EngineConfig = EngineConfig(), form: str = "ABt", table: KernelTable | None = None) -> DataFrame:
    """One row: the mode that multiply would choose, and the figures behind it."""
    a, b = as_abt(a, b, form)
    a, b, *_ = check(a, b)
    cfg, table = cfg.fitted(a.n_cols), table_for(cfg, table, a.df.sparkSession)
    left, right = prepare(a, cfg.m_r, cfg), prepare(b, cfg.n_r, cfg)
    p = cost.plan(left.slices, right.slices, float(a.n_rows) * a.n_cols * b.n_rows, cfg, table)
    return a.df.sparkSession.createDataFrame([(p.mode, p.reason, float(p.dense_m), float(p.sparse_m), float(p.all_dense_m), float(p.volume))], "mode string, reason string, dense_m double, sparse_m double, all_dense_m double, volume double")


def chain(matrices: list[RelMatrix], cfg: EngineConfig = EngineConfig(), **options) -> RelMatrix:
    """Product of several matrices, left to right; each intermediate result is written, measured and planned anew."""
    out = matrices[0]
    for m in matrices[1:]:
        c = multiply(out, m, cfg, form="AB", **options)
        if c.sparkSession.sparkContext.getCheckpointDir():
            c = c.checkpoint()
        out = RelMatrix(c, out.n_rows, m.n_cols)
    return out


def output_form(c: DataFrame, n_rows: int, n_cols: int, budget_bytes: int, band: int = 1024) -> tuple[str, DataFrame]:
    """Dense tiles if the whole result fits the budget as doubles, else cells."""
    return ("dense", dense_path.dense_tiles(c, band)) if n_rows * n_cols * 8 <= budget_bytes else ("sparse", c)


def grid_choice(bytes_a: int, bytes_b: int, n_rows: int, n_cols: int, strips: int, cells: int, tile: int) -> str:
    """'2d': a task owns an output block, operands are copied; '3d': one task a strip, partial results are shuffled."""
    two = bytes_a * max(1, -(-n_cols // tile)) + bytes_b * max(1, -(-n_rows // tile))
    return "2d" if two <= strips * cells * 24 else "3d"
