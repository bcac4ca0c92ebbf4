"""Relational matrices: one row per non-zero, (row, col, v)."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class RelMatrix:
    """df holds row LONG, col LONG, v; n_rows and n_cols are the dimensions where they are known."""

    df: DataFrame
    n_rows: int | None = None
    n_cols: int | None = None

    @staticmethod
    def of(df: DataFrame, row: Column | str, col: Column | str, value: Column | str = "1.0d", dims: tuple[int, int] | None = None) -> RelMatrix:
        """Build from any table: cells that occur twice are summed; rows with a null index have no cell."""
        expr = lambda e: F.expr(e) if isinstance(e, str) else e
        cells = df.select(expr(row).cast("long").alias("row"), expr(col).cast("long").alias("col"), expr(value).alias("v"))
        return RelMatrix(canonical(cells.where("row is not null and col is not null")), *(dims or (None, None)))

    def where(self, condition: Column | str) -> RelMatrix:
        return replace(self, df=self.df.where(condition))

    @property
    def t(self) -> RelMatrix:
        return transpose(self)

    def sized(self) -> RelMatrix:
        """With dimensions: one aggregate where they aren't known yet."""
        if self.n_rows is not None and self.n_cols is not None:
            return self
        r, c = self.df.agg(F.coalesce(F.max("row") + 1, F.lit(0)), F.coalesce(F.max("col") + 1, F.lit(0))).first()
        return replace(self, n_rows=self.n_rows or r, n_cols=self.n_cols or c)


COMBINE = {"sum": F.sum, "min": F.min, "max": F.max, "or": lambda c: F.max(c)}


def canonical(df: DataFrame, combine: str = "sum") -> DataFrame:
    """One row per cell."""
    return df.groupBy("row", "col").agg(COMBINE[combine]("v").alias("v"))


def value_policy(df: DataFrame, zeros: str = "keep", nulls: str = "reject", nonfinite: str = "sparse") -> DataFrame:
    """What explicit zeros, null and non-finite values do: keep or drop; reject (an error on evaluation) or skip."""
    v = F.col("v")
    if nulls == "skip":
        df = df.where(v.isNotNull())
    elif nulls == "reject":
        df = df.withColumn("v", F.coalesce(v, F.raise_error(F.lit("null value in a matrix")).cast("double")))
    odd = F.isnan(v.cast("double")) | (F.abs(v.cast("double")) == float("inf"))
    if nonfinite == "reject":
        df = df.withColumn("v", F.when(odd, F.raise_error(F.lit("non-finite value in a matrix")).cast("double")).otherwise(v))
    elif nonfinite == "skip":
        df = df.where(~odd)
    return df.where(v != 0) if zeros == "drop" else df


def profile(m: RelMatrix) -> DataFrame:
    """One row: dimensions, non-zeros, density, smallest value, non-finite values."""
    d = F.col("v").cast("double")
    out = m.df.agg(
        F.coalesce(F.max("row") + 1, F.lit(0)).alias("n_rows"),
        F.coalesce(F.max("col") + 1, F.lit(0)).alias("n_cols"),
        F.count(F.lit(1)).alias("nnz"),
        F.min(d).alias("low"),
        F.coalesce(F.max(F.abs(d)), F.lit(0.0)).alias("most"),
        F.count_if(F.isnan(d) | (F.abs(d) == float("inf"))).alias("odd"),
        F.count_if(d.isNull()).alias("nulls"),
        F.coalesce(F.min(F.least("row", "col")), F.lit(0)).alias("least_index"),
        F.coalesce(F.min("col"), F.lit(0)).alias("least_col"),
        F.coalesce(F.max("col"), F.lit(-1)).alias("most_col"),
    )
    if m.n_rows is not None and m.n_cols is not None:
        out = out.withColumns({"n_rows": F.lit(m.n_rows).cast("long"), "n_cols": F.lit(m.n_cols).cast("long")})
    return out.withColumn("density", F.coalesce(F.try_divide("nnz", F.col("n_rows").cast("double") * F.col("n_cols")), F.lit(0.0)))


def nnz_histogram(m: RelMatrix, axis: str = "row") -> DataFrame:
    """(nnz, lines): how many rows or columns have so many non-zeros."""
    return m.df.groupBy(axis).agg(F.count(F.lit(1)).alias("nnz")).groupBy("nnz").agg(F.count(F.lit(1)).alias("lines"))


def transpose(m: RelMatrix) -> RelMatrix:
    return RelMatrix(m.df.select(F.col("col").alias("row"), F.col("row").alias("col"), "v"), m.n_cols, m.n_rows)


def cheaper_transpose(a: RelMatrix, b: RelMatrix) -> str:
    """The operand with fewer non-zeros is the one to transpose."""
    return "left" if a.df.count() < b.df.count() else "right"


def to_csr(m: RelMatrix) -> DataFrame:
    """Row-compressed: (row, cols, vals), columns ascending."""
    packed = m.df.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("col", "v"))).alias("e"))
    return packed.select("row", F.col("e.col").alias("cols"), F.col("e.v").alias("vals"))


def from_csr(df: DataFrame) -> RelMatrix:
    return RelMatrix(df.select("row", F.inline(F.arrays_zip("cols", "vals")).alias("col", "v")))
