"""Layout: subrows, slices with density buckets, labels, bucket-ordered columns, bitsets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import EngineConfig

RANK_BAND = 4096


def strip_of(k_c: int) -> Column:
    return F.expr(f"col div {k_c}")


def banded_rank(df: DataFrame, part: list[str], order: str, band: int = RANK_BAND, name: str = "rank") -> DataFrame:
    """Exact 0-based rank of `order` (distinct within `part`) without a window over a whole part.

    Rows fall into bands of the order key; the running sum is over band counts, and row numbers are taken within a band.
    """
    banded = df.withColumn("_band", F.expr(f"{order} div {band}"))
    counts = banded.groupBy(*part, "_band").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*part).orderBy("_band").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select(*part, "_band", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    local = F.row_number().over(Window.partitionBy(*part, "_band").orderBy(order)) - 1
    return banded.withColumn("_local", local).join(base, [*part, "_band"]).withColumn(name, F.col("_base") + F.col("_local")).drop("_band", "_local", "_base")


def subrows(cells: DataFrame, k_c: int) -> DataFrame:
    """One row per non-empty subrow: (row, strip, nnz, odd)."""
    v = F.col("v").cast("double")
    return cells.groupBy("row", strip_of(k_c).alias("strip")).agg(F.count(F.lit(1)).alias("nnz"), F.max(F.isnan(v) | (F.abs(v) == float("inf"))).alias("odd"))


def subrow_ranges(cells: DataFrame, k_c: int) -> DataFrame:
    """Subrows with their places [start, end) in row-major order of the non-zeros, as a compressed index would hold them."""
    sub = cells.groupBy("row", strip_of(k_c).alias("strip")).agg(F.count(F.lit(1)).alias("nnz"))
    per_row = sub.groupBy("row").agg(F.sum("nnz").alias("_n"))
    bands = per_row.groupBy(F.expr(f"row div {RANK_BAND}").alias("_band")).agg(F.sum("_n").alias("_t"))
    upto = Window.orderBy("_band").rowsBetween(Window.unboundedPreceding, -1)  # one row per band of rows: small at any scale
    bases = bands.select("_band", F.coalesce(F.sum("_t").over(upto), F.lit(0)).alias("_base"))
    local = Window.partitionBy("_band").orderBy("row").rowsBetween(Window.unboundedPreceding, -1)
    rows = per_row.withColumn("_band", F.expr(f"row div {RANK_BAND}")).withColumn("_before", F.coalesce(F.sum("_n").over(local), F.lit(0))).join(bases, "_band").select("row", (F.col("_base") + F.col("_before")).alias("_row"))
    within = Window.partitionBy("row").orderBy("strip").rowsBetween(Window.unboundedPreceding, -1)
    start = F.col("_row") + F.coalesce(F.sum("nnz").over(within), F.lit(0))
    return sub.join(rows, "row").select("row", "strip", "nnz", start.alias("start"), (start + F.col("nnz")).alias("end"))


def skipped_subrows(cells: DataFrame, n_rows: int, n_cols: int, k_c: int) -> DataFrame:
    """Subrows there could be, subrows with non-zeros, and those skipped."""
    total = n_rows * -(-n_cols // k_c)
    return subrows(cells, k_c).agg(F.lit(total).cast("long").alias("all_subrows"), F.count(F.lit(1)).alias("filled"), (F.lit(total) - F.count(F.lit(1))).alias("skipped"))


def bucket_expr(nnz: Column, capacity: Column | int, buckets: int) -> Column:
    """floor((nnz - 1) * buckets / capacity) in whole numbers."""
    n = (nnz - 1) * buckets
    return ((n - n % capacity) / capacity).cast("int")


def ranked(sub: DataFrame) -> DataFrame:
    """Subrows with their rank among the non-empty ones of their strip, in row order: slices of any height follow from it."""
    return sub if "rank" in sub.columns else banded_rank(sub, ["strip"], "row")


def sliced(sub: DataFrame, height: int) -> DataFrame:
    """Subrows with the number of their slice: up to `height` non-empty subrows of a strip, in row order."""
    return ranked(sub).withColumn("slice", F.expr(f"rank div {height}"))


def slices(sub: DataFrame, height: int, cfg: EngineConfig, n_cols: int | None = None) -> DataFrame:
    """(strip, slice, n_sub, nnz, odd, width, bucket); width and rows are the actual ones with capacity='effective'."""
    grouped = sliced(sub, height).groupBy("strip", "slice").agg(F.count(F.lit(1)).alias("n_sub"), F.sum("nnz").alias("nnz"), F.max("odd").alias("odd"))
    width = F.least(F.lit(cfg.k_c), F.lit(n_cols) - F.col("strip") * cfg.k_c).cast("long") if n_cols else F.lit(cfg.k_c).cast("long")
    grouped = grouped.withColumn("width", width)
    capacity = F.col("n_sub") * F.col("width") if cfg.capacity == "effective" else F.lit(height * cfg.k_c).cast("long")
    buckets = 2 if "buckets" in cfg.ablate else cfg.buckets
    return grouped.withColumn("_cap", capacity).withColumn("bucket", F.least(F.lit(buckets - 1), F.expr(f"((nnz - 1) * {buckets}) div _cap")).cast("int")).drop("_cap")


def label(sub: DataFrame, sl: DataFrame, height: int) -> DataFrame:
    """Subrows with their slice and its bucket."""
    return sliced(sub, height).select("row", "strip", "slice", "nnz").join(sl.select("strip", "slice", "bucket", F.col("odd").alias("slice_odd")), ["strip", "slice"])


def label_cells(cells: DataFrame, labelled: DataFrame, k_c: int) -> DataFrame:
    """Cells with strip, slice, bucket and slice_odd of their subrow."""
    return cells.withColumn("strip", strip_of(k_c)).join(labelled.select("row", "strip", "slice", "bucket", "slice_odd"), ["row", "strip"])


def bucket_columns(labelled: DataFrame, partitions: int | None = None) -> DataFrame:
    """The right operand by column; in a column, elements ascend by bucket, so each cut-off takes a prefix."""
    by = [F.col("col")]
    dealt = labelled.repartition(partitions, *by) if partitions else labelled.repartition(*by)
    return dealt.sortWithinPartitions("col", "bucket", "row")


def bucket_offsets(labelled: DataFrame) -> DataFrame:
    """(col, bucket, start, end): places of each bucket within its column."""
    n = labelled.groupBy("col", "bucket").agg(F.count(F.lit(1)).alias("n"))
    upto = Window.partitionBy("col").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)
    return n.withColumn("end", F.sum("n").over(upto)).select("col", "bucket", (F.col("end") - F.col("n")).alias("start"), "end")


def histogram(sl: DataFrame) -> DataFrame:
    """(strip, bucket): slices, non-zeros, subrows: all that the estimator needs."""
    return sl.groupBy("strip", "bucket").agg(F.count(F.lit(1)).alias("slices"), F.sum("nnz").alias("nnz"), F.sum("n_sub").alias("n_sub"), F.max("width").alias("width"))


def bitset_words(cells: DataFrame, labelled: DataFrame, k_c: int) -> DataFrame:
    """(strip, slice, word, bits): which columns of a slice hold a non-zero, 64 columns to a word."""
    at = F.col("col") - F.col("strip") * k_c
    bit = F.expr(f"shiftleft(1L, cast((col - strip * {k_c}) % 64 as int))")
    return label_cells(cells, labelled, k_c).groupBy("strip", "slice", F.floor(at / 64).cast("long").alias("word")).agg(F.bit_or(bit).alias("bits"))


def common_columns(x: Column, y: Column) -> Column:
    """Places set in both words, counted from the lowest bit."""
    both = x.bitwiseAND(y)
    return F.filter(F.sequence(F.lit(0), F.lit(63)), lambda i: F.getbit(both, i) == 1)
