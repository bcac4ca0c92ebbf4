"""The sparse route and the sparse baselines: joins and aggregates in Catalyst; where they are large, whole columns of a band
are joined there as arrays, and their products are summed block by block in Arrow tasks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.blocks import BlockSum
from ..plans.kernel_table import KernelTable
from ..sources.scratch import kept
from .dense_path import RESULT


BAND = 1024  # rows of either side of an output block
PLAIN = 50_000_000  # partial products that may be shuffled
PER_TASK = 2_000_000  # partial products for which another task pays
MOST_TASKS = 8192
PACKED = 4  # cells of a column in a band from which they travel as arrays
ARRAYS = 2_000_000  # copied cells, and
SUMMED = 100_000_000  # partial products, for which another task pays where blocks are summed from arrays

#: name: (combine two values, aggregate)
SEMIRINGS = {
    "plus_times": (lambda x, y: x * y, F.sum),
    "or_and": (lambda x, y: F.when((x != 0) & (y != 0), 1.0).otherwise(0.0), F.max),
    "min_plus": (lambda x, y: x + y, F.min),
    "max_times": (lambda x, y: x * y, F.max),
}


def prefixed(df: DataFrame, p: str) -> DataFrame:
    return df.select([F.col(c).alias(p + c) for c in df.columns])


def figures(x: DataFrame, y: DataFrame) -> Row:
    """One row of figures on operands (a_row, a_col, a_v, ...) and (b_row, b_col, b_v, ...): partial products, copies that their output blocks
    need, blocks, cells of a column in a band, and cells that have a null or a negative index."""
    at = lambda df, p: df.groupBy(F.col(f"{p}_col").alias("k"), F.coalesce(F.expr(f"{p}_row div {BAND}"), F.lit(-1)).alias(p)).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col(f"{p}_row").isNull() | (F.col(f"{p}_row") < 0) | F.col(f"{p}_v").isNull()).alias("odd"))
    by = lambda bands, p: bands.groupBy("k").agg(F.sum("n").alias(f"n_{p}"), F.count(F.lit(1)).alias(f"c_{p}"), F.max(p).alias(f"m_{p}"), F.sum("odd").alias(f"o_{p}"))
    d = lambda c: F.col(c).cast("double")
    return by(at(x, "a"), "a").join(by(at(y, "b"), "b"), "k").agg(F.sum(d("n_a") * d("n_b")).alias("products"), F.sum(d("n_a") * d("c_b") + d("n_b") * d("c_a")).alias("copies"), ((F.max("m_a") + 1.0) * (F.max("m_b") + 1.0)).alias("blocks"), F.sum(F.col("o_a") + F.col("o_b")).alias("odd"), *[(F.sum(f"n_{p}") / F.sum(f"c_{p}")).alias(f"filled_{p}") for p in "ab"]).first()


def by_bands(x: DataFrame, y: DataFrame, plain: int | None = None, arrays: bool = False) -> tuple[DataFrame, DataFrame, list[str]]:
    """Operands (a_row, a_col, ...) and (b_row, b_col, ...) for a join on their columns, and the keys to join and group by beside.

    Where there are many more partial products than cells, cells are copied to the output blocks in which their column occurs on
    both sides and dealt by block: the join and the sum then stay within a task, and no partial product is shuffled or spilled
    to be.  Where a column has several cells in a band, they travel as one row of arrays, and are cells again in the task.  One
    row of figures decides; else the operands come back as they are, with no keys.

    arrays: values that are all there and double stay one row of arrays a column and band, for `in_blocks`.
    """
    if x.isStreaming or y.isStreaming:
        return x, y, []
    now = figures(x, y)
    if now.products is None or now.products <= (PLAIN if plain is None else plain) or 2 * now.copies >= now.products:
        return x, y, []
    arrays = arrays and not now.odd and all(df.schema[c].dataType == T.DoubleType() for df, c in ((x, "a_v"), (y, "b_v")))
    x.sparkSession.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")  # else the join deals the blocks anew, by column
    wanted = max(now.copies // ARRAYS, now.products // SUMMED) if arrays else now.products // PER_TASK
    n = int(max(min(now.blocks, wanted, MOST_TASKS), int(x.sparkSession.conf.get("spark.sql.shuffle.partitions"))))  # fewer and Spark deals them anew
    same = y.columns == [c.replace("a_", "b_", 1) for c in x.columns] and x.toDF(*y.columns).sameSemantics(y)
    x = kept(x, "operand")
    y = x.toDF(*y.columns) if same else kept(y, "operand")
    band = lambda df, p, other: df.withColumn(f"{other}_{p}", F.coalesce(F.expr(f"{p}_row div {BAND}"), F.lit(-1)))
    where = lambda df, p, other: band(df, p, other).select(F.col(f"{p}_col").alias("k"), f"{other}_{p}").distinct()
    left = dealt(band(x, "a", "a"), where(y, "b", "a"), "a", "b", n, arrays or now.filled_a >= PACKED, not arrays)
    right = dealt(band(y, "b", "b"), where(x, "a", "b"), "b", "a", n, arrays or now.filled_b >= PACKED, not arrays)
    return left, right, ["a", "b"]


def dealt(cells: DataFrame, needed: DataFrame, p: str, other: str, n: int, packed: bool, single: bool = True) -> DataFrame:
    """Cells of operand p, with their band, copied to the blocks with those bands of the other in which their column occurs.

    single=False: those of a column and band stay one row of arrays, with their places in the band as `p_at`.
    """
    own, keys, names = f"{p}_{p}", [f"{p}_a", f"{p}_b"], cells.columns
    if packed:
        rest = [c for c in names if c not in (f"{p}_row", f"{p}_col", own)]
        cells = cells.groupBy(own, f"{p}_col").agg(F.sort_array(F.collect_list(F.struct((F.col(f"{p}_row") - F.col(own) * BAND).cast("short").alias("at"), *rest))).alias("cells"))
        cells = cells.select(own, f"{p}_col", *[F.col(f"cells.{c}").alias(c) for c in ("at", *rest)])
    out = cells.join(needed, F.col(f"{p}_col") == F.col("k")).drop("k").repartition(n, *keys)
    if not packed:
        return out
    if not single:
        return out.withColumnRenamed("at", f"{p}_at")
    row = (F.col("_cell.at") + F.col(own) * BAND).alias(f"{p}_row")
    out = out.select(*keys, f"{p}_col", F.explode(F.arrays_zip("at", *rest)).alias("_cell"))
    return out.select(*[row if c == f"{p}_row" else F.col(f"_cell.{c}").alias(c) if c in rest else F.col(c) for c in names], f"{p}_{other}")


def meeting(keys: list[str]) -> Column:
    """Condition of the join: in the same block, the same column."""
    out = F.lit(True)
    for k in (*keys, "col"):
        out = out & (F.col(f"a_{k}") == F.col(f"b_{k}"))
    return out


def in_blocks(joined: DataFrame, semiring: str = "plus_times", cut: np.ndarray | None = None) -> DataFrame:
    """Joined columns of bands (arrays a_at, a_v and b_at, b_v) combined element by element and summed, one output block at a time.

    cut: an element meets those of buckets below cut[its own bucket], and all where either is of an odd slice.
    """
    band = BAND

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, at = BlockSum(band, semiring), (0, 0)
        for t in batches:
            at = tuple(t.column(k)[0].as_py() * band for k in ("a_a", "a_b"))
            lists = {c: t.column(c) for c in t.schema.names if pa.types.is_list(t.schema.field(c).type)}
            sides = [{c[2:]: x.values.to_numpy(zero_copy_only=False) for c, x in lists.items() if c[0] == p} for p in "ab"]
            block.put(*sides, *[lists[f"{p}_at"].offsets.to_numpy() for p in "ab"], cut)
        for i, j, v in block.cells():
            yield pa.RecordBatch.from_arrays([pa.array(i + at[0]), pa.array(j + at[1]), pa.array(v)], names=RESULT.fieldNames())

    return joined.groupBy("a_a", "a_b").applyInArrow(run, RESULT)


def is_array(df: DataFrame) -> bool:
    return "a_at" in df.columns


def added(joined: DataFrame, keys: list[str], total: Column, col: str = "b_row") -> DataFrame:
    return joined.groupBy(*[f"a_{k}" for k in keys], F.col("a_row").alias("row"), F.col(col).alias("col")).agg(total.alias("v")).select("row", "col", "v")


def sparse_route(a: DataFrame, b: DataFrame, table: KernelTable) -> DataFrame:
    """a, b: labelled cells.  Products of all pairs of slices that the table calls sparse, and of non-finite slices.

    The permitted part of a column is a prefix of its bucket order, hence one residual predicate on the equi-join.
    """
    x, y, keys = by_bands(prefixed(a.select("row", "col", "v", "bucket", "slice_odd"), "a_"), prefixed(b.select("row", "col", "v", "bucket", "slice_odd"), "b_"), arrays=True)
    if is_array(x):
        cut = np.array([table.cutoff(i) for i in range(table.buckets)])
        return in_blocks(x.join(y, meeting(keys)), cut=None if (cut == table.buckets).all() else cut)
    sparse = (F.col("b_bucket") < table.cutoff_column(F.col("a_bucket"))) | F.col("a_slice_odd") | F.col("b_slice_odd")
    return added(x.join(y, meeting(keys) & sparse), keys, F.sum(F.col("a_v") * F.col("b_v")))


def join_aggregate(a: DataFrame, b: DataFrame, semiring: str = "plus_times", hint: str | None = None) -> DataFrame:
    """A times B transposed as an unmodified engine runs it, the operands dealt by output block where that shuffles less."""
    combine, aggregate = SEMIRINGS[semiring]
    x, y, keys = by_bands(prefixed(a.select("row", "col", "v"), "a_"), prefixed(b.select("row", "col", "v"), "b_"), arrays=True)
    y = y.hint(hint) if hint else y
    if is_array(x):
        return in_blocks(x.join(y, meeting(keys)), semiring)
    return added(x.join(y, meeting(keys)), keys, aggregate(combine(F.col("a_v"), F.col("b_v"))))


def salted_join_aggregate(a: DataFrame, b: DataFrame, salts: int = 8) -> DataFrame:
    """The same where single columns hold much of the work: left cells are dealt over salts, right ones copied to each."""
    x = prefixed(a.select("row", "col", "v"), "a_").withColumn("a_salt", F.pmod(F.xxhash64("a_row"), F.lit(salts)))
    y = prefixed(b.select("row", "col", "v"), "b_").withColumn("b_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    joined = x.join(y, (F.col("a_col") == F.col("b_col")) & (F.col("a_salt") == F.col("b_salt")))
    return joined.groupBy(F.col("a_row").alias("row"), F.col("b_row").alias("col")).agg(F.sum(F.col("a_v") * F.col("b_v")).alias("v"))


def rowwise_spgemm(a: DataFrame, b: DataFrame) -> DataFrame:
    """Row by row: each left element adds a scaled row of the transposed right operand, held row-compressed."""
    x, y, keys = by_bands(prefixed(a.select("row", "col", "v"), "a_"), prefixed(b.select("row", "col", "v"), "b_"), arrays=True)
    if is_array(x):  # the lines are the arrays of the right operand; each left element scales one of them
        return in_blocks(x.join(y, meeting(keys)))
    packed = y.groupBy("b_col", *[f"b_{k}" for k in keys]).agg(F.collect_list(F.struct(F.col("b_row").alias("j"), F.col("b_v").alias("w"))).alias("line"))
    scaled = x.join(packed, meeting(keys)).select("a_row", "a_v", *[f"a_{k}" for k in keys], F.inline("line"))
    return added(scaled, keys, F.sum(F.col("a_v") * F.col("w")), "j")


def dense_rows(b: DataFrame, by: str, other: str, n: int) -> DataFrame:
    """One array of n values for each `by`: absent cells are null."""
    entries = b.groupBy(by).agg(F.map_from_entries(F.collect_list(F.struct(F.col(other).alias("k"), F.col("v").alias("w")))).alias("m"))
    return entries.select(by, F.transform(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")), lambda i: F.try_element_at("m", i)).alias("line"))


def spmm(a: DataFrame, b: DataFrame, n: int, side: str = "left") -> DataFrame:
    """Sparse times dense: the dense operand has a row of n values per common index.  side='right': dense times sparse."""
    if side == "right":
        flipped = spmm(b, a, n)
        return flipped.select(F.col("col").alias("row"), F.col("row").alias("col"), "v")
    lines = dense_rows(b, "col", "row", n).select(F.col("col").alias("k"), "line")
    scaled = prefixed(a.select("row", "col", "v"), "a_").join(lines, F.col("a_col") == F.col("k")).select("a_row", "a_v", F.posexplode("line").alias("j", "w")).where("w is not null")
    return scaled.groupBy(F.col("a_row").alias("row"), F.col("j").cast("long").alias("col")).agg(F.sum(F.col("a_v") * F.col("w")).alias("v"))


def expression_gemm(a: DataFrame, b: DataFrame, n: int) -> DataFrame:
    """Dense product without Python: rows as arrays, dot products as expressions.  For small dense operands."""
    zero = lambda e: F.transform(e, lambda v: F.coalesce(v, F.lit(0.0)))
    x = dense_rows(a, "row", "col", n).select(F.col("row").alias("row"), zero(F.col("line")).alias("x"), F.transform("line", lambda v: v.isNotNull()).alias("px"))
    y = dense_rows(b, "row", "col", n).select(F.col("row").alias("col"), zero(F.col("line")).alias("y"), F.transform("line", lambda v: v.isNotNull()).alias("py"))
    dot = F.aggregate(F.zip_with("x", "y", lambda p, q: p * q), F.lit(0.0), lambda s, p: s + p)
    meets: Column = F.exists(F.zip_with("px", "py", lambda p, q: p & q), lambda t: t)
    return x.crossJoin(F.broadcast(y)).where(meets).select("row", "col", dot.alias("v"))


def count_output(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: cells of the result, counted before it is made."""
    x, y = a.select(F.col("row").alias("i"), "col"), b.select(F.col("row").alias("j"), "col")
    return x.join(y, "col").select("i", "j").distinct().agg(F.count(F.lit(1)).alias("cells"))
