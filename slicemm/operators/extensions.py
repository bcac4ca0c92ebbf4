"""User-defined functions around the products: vectorised scalars, aggregates, grouped maps, table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import rewrite
from ..workloads import definition, matrix, product_sql

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def positions_udf():
    """Places of the set bits of a word, lowest first."""

    @F.pandas_udf("array<int>")
    def positions(words: pd.Series) -> pd.Series:
        bits = np.unpackbits(words.to_numpy(np.int64).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        return pd.Series([np.flatnonzero(b).astype(np.int32) for b in bits])

    return positions


def dot_udf():
    @F.pandas_udf("double")
    def dot(x: pd.Series, y: pd.Series) -> float:
        return float((x * y).sum())

    return dot


@add("U1_bit_positions", "select x, list_filter(range(0, 10), lambda i: (x >> i) & 1 = 1)::int[] as places from range(200) t(x)")
def bit_positions(spark: SparkSession, d: str) -> DataFrame:
    return spark.range(200).select(F.col("id").alias("x"), positions_udf()("id").alias("places"))


@add("U2_grouped_dot", f'select a."row" as "row", sum(a.v * b.w) as v from ({definition("UT", "duck")}) a join (select col, sum(v) as w from ({definition("UT", "duck")}) group by 1) b on a.col = b.col group by 1')
def grouped_dot(spark: SparkSession, d: str) -> DataFrame:
    m = matrix(spark, d, "UT").df
    totals = m.groupBy("col").agg(F.sum("v").alias("w"))
    return m.join(totals, "col").groupBy("row").agg(dot_udf()("v", "w").alias("v"))


@add("U3_arrow_map", f'select "row", col, v * v as v from ({definition("UT", "duck")})')
def arrow_map(spark: SparkSession, d: str) -> DataFrame:
    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.compute.multiply(b.column(2), b.column(2))], names=["row", "col", "v"])

    return matrix(spark, d, "UT").df.select("row", "col", "v").mapInArrow(run, "row bigint, col bigint, v double")


@add("U4_cogrouped_map", f'select a.col as col, count(*) as pairs from ({definition("UT", "duck")}) a join ({definition("UT", "duck")}) b on a.col = b.col group by 1')
def cogrouped(spark: SparkSession, d: str) -> DataFrame:
    def run(key, left, right):
        return pa.table({"col": pa.array([left.column("col")[0].as_py()] if left.num_rows and right.num_rows else [], pa.int64()), "pairs": pa.array([left.num_rows * right.num_rows] if left.num_rows and right.num_rows else [], pa.int64())})

    m = matrix(spark, d, "UT").df
    return m.groupBy("col").cogroup(m.groupBy("col")).applyInArrow(run, "col bigint, pairs bigint")


def cells_udtf():
    """Table function: a row-compressed row to its cells."""

    @F.udtf(returnType="c bigint, v double")
    class Cells:
        def eval(self, cols: list, vals: list):
            yield from zip(cols, vals, strict=True)

    return Cells


@add("U5_table_function", definition("UT", "duck"))
def table_function(spark: SparkSession, d: str) -> DataFrame:
    from .matrix import to_csr

    spark.udtf.register("csr_cells", cells_udtf())
    to_csr(matrix(spark, d, "UT")).createOrReplaceTempView("csr_rows")
    return spark.sql("select r.row, t.c as col, t.v from csr_rows r, lateral csr_cells(r.cols, r.vals) t")


@add("U6_product_view", product_sql(definition("UT", "duck"), definition("UT", "duck")))
def product_view(spark: SparkSession, d: str) -> DataFrame:
    m = matrix(spark, d, "UT").df
    rewrite.product_query(m, m, ("col", "col"), ("row", "row"), ("v", "v")).createOrReplaceTempView("product_of_ut")
    return spark.sql("select row, col, v from product_of_ut")
