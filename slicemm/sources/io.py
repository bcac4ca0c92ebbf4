"""Sources and sinks of tables and matrices."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.matrix import RelMatrix

CELLS = T.StructType([T.StructField("row", T.LongType()), T.StructField("col", T.LongType()), T.StructField("v", T.DoubleType())])


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: dict[str, str] | None = None) -> DataFrame:
    """A Parquet table; with `columns`, their types are checked."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    for c, kind in (columns or {}).items():
        if c not in df.columns or df.schema[c].dataType.simpleString() != kind:
            raise ValueError(f"{name}.{c} is not {kind}")
    return df


def read_rows(spark: SparkSession, path: str, fmt: str, schema: str | T.StructType, **options) -> DataFrame:
    """CSV, JSON or ORC under a fixed schema; rows that don't fit it fail."""
    mode = {} if fmt == "orc" else {"mode": "FAILFAST"}
    return spark.read.format(fmt).schema(schema).options(**mode, **options).load(path)


def write_rows(df: DataFrame, path: str, fmt: str, **options) -> None:
    df.write.mode("overwrite").format(fmt).options(**options).save(path)


def read_matrix_text(spark: SparkSession, path: str) -> RelMatrix:
    """Coordinate text, 1-based: 'row col value' lines, % starts a comment; '% size: rows cols' gives the dimensions."""
    lines = spark.read.text(path).where(~F.col("value").startswith("%") & (F.trim("value") != ""))
    parts = lines.select(F.split(F.trim("value"), r"\s+").alias("p"), F.size(F.split(F.trim("value"), r"\s+")).alias("n"))
    size = spark.read.text(path).where("value like '%size:%'").select(F.split(F.regexp_extract("value", r"size:\s*(\d+ \d+)", 1), " ").alias("s")).first()
    dims = (int(size.s[0]), int(size.s[1])) if size else (None, None)
    cells = parts.where("n = 3").select((F.col("p")[0].cast("long") - 1).alias("row"), (F.col("p")[1].cast("long") - 1).alias("col"), F.col("p")[2].cast("double").alias("v"))
    return RelMatrix(cells, *dims)


def write_matrix_text(m: RelMatrix, path: str) -> None:
    """Cells as text, 1-based; the dimensions stand in a comment of a file of their own, so every part is readable alone."""
    m = m.sized()
    body = m.df.select(F.concat_ws(" ", F.col("row") + 1, F.col("col") + 1, "v").alias("value"))
    head = m.df.sparkSession.createDataFrame([(f"% size: {m.n_rows} {m.n_cols}",)], "value string")
    head.unionAll(body).write.mode("overwrite").text(path)


def write_matrix(m: RelMatrix, path: str, k_c: int = 64, fmt: str = "parquet") -> None:
    """Cells partitioned by strip: products and filters on the common index read only the strips they need."""
    m.df.withColumn("strip", F.expr(f"col div {k_c}")).write.mode("overwrite").partitionBy("strip").format(fmt).save(path)


def read_partitioned(spark: SparkSession, path: str, strips: tuple[int, int] | None = None, fmt: str = "parquet") -> RelMatrix:
    df = spark.read.format(fmt).load(path)
    if strips:
        df = df.where(F.col("strip").between(*strips))
    return RelMatrix(df.select("row", "col", "v"))


def rows_source(spark: SparkSession, rows: list[tuple]) -> RelMatrix:
    return RelMatrix(spark.createDataFrame(rows, CELLS))


def stream_source(spark: SparkSession, path: str, schema: T.StructType, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def sink_noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()
