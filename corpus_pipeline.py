"""From raw documents to packed training sequences, in five stages.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of documents.  Quality
rules drop rejected documents and cut the frequent lines out of the others.  Line dedup cuts out lines like earlier ones.
Where a text gets shorter n_chars follows, and a document of which no line is left goes.  The near-duplicate stage keeps the
smallest id of each group (five words a shingle, similarity 0.8); decontamination drops whole documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from slicemm.llm import decontaminate as contamination
from slicemm.llm import line_dedup as lines
from slicemm.llm import minhash, packing, quality
from slicemm.llm.common import discard, documents, materialise, table

ORACLE_SQL = None  # similarity joins and packing have no SQL over whole tables; tests/llm compares with brute force


def shortened(cut: DataFrame, docs: DataFrame) -> DataFrame:
    """The documents that still have a word, with n_chars of what is left and the columns of docs."""
    cut = cut.where(F.coalesce("text", F.lit("")).rlike(r"[^\x20\x09-\x0D]"))
    if "n_chars" in docs.columns:
        cut = cut.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))
    return cut.select(*docs.columns)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return shortened(quality.accept(docs), docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return shortened(lines.dedup_lines(docs), docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return minhash.near_dedup(docs)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return contamination.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    packed = packing.pack_documents(docs, packing.vocabulary(), with_ids=True)
    return packed.select("sequence_id", "offset", "doc_id", "piece", "start", "length", "ids_crc32", "token_ids")


STAGES = [
    ("quality_rules", quality_rules),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("decontaminate", decontaminate),
    ("pack", pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for i, (name, stage) in enumerate(STAGES[:-1]):
        before, docs = docs, materialise(stage(spark, docs, sf_dir), name)
        if i:
            discard(before)
    return STAGES[-1][1](spark, docs, sf_dir)
