"""Quality rules: per-document counts, and lines that many documents of one host share.  DataFrame functions only.

A line is normalised (case, digits and white space), hashed, and counted over the documents of its host; documents of one
text count as one.  A line that more than `least` of them have, and more than the share `share` of them or more than `most`, is
frequent: it is removed from all but the document of the smallest text hash, lest nothing is left of a text that was copied
with small changes.  A document of whose words less than `left` remain is depleted: it is rejected.

Everything about one document is computed inside its row; only line hashes are exploded and counted, with map-side
combining, so a hot host or line costs no task more than its share.

Defined results: null text has no words and fails the base rules; a null host is a host of its own; repeated rows are judged
alike; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE_RE, discard, documents, materialise, shielded, small, small_lists

WHITE = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
MIN_WORDS, REPEAT_PERCENT, RUN = 10, 20, 5
FREQUENT_IN_BROADCAST = 500_000


def words(text) -> Column:
    return F.filter(F.split(text, SPACE_RE), lambda w: w != "")


def twice(placed: str) -> Column:
    """Places of the runs that have an equal neighbour in `placed`, a column of (hash, place) sorted by hash."""
    after = lambda i: F.get(placed, i + 1)["h"]
    before = lambda i: F.get(placed, i - 1)["h"]
    return F.array_sort(F.transform(F.filter(placed, lambda p, i: p["h"].eqNullSafe(after(i)) | p["h"].eqNullSafe(before(i))), lambda p: p["i"]))


def covered(at: Column, run: int) -> Column:
    zero = F.struct(F.lit(-run).alias("last"), F.lit(0).cast("long").alias("n"))
    return F.aggregate(at, zero, lambda a, i: F.struct(i.alias("last"), (a["n"] + F.least(F.lit(run), i - a["last"])).alias("n")))["n"]


def normalised(line: Column) -> Column:
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(line), "[0-9]+", "0"), SPACE_RE, " "))


def line_hash(line: Column) -> Column:
    return F.xxhash64(normalised(line))


def text_hash(text: Column) -> Column:
    """The first 60 bits of its md5."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def with_counts(docs: DataFrame, text: str) -> DataFrame:
    """docs with __n_words, __word_chars, __n_symbols, __n_dup_lines, __n_repeat_words, __lines (hash and words of each)."""
    body = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(body, "\n"), lambda s: s.rlike(r"[^\x20\x09-\x0D]"))
    df = docs.withColumns({"__body": body, "__words": words(body), "__all_lines": lines})
    runs = F.when(
        F.size("__words") >= RUN,
        F.transform(F.sequence(F.lit(0), F.size("__words") - RUN), lambda i: F.xxhash64(*[F.get("__words", i + k) for k in range(RUN)])),
    ).otherwise(F.array().cast("array<bigint>"))
    df = df.withColumn("__runs", runs)
    # sort runs by hash, keep the places of those with an equal neighbour, join the places; texts without a repeat stop early
    df = df.withColumn("__placed", F.when(F.size(F.array_distinct("__runs")) < F.size("__runs"), F.array_sort(F.transform("__runs", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    df = df.withColumn("__at", F.when(F.col("__placed").isNotNull(), twice("__placed")))
    return df.select(
        *docs.columns,
        F.size("__words").cast("long").alias("__n_words"),
        F.char_length(F.translate("__body", WHITE, "")).cast("long").alias("__word_chars"),
        (F.char_length("__body") - F.char_length(F.translate("__body", SYMBOLS, ""))).cast("long").alias("__n_symbols"),
        (F.size("__all_lines") - F.size(F.array_distinct("__all_lines"))).cast("long").alias("__n_dup_lines"),
        F.coalesce(covered(F.col("__at"), RUN), F.lit(0).cast("long")).alias("__n_repeat_words"),
        F.transform(F.transform("__all_lines", normalised), lambda s: F.struct(F.xxhash64(s).alias("h"), F.size(F.split(s, " ")).alias("w"))).alias("__lines"),
        text_hash(F.col("__body")).alias("__text_hash"),
    )


HOST = "__host"


def with_host(df: DataFrame, host: str) -> DataFrame:
    return df.withColumn(HOST, F.coalesce(F.col(host).cast("string"), F.lit("")))


def exploded(counted: DataFrame, *columns: str) -> DataFrame:
    """A row for each line: host, text hash, the columns named, line hash h and words w."""
    return counted.select(*columns, HOST, "__text_hash", F.explode("__lines").alias("l")).select(*columns, HOST, "__text_hash", F.col("l.h").alias("h"), F.col("l.w").alias("w"))


def frequent_lines(counted: DataFrame, least: int, share: float, most: int) -> DataFrame:
    """(host, h, keeper) of the lines above the limits; keeper: hash of the one text that may keep the line."""
    texts = counted.select(HOST, "__text_hash").distinct().groupBy(HOST).agg(F.count(F.lit(1)).alias("texts"))
    lines = exploded(counted).select(HOST, "__text_hash", "h").distinct().groupBy(HOST, "h").agg(F.count(F.lit(1)).alias("n"), F.min("__text_hash").alias("keeper"))
    above = (F.col("n") > share * F.col("texts")) | (F.col("n") > most)
    return lines.where(F.col("n") > least).join(texts, HOST).where(above).select(HOST, "h", "keeper")


def hits(counted: DataFrame, frequent: DataFrame, *columns: str) -> DataFrame:
    """Lines of `exploded` that are to go."""
    return exploded(counted, *columns).join(small(frequent, FREQUENT_IN_BROADCAST), [HOST, "h"]).where(F.col("__text_hash") != F.col("keeper"))


def failed() -> Column:
    return (F.col("__n_words") < MIN_WORDS) | (100 * F.col("__n_repeat_words") > REPEAT_PERCENT * F.col("__n_words"))


LIMITS = {"least": 10, "share": 0.005, "most": 1000}


@shielded
def judge(docs: DataFrame, text: str = "text", host: str = "source", left: float = 0.2, **limits) -> DataFrame:
    """docs without the text, with the counts of with_counts, __removed_words, __base_failed, __kept and __text_hash."""
    counted = materialise(with_host(with_counts(docs, text).drop(text), host).withColumn("__row", F.monotonically_increasing_id()), "quality")
    frequent = materialise(frequent_lines(counted, **(LIMITS | limits)), "frequent")
    removed = hits(counted, frequent, "__row").groupBy("__row").agg(F.sum("w").alias("__removed_words"))
    out = counted.drop("__lines").join(removed, "__row", "left").withColumn("__removed_words", F.coalesce("__removed_words", F.lit(0)))
    enough = (F.col("__n_words") - F.col("__removed_words")) >= left * F.col("__n_words")
    return out.withColumns({"__base_failed": failed(), "__kept": ~failed() & enough}).drop("__row", HOST)


def verdicts(docs: DataFrame, text: str, host: str, left: float, **limits) -> DataFrame:
    """(host, text hash, kept, gone) of the texts that are rejected or lose lines; gone: hashes of these.

    A verdict depends on text and host alone, so copies share one and no text is copied.
    """
    counted = materialise(with_host(with_counts(docs.select(host, text), text).drop(text), host), "quality")
    frequent = materialise(frequent_lines(counted, **(LIMITS | limits)), "frequent")
    key = [HOST, "__text_hash"]
    one = counted.dropDuplicates(key)
    removed = hits(one, frequent).groupBy(*key).agg(F.sum("w").alias("removed"), F.collect_set("h").alias("gone"))
    base = one.select(*key, "__n_words", failed().alias("failed"))
    found = base.join(removed, key, "left").select(*key, (~F.col("failed") & (F.col("__n_words") - F.coalesce("removed", F.lit(0)) >= left * F.col("__n_words"))).alias("kept"), "gone")
    out = materialise(found.where("not kept or gone is not null"), "verdicts")
    discard(counted, frequent)
    return out


def keyed(docs: DataFrame, text: str, host: str) -> DataFrame:
    return with_host(docs, host).withColumn("__text_hash", text_hash(F.coalesce(F.col(text), F.lit(""))))


def without(lines: Column, gone: str) -> Column:
    return F.array_join(F.filter(lines, lambda s: ~F.coalesce(F.array_contains(gone, line_hash(s)), F.lit(False))), "\n")


@shielded
def remove_frequent_lines(docs: DataFrame, text: str = "text", host: str = "source", **limits) -> DataFrame:
    """docs with their frequent lines gone from `text`; order and all other columns stay."""
    gone = verdicts(docs, text, host, 0.0, **limits).where("gone is not null").select(HOST, "__text_hash", F.col("gone").alias("__gone"))
    joined = keyed(docs, text, host).join(small_lists(gone, "__gone"), [HOST, "__text_hash"], "left")
    return joined.withColumn(text, F.when(F.col("__gone").isNull(), F.col(text)).otherwise(without(F.split(F.col(text), "\n"), "__gone"))).select(*docs.columns)


@shielded
def accept(docs: DataFrame, text: str = "text", host: str = "source", left: float = 0.2, **limits) -> DataFrame:
    """The documents that pass, with the columns they came with, their frequent lines gone."""
    found = verdicts(docs, text, host, left, **limits).withColumnsRenamed({"kept": "__kept", "gone": "__gone"})
    joined = keyed(docs, text, host).join(small_lists(found, "__gone"), [HOST, "__text_hash"], "left").where("__kept is null or __kept")
    cut = F.when(F.col("__gone").isNull(), F.col(text)).otherwise(without(F.split(F.col(text), "\n"), "__gone"))
    return joined.withColumn(text, cut).select(*docs.columns)


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = judge(documents(spark, sf_dir, "doc_id", "source", "text"))
    return judged.select("doc_id", *[F.col(f"__{c}").alias(c) for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "removed_words")])
