"""Near-duplicate documents: minima of many universal hashes, bands, signature and set verification, components.

1. Each document's distinct shingles give `hashes` minima of multiply-add hashes, and a 128-bit fingerprint of the set.
2. Documents with equal sets form a class; only its smallest id goes on.
3. Minima are banded into buckets.  Pairs inside a bucket are never all listed: each bucket compares its members with its
   smallest one, and buckets whose members then share a component leave.  For members of the others, pairs from different
   components are still open; those that share an item of their rare-item prefixes (an exact test, see rarity.py) are
   compared one by one, so no link between components is lost.
4. A pair must agree in enough of its signature, then is confirmed on the full sets.
5. Components by alternating stars.

A pair at the threshold shares no bucket with probability (1 - t**r)**b: 5e-8 for 4 rows, 32 bands and t = 0.8.

Defined results: null or wordless text has no shingles and is linked with nothing; fewer words than a shingle are one
shingle; repeated ids fall into one class; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ODD, SPACE_WORDS, Words, discard, documents, inside_text, materialise, mix, ngram_hash, signed, slices, small, trimmed
from .components import connected_components
from .rarity import bin_counts, may_reach, prefixes

HASHES, ROWS, SEED = 128, 4, 7
IDS_IN_BROADCAST = 500_000


def shingles(words: Words, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Text number and hash of every shingle, repeats included, by text."""
    fit = inside_text(words.first, k, len(words.hash))
    at = np.flatnonzero(fit)
    doc, h = np.searchsorted(words.first, at, "right") - 1, ngram_hash(words.hash, k)[at]
    short = np.flatnonzero((words.n > 0) & (words.n < k))
    if len(short):
        whole = np.zeros(len(short), np.uint64)
        for i, d in enumerate(short):
            whole[i] = ngram_hash(words.hash[words.first[d] : words.first[d + 1]], int(words.n[d]))[0] ^ np.uint64(words.n[d])
        doc, h = np.concatenate([doc, short]), np.concatenate([h, whole])
        order = np.argsort(doc, kind="stable")
        doc, h = doc[order], h[order]
    return doc, h


def distinct(doc: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each text's hashes once, sorted."""
    order = np.argsort(h)
    small_ids = doc[order].astype(np.uint16) if len(doc) and doc[-1] < 1 << 16 else doc[order]
    order = order[np.argsort(small_ids, kind="stable")]
    doc, h = doc[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    return doc[new], h[new]


def universal(hashes: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    return rng.integers(0, 1 << 63, hashes, np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, hashes, np.uint64)


def signatures(docs: DataFrame, doc_id: str, text: str, k: int, hashes: int, rows: int, seed: int) -> DataFrame:
    """doc_id, n_shingles, fp1, fp2, bands, sig (one byte of each minimum, eight to a long)."""
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_shingles", T.LongType()), T.StructField("fp1", T.LongType()), T.StructField("fp2", T.LongType()), T.StructField("bands", T.ArrayType(T.LongType())), T.StructField("sig", T.ArrayType(T.LongType()))])
    a, b = universal(hashes, seed)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, text, 2 << 20):
                n = batch.num_rows
                doc, h = distinct(*shingles(Words(batch.column(batch.schema.get_field_index(text)), SPACE_WORDS, lower=True), k))
                count = np.bincount(doc, minlength=n)
                live = np.flatnonzero(count)
                begin = (np.cumsum(count) - count)[live]
                minima = np.empty((len(live), hashes), np.uint64)
                fp = np.zeros((n, 2), np.uint64)
                if len(live):
                    work = np.empty_like(h)
                    for j in range(hashes):
                        np.multiply(h, a[j], out=work)
                        np.add(work, b[j], out=work)
                        minima[:, j] = np.minimum.reduceat(work, begin)
                    fp[live, 0], fp[live, 1] = np.add.reduceat(mix(h), begin), np.add.reduceat(mix(h ^ ODD), begin)
                band = np.zeros((len(live), hashes // rows), np.uint64)
                for j in range(rows):
                    band = mix(band * ODD + minima[:, j::rows])
                band ^= np.arange(hashes // rows, dtype=np.uint64) * ODD
                sig = (mix(minima) & np.uint64(255)).astype(np.uint8).view(np.int64)
                at = np.zeros(n + 1, np.int32)
                at[1:][live] = 1
                at = np.cumsum(at)
                lists = [pa.ListArray.from_arrays(pa.array(at * x.shape[1], pa.int32()), pa.array(signed(x).ravel() if x.dtype == np.uint64 else x.ravel())) for x in (band, sig)]
                yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(doc_id)).cast(pa.int64()), pa.array(count, pa.int64()), pa.array(signed(fp[:, 0])), pa.array(signed(fp[:, 1])), *lists], names=schema.fieldNames())

    return docs.select(doc_id, text).mapInArrow(trimmed(run), schema)


def shingle_sets(docs: DataFrame, doc_id: str, text: str, k: int) -> DataFrame:
    schema = T.StructType([T.StructField("node", T.LongType()), T.StructField("items", T.ArrayType(T.LongType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, text, 2 << 20):
                doc, h = distinct(*shingles(Words(batch.column(batch.schema.get_field_index(text)), SPACE_WORDS, lower=True), k))
                bound = np.searchsorted(doc, np.arange(batch.num_rows + 1)).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(doc_id)).cast(pa.int64()), pa.ListArray.from_arrays(pa.array(bound), pa.array(signed(h)))], names=schema.fieldNames())

    return docs.select(doc_id, text).mapInArrow(trimmed(run), schema)


def agreeing(x: str, y: str) -> F.Column:
    """Equal bytes of two arrays of longs."""
    fold = lambda d, n: d.bitwiseOR(F.shiftrightunsigned(d, n))
    differ = lambda a, b: F.bit_count(fold(fold(fold(a.bitwiseXOR(b), 4), 2), 1).bitwiseAND(F.lit(0x0101010101010101))).cast("int")
    return F.size(x) * 8 - F.aggregate(F.zip_with(x, y, differ), F.lit(0), lambda acc, d: acc + d)


def confirm(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, doc_id: str, text: str, k: int, percent: int, hashes: int) -> DataFrame:
    """The pairs (u, v) whose sets are alike enough."""
    t = percent / 100
    least = int(hashes * t - 7 * (hashes * t * (1 - t)) ** 0.5)
    sig = lambda c: nodes.select(F.col("node").alias(c), F.col("sig").alias(f"sig_{c}"))
    likely = materialise(pairs.join(sig("v"), "v").join(sig("u"), "u").where(agreeing("sig_u", "sig_v") >= least).select("u", "v"), "likely")
    used = materialise(likely.select(F.col("u").alias("node")).union(likely.select("v")).distinct(), "used")
    of = docs.select(F.col(doc_id).cast("long").alias("node"), F.col(text).alias("body")).join(small(used, IDS_IN_BROADCAST), "node", "left_semi")
    sets = materialise(shingle_sets(of, "node", "body", k).dropDuplicates(["node"]), "sets")
    side = lambda c: sets.select(F.col("node").alias(c), F.col("items").alias(f"set_{c}"))
    common, both = F.size(F.array_intersect("set_u", "set_v")), F.size("set_u") + F.size("set_v")
    full = likely.join(side("v"), "v").join(side("u"), "u").select("u", "v", common.cast("long").alias("common"), both.cast("long").alias("both"))
    links = materialise(full.where(100 * F.col("common") >= percent * (F.col("both") - F.col("common"))).select("u", "v"), "links")
    discard(likely, used, sets)
    return links


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", k: int = 5, percent: int = 80, hashes: int = HASHES, rows: int = ROWS, seed: int = SEED) -> DataFrame:
    """doc_id, n_shingles, class_id (smallest id with the same set), component_id: one row per document."""
    spark = docs.sparkSession
    signed_docs = materialise(signatures(docs, doc_id, text, k, hashes, rows, seed), "signatures")
    key = ["fp1", "fp2", "n_shingles"]
    classes = signed_docs.where("n_shingles > 0").groupBy(*key).agg(F.min("doc_id").alias("node"), F.first("bands").alias("bands"), F.first("sig").alias("sig"))
    nodes = materialise(classes, "classes")
    buckets = nodes.select(F.explode("bands").alias("bucket"), "node", F.col("n_shingles").cast("int").alias("n"))
    shared = materialise(buckets.groupBy("bucket").agg(F.min("node").alias("pivot"), F.max("node").alias("last"), F.min_by("n", "node").alias("m")).where("pivot < last").drop("last"), "buckets")
    near = (100 * F.least("n", "m") >= percent * F.greatest("n", "m"))
    members = materialise(buckets.join(small(shared, IDS_IN_BROADCAST), "bucket"), "members")
    tested = materialise(members.where((F.col("node") != F.col("pivot")) & near).select(F.col("pivot").alias("u"), F.col("node").alias("v")).distinct(), "tested")
    links = confirm(tested, nodes, docs, doc_id, text, k, percent, hashes)
    component = connected_components(links)
    component = materialise(component, "components")
    labelled = materialise(members.select("bucket", "node").join(component, "node", "left").withColumn("component", F.coalesce("component", "node")), "labelled")
    mixed = labelled.groupBy("bucket").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.count(F.lit(1)).alias("size")).where("low < high and size > 2")
    mixed = materialise(mixed.select("bucket"), "mixed")
    rest = materialise(labelled.join(small(mixed, IDS_IN_BROADCAST), "bucket", "left_semi").select("node", "component").distinct(), "open")
    if rest.take(1):
        of = docs.select(F.col(doc_id).cast("long").alias("node"), F.col(text).alias("body")).join(small(rest.select("node"), IDS_IN_BROADCAST), "node", "left_semi")
        sets = materialise(shingle_sets(of, "node", "body", k).dropDuplicates(["node"]), "open-sets")
        entries = materialise(prefixes(sets, "node", "items", bin_counts(sets, "items"), percent).join(small(rest, IDS_IN_BROADCAST), "node"), "prefixes")
        mixed = entries.groupBy("item").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low < high").select("item")
        entries = materialise(entries.join(small(materialise(mixed, "items"), IDS_IN_BROADCAST), "item", "left_semi"), "entries")
        other = entries.select("item", F.col("node").alias("other"), F.col("n").alias("m"), F.col("at").alias("other_at"), F.col("component").alias("theirs"))
        found = entries.join(other, "item").where((F.col("node") < F.col("other")) & (F.col("component") != F.col("theirs")) & may_reach("n", "m", "at", "other_at", percent))
        pairs = found.select(F.col("node").alias("u"), F.col("other").alias("v")).distinct().join(tested, ["u", "v"], "left_anti")
        links = links.union(confirm(materialise(pairs, "pairs"), nodes, docs, doc_id, text, k, percent, hashes))
        component = connected_components(links)
    component = component.select(F.col("node").alias("class_id"), "component")
    of_doc = signed_docs.select("doc_id", *key).join(nodes.select(*key, F.col("node").alias("class_id")), key, "left").withColumn("class_id", F.coalesce("class_id", "doc_id"))
    out = of_doc.join(component, "class_id", "left")
    return out.select("doc_id", "n_shingles", "class_id", F.coalesce("component", "class_id").alias("component_id"))


def near_dedup(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """One document of each near-duplicate group, the one with the smallest id, with the columns it came with."""
    kept = near_duplicates(docs, doc_id, text, **options).where("doc_id = component_id").select(F.col("doc_id").alias("__kept")).distinct()
    return docs.join(kept, docs[doc_id] == kept["__kept"], "left_semi")


def op8_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(documents(spark, sf_dir, "doc_id", "text"), k=2)
    return found.select("doc_id", "n_shingles", "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))
