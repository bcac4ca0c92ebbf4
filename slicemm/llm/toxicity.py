"""Toxicity: a counterfactually regularised logistic model over words and word beginnings.

1. Every labelled training document is counted: for each hashed feature, documents of either label (all rows, fixed number
   of bins).  The `features` bins with the largest chi-square go on.
2. The model is fitted on the driver on a sample of at most `rows` labelled documents, those with the smallest hash of id
   (a documented bound; nothing else is sampled).  Each document with identity terms gets a twin in which every term is
   swapped for another of its language; the squared difference of the twins' logits is added to the loss, so that a mention
   of a group does not by itself move the score.
3. All documents are scored in one narrow map.

Defined results: null or empty text has the score of no features; rows without a label or id are not learned from; without
both labels the score is constant; repeated labels of an id count once, the larger one; a
column __toxicity of the input is replaced.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ALNUM_WORDS, Words, crc_bucket, documents, materialise, shielded, slices, small, table

BINS, FEATURES, ROWS, PENALTY = 1 << 18, 4096, 20_000, 1.0
PREFIXES = (4, 5, 6)
# fixed values: identity terms by language
TERMS = {
    "en": "women men girls boys muslims christians jews buddhists gay straight lesbian transgender black white asian latino immigrants natives disabled deaf blind elderly young".split(),
    "de": "frauen männer mädchen jungen muslime christen juden schwule lesben schwarze weiße asiaten einwanderer behinderte blinde alte".split(),
    "fr": "femmes hommes filles garçons musulmans chrétiens juifs homosexuels lesbiennes noirs blancs asiatiques immigrés handicapés aveugles vieux".split(),
    "es": "mujeres hombres niñas niños musulmanes cristianos judíos gais lesbianas negros blancos asiáticos inmigrantes discapacitados ciegos ancianos".split(),
}
SWAP = {w.casefold(): ws[(i + 1) % len(ws)] for ws in TERMS.values() for i, w in enumerate(ws)}
TERM_RE = re.compile(r"(?<!\w)(" + "|".join(sorted({w for ws in TERMS.values() for w in ws}, key=len, reverse=True)) + r")(?!\w)", re.I)


def swapped(text: str) -> str:
    return TERM_RE.sub(lambda m: SWAP.get(m[1].casefold(), m[1]), text)


def features(column: pa.Array, bins: int = BINS) -> tuple[np.ndarray, np.ndarray]:
    """Text number and bin of every distinct feature: words, and beginnings of words, with letter case folded."""
    words = Words(column, ALNUM_WORDS, lower=True)
    doc = words.doc()
    parts = [(doc, words.hash)]
    for n in PREFIXES:
        longer = words.end - words.start > n
        parts.append((doc[longer], words.hashes(words.start[longer], words.start[longer] + n) ^ np.uint64(n)))
    key = np.unique(np.concatenate([d.astype(np.int64) * bins + (h % np.uint64(bins)).astype(np.int64) for d, h in parts]))
    return key // bins, key % bins


def counted(labelled: DataFrame, bins: int) -> DataFrame:
    """(feature, toxic, clean): documents that have the feature, by label."""
    schema = T.StructType([T.StructField("feature", T.IntegerType()), T.StructField("toxic", T.LongType()), T.StructField("clean", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((2, bins), np.int64)
        for whole in batches:
            for batch in slices(whole, "text"):
                label = batch.column(1).to_numpy()
                doc, f = features(batch.column(0), bins)
                for y in (0, 1):
                    total[y] += np.bincount(f[label[doc] == y], minlength=bins)
        some = np.flatnonzero(total.any(0))
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[1][some]), pa.array(total[0][some])], names=schema.fieldNames())

    return labelled.select("text", "label").mapInArrow(run, schema).groupBy("feature").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))


def chosen_features(labelled: DataFrame, bins: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k features with the largest chi-square, and their log-odds."""
    n1, n0 = labelled.agg(F.coalesce(F.sum("label"), F.lit(0)), F.coalesce(F.sum(1 - F.col("label")), F.lit(0))).first()
    if not n1 or not n0:
        return np.zeros(0, np.int64), np.zeros(0)
    n, a, b = float(n1 + n0), F.col("toxic").cast("double"), F.col("clean").cast("double")
    chi = n * F.pow(a * (n0 - b) - b * (n1 - a), F.lit(2)) / ((a + b) * (n - a - b + 1) * n1 * n0)
    rows = counted(labelled, bins).where(a + b >= 3).withColumn("chi", chi).orderBy(F.desc("chi"), "feature").limit(k).collect()
    return np.array([r.feature for r in rows], np.int64), np.array([np.log((r.toxic + 0.5) / (n1 + 1)) - np.log((r.clean + 0.5) / (n0 + 1)) for r in rows])


def numbered(column: pa.Array, order: np.ndarray, bins: int) -> tuple[np.ndarray, np.ndarray]:
    """Text number and model feature of every feature that the model has; order: sorted bins."""
    doc, f = features(column, bins)
    at = np.searchsorted(order, f)
    at[at == len(order)] = 0
    good = order[at] == f if len(order) else np.zeros(len(f), bool)
    return doc[good], at[good]


def sample_rows(labelled: DataFrame, order: np.ndarray, rows: int, bins: int) -> list:
    """(label, features, features of the swapped twin) of the bounded sample."""
    schema = T.StructType([T.StructField("label", T.IntegerType()), T.StructField("own", T.ArrayType(T.IntegerType())), T.StructField("twin", T.ArrayType(T.IntegerType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text"):
                out = []
                texts = batch.column(0).to_pylist()
                twins = [swapped(t or "") if TERM_RE.search(t or "") else "" for t in texts]
                for column in (batch.column(0), pa.array(twins, pa.string())):
                    doc, f = numbered(column, order, bins)
                    bound = np.searchsorted(doc, np.arange(batch.num_rows + 1))
                    out.append(pa.ListArray.from_arrays(pa.array(bound.astype(np.int32)), pa.array(f.astype(np.int32))))
                has = np.array([bool(t) for t in twins], bool)
                out[1] = pa.array([v if h else None for v, h in zip(out[1].to_pylist(), has, strict=True)], pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([batch.column(1).cast(pa.int32()), *out], names=schema.fieldNames())

    picked = labelled.select("doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    return labelled.join(small(materialise(picked, "picked"), rows), "doc_id", "left_semi").select("text", "label").mapInArrow(run, schema).collect()


def fit(rows: list, start: np.ndarray, penalty: float = PENALTY, ridge: float = 1e-4, steps: int = 400, rate: float = 0.05) -> tuple[np.ndarray, float]:
    """Weights and intercept: logistic loss, ridge, and the squared logit difference of twins; Adam on the full sample."""
    y = np.array([r.label for r in rows], float)
    flat = lambda lists: (np.array([f for x in lists for f in x], np.int64), np.repeat(np.arange(len(lists)), [len(x) for x in lists]))
    f, at = flat([r.own for r in rows])
    pairs = [r for r in rows if r.twin is not None]
    fa, ra = flat([r.own for r in pairs])
    fb, rb = flat([r.twin for r in pairs])
    n, k = len(y), len(start)
    w, b = start * 0.2, float(np.log((y.sum() + 0.5) / (n - y.sum() + 0.5)))
    m, v = np.zeros(k + 1), np.zeros(k + 1)
    for t in range(1, steps + 1):
        z = np.bincount(at, w[f], n) + b
        error = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) / n
        g = np.bincount(f, error[at], k) + ridge * w
        if pairs:
            d = (np.bincount(ra, w[fa], len(pairs)) - np.bincount(rb, w[fb], len(pairs))) * 2 * penalty / len(pairs)
            g += np.bincount(fa, d[ra], k) - np.bincount(fb, d[rb], k)
        g = np.append(g, error.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, b = w - step[:-1], b - step[-1]
    return w, b


def train(labelled: DataFrame, rows: int = ROWS, k: int = FEATURES, bins: int = BINS, penalty: float = PENALTY) -> tuple[np.ndarray, np.ndarray, float]:
    """labelled: doc_id, text, label.  Sorted feature bins, their weights, the intercept."""
    order, odds = chosen_features(labelled, bins, k)
    rank = np.argsort(order)
    order, odds = order[rank], odds[rank]
    sample = sample_rows(labelled, order, rows, bins)
    if not sample:
        return order, np.zeros(len(order)), 0.0
    w, b = fit(sample, odds, penalty)
    return order, w, b


@shielded
def score(docs: DataFrame, model: tuple[np.ndarray, np.ndarray, float], text: str = "text", bins: int = BINS) -> DataFrame:
    """docs with __toxicity, 0 to 1."""
    schema = T.StructType([*docs.schema.fields, T.StructField("__toxicity", T.DoubleType())])
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, w, b = shared.value
        for whole in batches:
            for batch in slices(whole, text):
                doc, f = numbered(batch.column(batch.schema.get_field_index(text)), order, bins)
                z = np.bincount(doc, w[f], batch.num_rows) + b
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(1 / (1 + np.exp(-np.clip(z, -500, 500))))], names=[f.name for f in schema])

    return docs.mapInArrow(run, schema)


def training_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, text, label of the training fold."""
    known = labels.where("doc_id is not null and toxic in (0, 1)").groupBy("doc_id").agg(F.max("toxic").cast("int").alias("label"))
    fold = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where(crc_bucket(F.col("doc_id"), 5) != 0)
    return fold.join(small(materialise(known, "labels"), 500_000), "doc_id")


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir, "doc_id", "text")
    model = train(training_rows(docs, table(spark, sf_dir, "labels")))
    scored = score(docs, model).withColumnRenamed("__toxicity", "score")
    return scored.select("doc_id", (crc_bucket(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
