"""Substring dedup with suffix trees that are split by prefix.

A suffix matters to its first `window` words only.  Its tree is chosen by a content-defined prefix: the rarest-looking run
of `gram` words (the minimum of a hash) among those words, so neighbouring suffixes fall into the same tree and travel as
one stretch of text, and equal windows always meet.  Prefixes are of variable length: where a tree would not fit memory its
prefix doubles, stretches are cut where the longer prefix changes, and so on up to the whole window, whose suffixes share one
node and need an aggregate only.

1. One scan gives a row for every stretch: prefix hash, hash of the stretch, document, place.
2. Prefixes of one document only have no repeats; they go.  Equal stretches keep their smallest document (map-side combined);
   in any larger one the whole stretch is a repeat.
3. For prefixes that still have several different stretches, the words are fetched, and each task builds the trees of a
   bounded number of suffixes at a time: suffixes sorted by all their words, and the words that neighbours have in common.
   Inner nodes at least `window` deep are the repeats; each knows its smallest document.
4. Covered words are joined per document and cut out.

Copies and hot passages are never paired with each other: every step is an aggregate, or a join with one row per key.

Defined results: null or short text has no windows; windows repeated inside one document only are kept; doc_id names a
document, so rows that repeat an id must repeat its text, and are each cut alike; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import SPACE_WORDS, Words, documents, inside_text, materialise, mix, ngram_hash, powers, ranges, shielded, signed, slices, slide, small

WINDOW, GRAM = 50, 10
TREE_SUFFIXES = 200_000
IDS_IN_BROADCAST = 500_000
PLACE = np.uint64(32)  # a batch has fewer words than that many bits count


class Stretches:
    """Runs of window starts that share their prefix, of all texts in a batch."""

    def __init__(self, words: Words, window: int, gram: int):
        h, n = words.hash, len(words.hash)
        fit = inside_text(words.first, window, n)
        self.start = self.count = np.zeros(0, np.int64)
        self.key = self.body = np.zeros(0, np.uint64)
        if not fit.any():
            return
        grams = ngram_hash(h, gram)
        low = (grams >> PLACE << PLACE) | np.arange(len(grams), dtype=np.uint64)
        owner = (slide(low, window - gram + 1) & np.uint64((1 << 32) - 1)).astype(np.int64)
        at = np.flatnonzero(fit)
        owner = owner[at]
        new = np.ones(len(at), bool)
        new[1:] = (np.diff(owner) != 0) | (np.diff(at) != 1)
        head = np.flatnonzero(new)
        self.start, self.count, self.key = at[head], np.diff(np.append(head, len(at))), grams[owner[head]]
        up, down = powers(n + 1)
        total = np.zeros(n + 1, np.uint64)
        np.cumsum(mix(h) * up[:-1], out=total[1:])
        end = self.start + self.count + window - 1
        self.body = mix((total[end] - total[self.start]) * down[self.start] ^ mix(self.count.astype(np.uint64)))


def scan(docs: DataFrame, doc_id: str, text: str, window: int, gram: int) -> DataFrame:
    schema = T.StructType([T.StructField(c, t) for c, t in (("key", T.LongType()), ("body", T.LongType()), ("doc", T.LongType()), ("start", T.IntegerType()), ("count", T.IntegerType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, text):
                words = Words(batch.column(batch.schema.get_field_index(text)), SPACE_WORDS)
                s = Stretches(words, window, gram)
                d = np.searchsorted(words.first, s.start, "right") - 1
                ids = batch.column(batch.schema.get_field_index(doc_id)).cast(pa.int64()).take(pa.array(d))
                yield pa.RecordBatch.from_arrays([pa.array(signed(s.key)), pa.array(signed(s.body)), ids, pa.array((s.start - words.first[d]).astype(np.int32)), pa.array(s.count.astype(np.int32))], names=schema.fieldNames())

    return docs.select(doc_id, text).mapInArrow(run, schema)


def fetch(docs: DataFrame, doc_id: str, text: str, wanted: DataFrame, window: int) -> DataFrame:
    """The words of each wanted stretch (key, body, doc, start, count)."""
    lists = materialise(wanted.groupBy("doc").agg(F.collect_list(F.struct("key", "body", "start", "count")).alias("wanted")), "wanted")
    ids = small(lists.select("doc"), IDS_IN_BROADCAST)
    texts = docs.select(F.col(doc_id).cast("long").alias("doc"), F.col(text).alias("text")).join(ids, "doc", "left_semi").dropDuplicates(["doc"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text"):
                words = Words(batch.column(1), SPACE_WORDS, hashed=False)
                lists = batch.column(2)
                of = np.repeat(np.arange(batch.num_rows), np.diff(lists.offsets.to_numpy()))
                flat = lists.flatten()
                start = flat.field("start").to_numpy() + words.first[of]
                last = start + flat.field("count").to_numpy() + window - 2
                # stretches keep their own white space: a word ends where the next white space is
                begin, end = words.start[start], words.end[last]
                data = words.data[ranges(begin, end - begin)]
                bound = np.concatenate([[0], np.cumsum(end - begin)]).astype(np.int32)
                body = pa.Array.from_buffers(pa.binary(), len(start), [None, pa.py_buffer(bound.tobytes()), pa.py_buffer(data.tobytes())])
                yield pa.RecordBatch.from_arrays([flat.field("key"), batch.column(0).take(pa.array(of)), flat.field("key"), flat.field("body"), pa.array(np.zeros(len(start), np.int32)), body], names=STRETCH.fieldNames())

    return texts.join(lists, "doc").select("doc", "text", "wanted").mapInArrow(run, STRETCH)


def nodes(words: Words, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Window starts, and the inner node of the suffix tree, of depth `window` or more, that each lies below (-1: none).

    The tree is the suffixes sorted by all their words up to the end of their stretch, and how many words each has in common
    with the one before: a run of neighbours with at least `window` in common is the leaves below one such node.
    """
    n = len(words.hash)
    left = words.first[1:][words.doc()] - np.arange(n)
    ranks, step = [np.unique(words.hash, return_inverse=True)[1].astype(np.int64) + 1], 1
    while step < (int(left.max()) if n else 0):
        after, more = np.zeros(n, np.int64), np.flatnonzero(left > step)
        after[more] = ranks[-1][more + step]
        ranks.append(np.unique(ranks[-1] * (n + 2) + after, return_inverse=True)[1].astype(np.int64) + 1)
        step *= 2
    order = np.argsort(ranks[-1], kind="stable")
    a, b, common = order[:-1].copy(), order[1:].copy(), np.zeros(max(n - 1, 0), np.int64)
    for k in reversed(range(len(ranks))):  # words in common: the longest equal power of two, then the rest behind it
        fit = np.flatnonzero((left[order[:-1]] - common >= 1 << k) & (left[order[1:]] - common >= 1 << k))
        same = fit[ranks[k][a[fit]] == ranks[k][b[fit]]]
        common[same] += 1 << k
        inside = same[(a[same] + (1 << k) < n) & (b[same] + (1 << k) < n)]
        a[inside] += 1 << k
        b[inside] += 1 << k
    starts = np.flatnonzero(left >= window)
    deep = common >= window
    below = np.append(False, deep) | np.append(deep, False) if n else np.zeros(0, bool)
    node = np.empty(n, np.int64)
    node[order] = np.where(below, np.cumsum(np.append(True, ~deep)[:n]) - 1, -1) if n else -1
    return starts, node[starts]


STRETCH = T.StructType([T.StructField("key", T.LongType()), T.StructField("doc", T.LongType()), T.StructField("of", T.LongType()), T.StructField("body", T.LongType()), T.StructField("shift", T.IntegerType()), T.StructField("words", T.BinaryType())])
RESULT = T.StructType([T.StructField("of", T.LongType()), T.StructField("body", T.LongType()), T.StructField("inner", T.ArrayType(T.IntegerType()))])


def trees(stretches: DataFrame, window: int, suffixes: int) -> DataFrame:
    """For each stretch, the window starts in the one it is `of` that a smaller document has too."""

    def solve(rows: list[pa.RecordBatch]) -> pa.RecordBatch:
        table = pa.Table.from_batches(rows).combine_chunks()
        words = Words(table.column("words").chunk(0), SPACE_WORDS)
        starts, node = nodes(words, window)
        row = np.searchsorted(words.first, starts, "right") - 1
        doc = table.column("doc").to_numpy()[row]
        least = np.full(int(node.max(initial=-1)) + 1, np.iinfo(np.int64).max)
        inner = np.flatnonzero(node >= 0)
        np.minimum.at(least, node[inner], doc[inner])
        hit = inner[least[node[inner]] < doc[inner]]
        bound = np.searchsorted(row[hit], np.arange(table.num_rows + 1)).astype(np.int32)
        place = starts[hit] - words.first[row[hit]] + table.column("shift").to_numpy()[row[hit]]
        return pa.RecordBatch.from_arrays([table.column("of").chunk(0), table.column("body").chunk(0), pa.ListArray.from_arrays(pa.array(bound), pa.array(place.astype(np.int32)))], names=RESULT.fieldNames())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            key = batch.column(0).to_numpy()
            edges = np.append(np.flatnonzero(np.diff(key)) + 1, len(key))
            last = 0
            for e in edges:  # whole trees only; one that goes on into the next batch waits for it
                part = batch.slice(last, e - last)
                if size >= suffixes and held and held[-1].column(0)[-1].as_py() != int(key[last]):
                    yield solve(held)
                    held, size = [], 0
                held.append(part)
                size += part.column(5).nbytes // 6
                last = e
        if held:
            yield solve(held)

    return stretches.repartition("key").sortWithinPartitions("key").mapInArrow(run, RESULT)


def longer_prefixes(stretches: DataFrame, window: int, gram: int) -> DataFrame:
    """Stretches cut where the prefix of `gram` words changes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "words"):
                words = Words(batch.column(5), SPACE_WORDS)
                s = Stretches(words, window, gram)
                row = np.searchsorted(words.first, s.start, "right") - 1
                begin, end = words.start[s.start], words.end[s.start + s.count + window - 2]
                body = [words.data[a:b].tobytes() for a, b in zip(begin.tolist(), end.tolist(), strict=True)]
                shift = batch.column(4).to_numpy()[row] + s.start - words.first[row]
                yield pa.RecordBatch.from_arrays([pa.array(signed(s.key)), *(batch.column(k).take(pa.array(row)) for k in (1, 2, 3)), pa.array(shift.astype(np.int32)), pa.array(body, pa.binary())], names=STRETCH.fieldNames())

    return stretches.mapInArrow(run, STRETCH)


def repeated_windows(stretches: DataFrame, window: int, gram: int, suffixes: int) -> DataFrame:
    """The result of `trees`, with prefixes as long as it takes for every tree to fit: `gram` words, twice that, and so on up to
    the whole window, whose suffixes share one node and need an aggregate only."""
    out = None
    while True:
        sizes = stretches.groupBy("key").agg(F.sum(F.length("words") / 6).alias("n"))
        large = materialise(sizes.where(F.col("n") > suffixes).select("key"), "large")
        fit = trees(stretches.join(small(large), "key", "left_anti").select(STRETCH.fieldNames()), window, suffixes)
        out = fit if out is None else out.unionByName(fit)
        if not large.take(1):
            return out
        rest = stretches.join(small(large), "key", "left_semi").select(STRETCH.fieldNames())
        gram *= 2
        if gram >= window:
            return out.unionByName(whole_windows(rest, window))
        stretches = materialise(longer_prefixes(rest, window, gram), "longer-prefixes")


def whole_windows(stretches: DataFrame, window: int) -> DataFrame:
    """The same where the prefix is the whole window: each node is an aggregate."""
    schema = T.StructType([T.StructField(c, T.LongType()) for c in ("of", "body", "doc", "w1", "w2")] + [T.StructField("inner", T.IntegerType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "words"):
                words = Words(batch.column(5), SPACE_WORDS)
                starts = np.flatnonzero(inside_text(words.first, window, len(words.hash)))
                row = np.searchsorted(words.first, starts, "right") - 1
                w1, w2 = ngram_hash(words.hash, window)[starts], ngram_hash(mix(words.hash ^ np.uint64(1)), window)[starts]
                at = pa.array(row)
                inner = batch.column(4).to_numpy()[row] + starts - words.first[row]
                yield pa.RecordBatch.from_arrays([*(batch.column(i).take(at) for i in (2, 3, 1)), pa.array(signed(w1)), pa.array(signed(w2)), pa.array(inner.astype(np.int32))], names=schema.fieldNames())

    rows = materialise(stretches.mapInArrow(run, schema), "windows")
    least = rows.groupBy("w1", "w2").agg(F.min("doc").alias("m"))
    hit = rows.join(least, ["w1", "w2"]).where("m < doc")
    return hit.groupBy("of", "body").agg(F.collect_list("inner").alias("inner"))


def repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", window: int = WINDOW, gram: int = GRAM, suffixes: int = TREE_SUFFIXES) -> DataFrame:
    """(doc, spans): for each document with repeats, its covered word ranges (start, end), in any order."""
    spark = docs.sparkSession
    found = materialise(scan(docs, doc_id, text, window, gram), "stretches")
    shared = materialise(found.groupBy("key").agg(F.min("doc").alias("low"), F.max("doc").alias("high")).where("low < high").select("key"), "shared")
    places = materialise(found.join(small(shared, IDS_IN_BROADCAST), "key"), "places")
    first = places.groupBy("key", "body").agg(F.min(F.struct("doc", "start", "count")).alias("f")).select("key", "body", "f.*")
    first = materialise(first, "first")
    sizes = materialise(first.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "sizes")
    wanted = first.join(small(sizes.select("key"), IDS_IN_BROADCAST), "key", "left_semi")
    stretches = materialise(fetch(docs, doc_id, text, wanted, window), "texts")
    found_in = repeated_windows(stretches, window, gram, suffixes).where(F.size("inner") > 0)
    inner = materialise(found_in.groupBy(F.col("of").alias("key"), "body").agg(F.flatten(F.collect_list("inner")).alias("inner")), "inner")
    known = first.select("key", "body", F.col("doc").alias("owner")).join(inner, ["key", "body"], "left")
    known = materialise(known, "known")
    each = places.join(known, ["key", "body"])
    span = lambda a, b: F.struct(a.cast("int").alias("s"), b.cast("int").alias("e"))
    all_of_it = F.array(span(F.col("start"), F.col("start") + F.col("count") + window - 1))
    some = F.transform("inner", lambda i: span(F.col("start") + i, F.col("start") + i + window))
    spans = F.when(F.col("doc") > F.col("owner"), all_of_it).when(F.col("inner").isNotNull(), merged(some))
    return materialise(each.select("doc", spans.alias("spans")).where("spans is not null").groupBy("doc").agg(F.flatten(F.collect_list("spans")).alias("spans")), "spans")


def merged(spans):
    """Ranges sorted by start, joined where they touch."""
    zero = F.array().cast("array<struct<s:int,e:int>>")
    last = lambda a: F.element_at(a, -1)

    def step(a, x):
        joined = F.concat(F.slice(a, 1, F.size(a) - 1), F.array(F.struct(last(a)["s"].alias("s"), F.greatest(last(a)["e"], x["e"]).alias("e"))))
        return F.when((F.size(a) > 0) & (F.try_element_at(a, F.lit(-1))["e"] >= x["s"]), joined).otherwise(F.concat(a, F.array(x)))

    return F.aggregate(F.array_sort(spans), zero, step)


def with_spans(docs: DataFrame, found: DataFrame, doc_id: str) -> DataFrame:
    """docs with __spans; only documents that have some are shuffled where their ids fit a broadcast."""
    key = F.col(doc_id).cast("long")
    ids = found.select(F.col("doc").alias("__doc"))
    if len(found.limit(IDS_IN_BROADCAST + 1).select(F.lit(1)).collect()) > IDS_IN_BROADCAST:
        return docs.join(found.select(F.col("doc").alias("__doc"), F.col("spans").alias("__spans")), key == F.col("__doc"), "left").drop("__doc")
    clean = docs.join(F.broadcast(ids), key == F.col("__doc"), "left_anti").withColumn("__spans", F.lit(None).cast(found.schema["spans"].dataType))
    hit = docs.join(F.broadcast(ids), key == F.col("__doc"), "left_semi").join(found.select(F.col("doc").alias("__doc"), F.col("spans").alias("__spans")), key == F.col("__doc")).drop("__doc")
    return clean.unionByName(hit)


@shielded
def cut(docs: DataFrame, found: DataFrame, doc_id: str, text: str, digest: bool) -> DataFrame:
    """docs with `text` replaced by its kept words (or, with digest, dropped) and __n_words, __n_removed, __kept_sha256 added."""
    df = with_spans(docs, found, doc_id)
    fields = [f for f in docs.schema.fields if not (digest and f.name == text)]
    schema = T.StructType([*fields, T.StructField("__n_words", T.LongType()), T.StructField("__n_removed", T.LongType()), T.StructField("__kept_sha256", T.StringType())])
    names = [f.name for f in docs.schema.fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, text):
                column = batch.column(batch.schema.get_field_index(text))
                words = Words(column, SPACE_WORDS, hashed=False)
                spans = batch.column(batch.schema.get_field_index("__spans"))
                of = np.repeat(np.arange(batch.num_rows), np.diff(spans.offsets.to_numpy()) if len(spans) else 0)
                flat = spans.flatten()
                change = np.zeros(len(words.start) + 1, np.int64)
                if len(flat):
                    np.add.at(change, flat.field("s").to_numpy() + words.first[of], 1)
                    np.add.at(change, flat.field("e").to_numpy() + words.first[of], -1)
                keep = np.cumsum(change)[:-1] == 0
                kept_of = np.add.reduceat(np.append(keep, 0), np.minimum(words.first[:-1], len(keep))) * (words.n > 0) if batch.num_rows else np.zeros(0, np.int64)
                start, end = words.start[keep], words.end[keep]
                size = end - start + 1
                text_of = np.full(int(size.sum()), 0x20, np.uint8)
                at = np.cumsum(size) - size
                text_of[ranges(at, size - 1)] = words.data[ranges(start, size - 1)]
                bound = np.append(at, len(text_of))[np.concatenate([[0], np.cumsum(kept_of)])]
                bodies = [text_of[a : max(a, b - 1)].tobytes() for a, b in zip(bound[:-1], bound[1:], strict=True)]
                new = {text: pa.array([b.decode() for b in bodies], pa.string())} if not digest else {}
                columns = [new.get(f.name, batch.column(batch.schema.get_field_index(f.name))) for f in fields]
                yield pa.RecordBatch.from_arrays([*columns, pa.array(words.n, pa.int64()), pa.array(words.n - kept_of, pa.int64()), pa.array([hashlib.sha256(b).hexdigest() for b in bodies])], names=schema.fieldNames())

    return df.select(*names, "__spans").mapInArrow(run, schema)


@shielded
def remove_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs with every word gone that a window shared with a smaller document covers."""
    return cut(docs, repeats(docs, doc_id, text, **options), doc_id, text, digest=False).select(*docs.columns)


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir, "doc_id", "text")
    return cut(docs, repeats(docs), "doc_id", "text", digest=True).select("doc_id", *[F.col(f"__{c}").alias(c) for c in ("n_words", "n_removed", "kept_sha256")])
