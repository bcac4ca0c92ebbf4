"""Benchmark decontamination with suffix arrays of the training text.

Each task turns its documents into shards of a few megabytes.  A shard's text is its runs of words that some item has too, as
long as a window at least (no other suffix can share a window with an item); all suffixes of the runs, sorted by all their
words, are its suffix array.  Every suffix of every benchmark item is looked up in this one array by binary search for its
first window; the range found lists all places.  From each place that is not inside a longer match the words are followed
as far as they agree: these are the longest verbatim matches.

The benchmark is the stated query set: it is read in blocks of a checked size, one pass of narrow maps for each block, so
no shuffle is needed and documents never meet one another.  Words are compared by 64-bit hashes.

Defined results: null or empty text has no words and is never contaminated; equal benchmark items all count; repeated
document rows give repeated result rows; an item without words never matches; an empty benchmark leaves all clean; items
without an id have the empty one; columns __n_words and __matches of the input are replaced by find_matches.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ALNUM_WORDS, Words, documents, ranges, shielded, slices, table, trimmed

WINDOW = 10
BLOCK_CHARS = 8 << 20
SHARD = 1 << 19
MATCH = T.StructType([T.StructField("item_id", T.StringType()), T.StructField("doc_start", T.IntegerType()), T.StructField("item_start", T.IntegerType()), T.StructField("length", T.IntegerType())])


def suffix_array(seq: np.ndarray, left: np.ndarray) -> np.ndarray:
    """Starts of all suffixes of the runs in `seq`, sorted by all their words: ranks of 1, 2, 4, ... words until none are equal.

    left: words from each place to the end of its run, where a suffix ends.
    """
    rank = np.unique(seq, return_inverse=True)[1].astype(np.int64) + 1
    order, step, longest = np.argsort(rank, kind="stable"), 1, int(left.max()) if len(left) else 0
    while step < longest:
        after = np.zeros(len(seq), np.int64)
        more = np.flatnonzero(left > step)
        after[more] = rank[more + step]
        key = rank * (len(seq) + 2) + after
        order = np.argsort(key, kind="stable")
        new = np.ones(len(seq), bool)
        new[1:] = np.diff(key[order]) != 0
        if new.all():
            break
        rank[order] = np.cumsum(new)
        step *= 2
    return order


def as_keys(rows: np.ndarray) -> np.ndarray:
    """Rows of numbers as byte strings that sort alike."""
    rows = np.ascontiguousarray(rows.astype(">u4"))
    return rows.view(f"S{4 * rows.shape[1]}").ravel() if rows.size else np.zeros(0, "S4")


class Suffixes:
    """All suffixes of one block of benchmark items that hold a window, as places in their words' vocabulary numbers."""

    def __init__(self, ids: list[str], texts: list[str | None], window: int):
        words = Words(pa.array(texts, pa.string()), ALNUM_WORDS, lower=True)
        self.ids, self.first = ids, words.first
        self.vocabulary = np.unique(words.hash)
        self.number = np.searchsorted(self.vocabulary, words.hash).astype(np.uint32) + np.uint32(1)
        self.seen = np.zeros(1 << 18, bool)
        self.seen[(self.vocabulary & np.uint64((1 << 18) - 1)).astype(np.int64)] = True
        size = np.minimum(words.n, window)
        left = words.first[1:][words.doc()] - np.arange(len(self.number))
        need = size[words.doc()]
        self.starts = {int(w): np.flatnonzero((need == w) & (left >= w)) for w in np.unique(size[size > 0])}

    def numbers(self, h: np.ndarray) -> np.ndarray:
        """Vocabulary number of each word hash, 0 for words that no item has."""
        out = np.zeros(len(h), np.uint32)
        if len(self.vocabulary):
            maybe = np.flatnonzero(self.seen[(h & np.uint64((1 << 18) - 1)).astype(np.int64)])
            at = np.searchsorted(self.vocabulary, h[maybe])
            at[at == len(self.vocabulary)] = 0
            good = self.vocabulary[at] == h[maybe]
            out[maybe[good]] = at[good] + 1
        return out

    def search(self, number: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Word position, item, item's word and words of every longest match in one shard."""
        n = len(number)
        ends = np.concatenate([np.flatnonzero(number == 0), first[1:]])  # a run of known words stops here
        ends.sort()
        run = ends[np.searchsorted(ends, np.arange(n), "right")] - np.arange(n) if n else np.zeros(0, np.int64)
        run[number == 0] = 0
        # the shard's text is its runs that hold a window of the shortest kind: no other suffix shares one with an item
        head = np.flatnonzero((run > 0) & (np.append(0, run[:-1]) <= 1) & (run >= min(self.starts, default=n + 1)))
        place = ranges(head, run[head])
        text, left = number[place], run[place]
        array = suffix_array(text, left)
        out = []
        for w, starts in self.starts.items():
            suffixes = array[left[array] >= w]
            keys = as_keys(text[suffixes[:, None] + np.arange(w)])
            for k in range(0, len(starts) if len(suffixes) else 0, SHARD):
                part = starts[k : k + SHARD]
                wanted = as_keys(self.number[part[:, None] + np.arange(w)])
                lo, hi = np.searchsorted(keys, wanted, "left"), np.searchsorted(keys, wanted, "right")
                found = np.flatnonzero(hi > lo)
                at = place[suffixes[ranges(lo[found], (hi - lo)[found])]]
                p = np.repeat(part[found], (hi - lo)[found])
                item = np.searchsorted(self.first, p, "right") - 1
                # a match that also holds one word earlier is a part of that one's
                begins = p > self.first[item]
                doc = np.searchsorted(first, at, "right") - 1
                inner = begins & (at > first[doc])
                inner[inner] = number[at[inner] - 1] == self.number[p[inner] - 1]
                at, p, item = at[~inner], p[~inner], item[~inner]
                room = np.minimum(run[at], self.first[item + 1] - p)
                length = np.full(len(at), w)
                longer = np.flatnonzero(length < room)
                while len(longer):  # as many words as agree
                    longer = longer[number[at[longer] + length[longer]] == self.number[p[longer] + length[longer]]]
                    length[longer] += 1
                    longer = longer[length[longer] < room[longer]]
                out.append((at, item, p - self.first[item], length))
        return tuple(np.concatenate(x) for x in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 4


def annotate(df: DataFrame, index: Suffixes, text: str, first_block: bool) -> DataFrame:
    """Add, or extend, __n_words and __matches by those of one block."""
    schema = df.schema if not first_block else T.StructType([*df.schema.fields, T.StructField("__n_words", T.LongType()), T.StructField("__matches", T.ArrayType(MATCH))])
    kind = pa.list_(pa.struct([("item_id", pa.string()), ("doc_start", pa.int32()), ("item_start", pa.int32()), ("length", pa.int32())]))
    shared = df.sparkSession.sparkContext.broadcast(index)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = shared.value
        for whole in batches:
            for batch in slices(whole, text):
                words = Words(batch.column(batch.schema.get_field_index(text)), ALNUM_WORDS, lower=True)
                at, item, q, length = index.search(index.numbers(words.hash), words.first)
                old = [] if first_block else batch.column(batch.num_columns - 1).to_pylist()
                rows = [list(r) for r in old] or [[] for _ in range(batch.num_rows)]
                doc = np.searchsorted(words.first, at, "right") - 1
                for d, i, p, s, n in zip(doc.tolist(), item.tolist(), (at - words.first[doc]).tolist(), q.tolist(), length.tolist(), strict=True):
                    rows[d].append({"item_id": index.ids[i], "doc_start": p, "item_start": s, "length": n})
                keep = batch.columns if first_block else batch.columns[:-2]
                yield pa.RecordBatch.from_arrays([*keep, pa.array(words.n, pa.int64()), pa.array(rows, kind)], names=[f.name for f in schema])

    return df.mapInArrow(trimmed(run), schema)


def blocks(benchmark: DataFrame, item_id: str, text: str, limit: int):
    """The benchmark in blocks of at most `limit` characters (or one item); one block is on the driver at a time."""
    ids, texts, chars = [], [], 0
    rows = benchmark.select(F.col(item_id).cast("string"), F.col(text)).where(F.col(text).isNotNull())
    for key, body in rows.toLocalIterator():
        if ids and chars + len(body) > limit:
            yield ids, texts
            ids, texts, chars = [], [], 0
        ids.append(key if key is not None else "")
        texts.append(body)
        chars += len(body)
    yield ids, texts


@shielded
def find_matches(docs: DataFrame, benchmark: DataFrame, text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """docs with __n_words and __matches: item, place in the document, place in the item, words of each longest match."""
    out, first = docs, True
    for ids, texts in blocks(benchmark, item_id, item_text, block_chars):
        out, first = annotate(out, Suffixes(ids, texts, window), text, first), False
    return out


def hit_words() -> F.Column:
    """Words inside any match: matches overlap, so fold them by start."""
    spans = F.array_sort(F.transform("__matches", lambda m: F.struct(m.doc_start.alias("s"), (m.doc_start + m.length).alias("e"))))
    zero = F.struct(F.lit(0).alias("end"), F.lit(0).cast("long").alias("n"))
    return F.aggregate(spans, zero, lambda a, m: F.struct(F.greatest(a["end"], m["e"]).alias("end"), (a["n"] + F.greatest(F.lit(0), m["e"] - F.greatest(a["end"], m["s"]))).alias("n")))["n"]


@shielded
def decontaminate(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents that share no window with any benchmark item, with the columns they came with."""
    return find_matches(docs, benchmark, **options).where(F.size("__matches") == 0).drop("__n_words", "__matches")


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_matches(documents(spark, sf_dir, "doc_id", "text"), table(spark, sf_dir, "benchmark"))
    items = F.array_sort(F.array_distinct(F.transform("__matches", lambda m: m.item_id)))
    return found.select(
        "doc_id",
        F.col("__n_words").alias("n_words"),
        hit_words().alias("n_hit"),
        F.size(items).cast("long").alias("n_items"),
        F.sha2(F.array_join(items, ",").cast("binary"), 256).alias("items_sha256"),
        (F.size("__matches") > 0).alias("contaminated"),
        F.coalesce(F.array_max(F.transform("__matches", lambda m: m.length)), F.lit(0)).alias("longest_match"),
    )
