"""Language-model scoring of whole documents.

1. One scan writes, for each chunk of documents (bounded by bytes), its distinct words with their uses in training
   documents, and each document as places in that list.  A word list goes in as many pieces as there are parts of the hash
   range; each part adds up its words over all chunks and gives every piece the corpus counts back.  So no dictionary of the
   corpus is ever in one place, and rows are pieces, not words.
2. The most frequent words form the vocabulary of the recurrent model (see gru.py); all others are open classes, in which a
   word has its smoothed share of the class's corpus count.
3. Training: every training document once, in shards of a bounded number of tokens.  One shard warms the model up; the others
   go on from its weights in rounds, each on its own, and the weights are averaged by tokens (an aggregate).  Shards and their
   order hang on ids alone, so the scores do not depend on how the table is partitioned.
4. Each chunk is scored with state carried from the start of a document to its end.

Defined results: null text counts as empty, whose one token is the end; repeated rows are scored alike; without any
training document the counts are zero and the model is that of its start; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import SPACE_WORDS, Words, discard, documents, materialise, mix, signed, slices
from .gru import CLASSES, END, OPEN, PER_CLASS, WORDS, Adam, Run, flat, initial, learn, log_probabilities, shaped

CHUNK = 12 << 20
BATCH, BLOCK_TOKENS, SHARD_TOKENS, ROUNDS = 384, 1 << 20, 2_000_000, 2
RATE = 0.01
END_HASH = mix(np.array([0xE0D], np.uint64))
LOG10 = np.log(10)


def held_out(ids: list) -> np.ndarray:
    return np.array([i is not None and zlib.crc32(str(i).encode()) % 7 == 2 for i in ids], bool)


def open_class(words: Words) -> np.ndarray:
    """Class of a word outside the vocabulary: by its last two bytes, which tell endings and marks apart."""
    last = words.data[words.end - 1].astype(np.uint64)
    before = words.data[np.maximum(words.end - 2, words.start)].astype(np.uint64)
    return (mix(last * np.uint64(256) + before) % np.uint64(OPEN)).astype(np.int16)


ROWS = T.StructType([T.StructField("chunk", T.LongType()), T.StructField("part", T.IntegerType()), T.StructField("doc_id", T.LongType()), T.StructField("held_out", T.BooleanType()), T.StructField("places", T.ArrayType(T.IntegerType())), T.StructField("hash", T.ArrayType(T.LongType())), T.StructField("uses", T.ArrayType(T.LongType())), T.StructField("open", T.ArrayType(T.ShortType()))])


def listed(values: np.ndarray, bounds: np.ndarray, kind: pa.DataType) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(values).cast(kind))


def scan(docs: DataFrame, doc_id: str, text: str, parts: int) -> DataFrame:
    """Rows of two kinds: pieces of a chunk's word list (part; hash, uses, open class), and documents (places in the list).

    Words are in the order of their unsigned hash, so a part is a run of them; the end of a text is one of the words.
    """
    edges = np.arange(parts + 1, dtype=object) * (1 << 64) // parts
    inner = np.array(edges[1:-1], np.uint64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, seq = TaskContext.get().partitionId(), 0
        for whole in batches:
            for batch in slices(whole, text, CHUNK):
                chunk = (task << 24) | seq
                seq += 1
                words = Words(batch.column(1), SPACE_WORDS, lower=True)
                keys, k = batch.column(0), batch.num_rows
                held = held_out(keys.to_pylist())
                first = words.first + np.arange(k + 1)
                hashes, opened = np.insert(words.hash, words.first[1:], END_HASH), np.insert(open_class(words), words.first[1:], 0)
                unique, at, places = np.unique(hashes, return_index=True, return_inverse=True)
                uses = np.bincount(places, np.repeat(~held, np.diff(first)), len(unique)).astype(np.int64)
                bounds = np.concatenate([[0], np.searchsorted(unique, inner), [len(unique)]])
                none = lambda kind, n: pa.nulls(n, kind)
                lists = [listed(signed(unique), bounds, pa.int64()), listed(uses, bounds, pa.int64()), listed(opened[at], bounds, pa.int16())]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(parts, chunk)), pa.array(np.arange(parts, dtype=np.int32)), none(pa.int64(), parts), none(pa.bool_(), parts), none(pa.list_(pa.int32()), parts), *lists], names=ROWS.fieldNames())
                yield pa.RecordBatch.from_arrays([pa.array(np.full(k, chunk)), pa.array(np.full(k, parts, np.int32)), keys, pa.array(held), listed(places, first, pa.int32()), none(pa.list_(pa.int64()), k), none(pa.list_(pa.int64()), k), none(pa.list_(pa.int16()), k)], names=ROWS.fieldNames())

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), text).mapInArrow(run, ROWS)


def added_up(pieces: DataFrame) -> DataFrame:
    """Pieces with `uses` of the whole corpus; and for each part two rows without a chunk: its most frequent words (part
    as it is), and tokens and words of each open class (part negative)."""
    pieces = pieces.select("chunk", "part", "hash", "uses", "open")
    names, schema = pieces.columns, pieces.schema

    def solve(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held).combine_chunks()
        lists = [t.column(c).chunk(0) for c in ("hash", "uses", "open")]
        bounds = lists[0].offsets.to_numpy() - lists[0].offsets.to_numpy()[0]
        h, c, o = (x.flatten().to_numpy() for x in lists)
        unique, at, place = np.unique(h, return_index=True, return_inverse=True)
        total = np.bincount(place, c, len(unique)).astype(np.int64)
        yield pa.RecordBatch.from_arrays([t.column("chunk").chunk(0), t.column("part").chunk(0), lists[0], listed(total[place], bounds, pa.int64()), lists[2]], names=names)
        part = t.column("part")[0].as_py()
        opened, seen = o[at], total > 0
        top = np.lexsort((unique, -total))[: WORDS + 1]
        sums = np.concatenate([np.bincount(opened, total, OPEN), np.bincount(opened[seen], minlength=OPEN)]).astype(np.int64)
        for number, (x, y, z) in ((part, (unique[top], total[top], opened[top])), (-1 - part, (sums, sums, np.zeros(2 * OPEN, np.int16)))):
            one = np.array([0, len(x)])
            yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.array([number], pa.int32()), listed(x, one, pa.int64()), listed(y, one, pa.int64()), listed(z, one, pa.int16())], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1)
                if held and held[-1].column(1)[0] != row.column(1)[0]:
                    yield from solve(held)
                    held = []
                held.append(row)
        if held:
            yield from solve(held)

    return pieces.repartition("part").sortWithinPartitions("part").mapInArrow(run, schema)


def most_used(own: DataFrame) -> DataFrame:
    """One row of the parts' lists: the end of a text, and the WORDS - 1 other words with the most uses.  There are at most as
    many lists as parts, each no longer than the vocabulary; no more than two are held at a time."""
    end = int(signed(END_HASH)[0])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = [np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int16)]
        for batch in batches:
            for i in range(batch.num_rows):
                lists = [batch.column(k).slice(i, 1).flatten().to_numpy() for k in range(3)]
                best = [np.concatenate(x) for x in zip(best, lists, strict=True)]
                top = np.lexsort((best[0], -best[1], best[0] != end))[:WORDS]
                best = [x[top] for x in best]
        one = np.array([0, len(best[0])])
        yield pa.RecordBatch.from_arrays([listed(x, one, t) for x, t in zip(best, (pa.int64(), pa.int64(), pa.int16()), strict=True)], names=["hash", "uses", "open"])

    return own.where("part >= 0").select("hash", "uses", "open").repartition(1).mapInArrow(run, "hash array<bigint>, uses array<bigint>, open array<smallint>")


class Lexicon:
    """Vocabulary by hash, corpus totals, and totals of the open classes."""

    def __init__(self, summed: DataFrame):
        end = int(signed(END_HASH)[0])
        own = summed.where("chunk is null")
        top = [(h, n, o) for row in most_used(own).collect() for h, n, o in zip(row.hash, row.uses, row.open, strict=True) if n > 0]
        ends = sum(n for h, n, _ in top if h == end)
        top = [x for x in top if x[0] != end][: WORDS - 1]
        self.count = np.zeros((2, OPEN))
        for i, n in own.where("part < 0").select(F.posexplode("uses").alias("i", "n")).groupBy("i").agg(F.sum("n")).collect():
            self.count[i // OPEN, i % OPEN] = n
        self.tokens, self.distinct = (int(x) for x in self.count.sum(1))
        hashes = np.array([end] + [h for h, *_ in top], np.int64)
        uses = np.zeros(WORDS)
        uses[: len(hashes)] = [ends] + [n for _, n, _ in top]
        for _, n, o in top:
            self.count[:, o] -= n, 1
        self.count[:, 0] -= ends, bool(ends)
        self.order = np.argsort(hashes)
        self.hashes = hashes[self.order]
        self.share = np.log(self.count[0] + self.count[1] + 1)  # one more for words never seen
        smooth = np.concatenate([(uses + 0.5).reshape(CLASSES, PER_CLASS).sum(1), self.count[0] + self.count[1] + 1])
        within = (uses + 0.5).reshape(CLASSES, PER_CLASS)
        self.start = initial(np.log(smooth / smooth.sum()), np.log(within / within.sum(1, keepdims=True)))
        self.seen = np.zeros(1 << 16, bool)
        self.seen[self.hashes & 0xFFFF] = True

    def tokens_of(self, h: np.ndarray, open_of: np.ndarray) -> np.ndarray:
        """Model number of each word hash: vocabulary, else WORDS + open class."""
        out = (WORDS + open_of).astype(np.int16)
        maybe = np.flatnonzero(self.seen[h & 0xFFFF])
        at = np.searchsorted(self.hashes, h[maybe])
        at[at == len(self.hashes)] = 0
        good = self.hashes[at] == h[maybe]
        out[maybe[good]] = self.order[at[good]]
        return out


def with_ends(tokens: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """An end after each text."""
    return np.insert(tokens, first[1:], END), first + np.arange(len(first))


def dealt(docs: DataFrame, doc_id: str, text: str, lexicon: Lexicon, shards: int) -> DataFrame:
    """(shard, key, tokens) of the training documents: where and in which order one is learned hangs on its id alone."""
    schema = T.StructType([T.StructField("shard", T.LongType()), T.StructField("key", T.LongType()), T.StructField("tokens", T.BinaryType())])
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text"):
                words = Words(batch.column(2), SPACE_WORDS, lower=True)
                tokens, first = with_ends(shared.value.tokens_of(signed(words.hash), open_class(words)), words.first)
                body = pa.Array.from_buffers(pa.binary(), batch.num_rows, [None, pa.py_buffer((2 * first).astype(np.int32).tobytes()), pa.py_buffer(tokens.astype(np.int16).tobytes())])
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), body], names=schema.fieldNames())

    key = F.col(doc_id).cast("long")
    fold = F.coalesce(F.crc32(key.cast("string").cast("binary")) % 7 != 2, F.lit(True))
    spread = F.xxhash64(key, F.lit(1))
    return docs.where(fold).select(F.pmod(spread, F.lit(shards)).alias("shard"), F.xxhash64(key).alias("key"), F.col(text).alias("text")).mapInArrow(run, schema)


def averaged(rows: DataFrame, weights: dict) -> dict:
    """Weights after each shard has trained from these on its own documents, averaged by tokens."""
    shared = rows.sparkSession.sparkContext.broadcast(weights)
    schema = T.StructType([T.StructField("i", T.IntegerType()), T.StructField("x", T.DoubleType()), T.StructField("n", T.LongType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, p, adam, seen = None, None, None, 0
        held: list[np.ndarray] = []
        total, tokens_held = None, 0

        def block() -> None:
            """Documents of like size side by side, groups of them in an order drawn from their number."""
            size = np.array([len(x) for x in held])
            by_size = np.argsort(size, kind="stable")
            groups = [by_size[k : k + BATCH] for k in range(0, len(by_size), BATCH)]
            for k in np.random.default_rng(len(groups)).permutation(len(groups)):
                learn(p, adam, Run(np.concatenate([held[i] for i in groups[k]]), np.concatenate([[0], np.cumsum(size[groups[k]])])))
            held.clear()

        def closed(total):
            if held:
                block()
            x = flat(p) * seen
            return x if total is None else total + x

        n = 0
        for batch in batches:
            for shard, body in zip(batch.column(0).to_pylist(), batch.column(2), strict=True):
                if shard != now:
                    if now is not None:
                        total, n = closed(total), n + seen
                    now, seen, tokens_held = shard, 0, 0
                    p = {k: v.copy() for k, v in shared.value.items()}
                    adam = Adam(p, RATE)
                held.append(np.frombuffer(body.as_py(), np.int16))
                seen, tokens_held = seen + len(held[-1]), tokens_held + len(held[-1])
                if tokens_held >= BLOCK_TOKENS:
                    block()
                    tokens_held = 0
        if now is not None:
            total, n = closed(total), n + seen
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(total), dtype=np.int32)), pa.array(total), pa.array(np.full(len(total), n))], names=schema.fieldNames())

    found = rows.repartition("shard").sortWithinPartitions("shard", "key", "tokens").mapInArrow(run, schema).groupBy("i").agg((F.sum("x") / F.sum("n")).alias("x")).collect()
    if not found:
        return weights
    out = np.zeros(len(found))
    for i, x in found:
        out[i] = x
    return shaped(out, weights)


def train(docs: DataFrame, lexicon: Lexicon, doc_id: str = "doc_id", text: str = "text", shard_tokens: int = SHARD_TOKENS) -> dict:
    """Every training document once.  Shard 0 warms the model up; the other shards go on from there in ROUNDS rounds, in each
    all at once, averaged at its end.  Shards have a bounded number of tokens, so their number grows with the corpus."""
    shards = max(1, lexicon.tokens // shard_tokens)
    rows = materialise(dealt(docs, doc_id, text, lexicon, shards), "training")
    weights = averaged(rows.where("shard = 0"), lexicon.start)
    for r in range(ROUNDS if shards > 1 else 0):
        weights = averaged(rows.where((F.col("shard") > 0) & (F.col("shard") % ROUNDS == r)), weights)
    discard(rows)
    return weights


SCORES = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("held_out", T.BooleanType()), T.StructField("n_tokens", T.LongType()), T.StructField("n_known", T.LongType()), T.StructField("train_tokens", T.LongType()), T.StructField("base_score", T.DoubleType()), T.StructField("score", T.DoubleType())])


def score_chunks(rows: DataFrame, lexicon: Lexicon, weights: dict) -> DataFrame:
    """rows: documents and word lists, whole chunks in a task, each chunk's pieces first and in order."""
    shared = rows.sparkSession.sparkContext.broadcast((lexicon, weights))

    def solve(lexicon: Lexicon, p: dict, pieces: pa.Table, docs: pa.Table) -> pa.RecordBatch:
        h, c, opened = (np.concatenate([x.flatten().to_numpy() for x in pieces.column(n).chunks]) for n in ("hash", "uses", "open"))
        token = lexicon.tokens_of(h, opened)
        base = np.log10((c + 1) / (lexicon.tokens + lexicon.distinct + 1))
        rare = np.where(token >= WORDS, np.log(c + 1) - lexicon.share[opened], 0.0)
        lists = docs.column("places").chunk(0)
        size = np.diff(lists.offsets.to_numpy())
        first = np.concatenate([[0], np.cumsum(size)])
        place = lists.flatten().to_numpy()
        doc = np.repeat(np.arange(len(size)), size)
        total = lambda x: np.bincount(doc, x[place], len(size))
        score = (log_probabilities(p, Run(token[place], first)) + total(rare)) / LOG10
        n = len(size)
        return pa.RecordBatch.from_arrays([docs.column("doc_id").chunk(0), docs.column("held_out").chunk(0), pa.array(size, pa.int64()), pa.array(total((c > 0).astype(float)).astype(np.int64)), pa.array(np.full(n, lexicon.tokens)), pa.array(total(base)), pa.array(score)], names=SCORES.fieldNames())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon, p = shared.value
        held: list[pa.RecordBatch] = []
        key = None

        def flush() -> Iterator[pa.RecordBatch]:
            if held:
                table = pa.Table.from_batches(held)
                is_doc = pa.compute.is_valid(table.column("places"))
                docs = table.filter(is_doc)
                if docs.num_rows:
                    yield solve(lexicon, p, table.filter(pa.compute.invert(is_doc)), docs.combine_chunks())
                held.clear()

        for batch in batches:
            chunk = batch.column(0).to_numpy()
            edges = np.append(np.flatnonzero(np.diff(chunk)) + 1, len(chunk))
            last = 0
            for e in edges:
                if e == last:
                    continue
                if chunk[last] != key:
                    yield from flush()
                    key = chunk[last]
                held.append(batch.slice(last, e - last))
                last = e
        yield from flush()

    return rows.mapInArrow(run, SCORES)


def score_documents(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    spark = docs.sparkSession
    parts = 1 << min(12, (int(spark.conf.get("spark.sql.shuffle.partitions")) - 1).bit_length())
    seen = materialise(scan(docs, doc_id, text, parts), "chunks")
    summed = materialise(added_up(seen.where("places is null")), "summed")
    lexicon = Lexicon(summed)
    weights = train(docs, lexicon, doc_id, text)
    of_docs = seen.where("places is not null").select("chunk", "part", "doc_id", "held_out", "places", "hash", "uses", "open")
    of_words = summed.where("chunk is not null").select("chunk", "part", F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("boolean").alias("held_out"), F.lit(None).cast("array<int>").alias("places"), "hash", "uses", "open")
    rows = of_docs.unionByName(of_words)
    return score_chunks(rows.repartition("chunk").sortWithinPartitions("chunk", "part"), lexicon, weights)


def op5_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(documents(spark, sf_dir, "doc_id", "text"))
