"""Best-fit packing of tokenised documents into sequences by linear grouping.

Tokens: each distinct white-space-free chunk of a batch goes to the tokenizer once (the normaliser, the splitter and the
special tokens of the vocabulary never reach across ASCII white space), and token ids are gathered from there.

Packing: lengths are at most `capacity`, so their histogram has a fixed size and goes to the driver.  The plan is made on
it: large lengths fall into groups of equal cardinality and are rounded up to the group's longest; the few sizes left are
packed by configurations (column generation on the covering program, rounded down); actual lengths then take the slots of
their group, longest first; everything else is placed by best fit, longest first, into the room left, rounding included.
A plan row says where a run of pieces of one length goes: (length, first rank, count, first sequence, offset).  Pieces find
their row by their exact rank among equal lengths, which needs no global sort: a rank within the task that made the piece,
plus the count of that length in earlier tasks.

Defined results: null text counts as empty (its one piece is the end token); repeated rows are packed each on their own; an
empty table gives no rows; every piece has 1..capacity tokens.
"""

from __future__ import annotations

import os
import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import SPACE_WORDS, Words, documents, materialise, ranges, slices, small, trimmed

CAPACITY = 2048
GROUPS = (96, 192, 384)
LARGE = 3  # lengths above capacity / LARGE count as large
CACHE_WORDS = 600_000  # some 35 MB a worker
SEPARATOR, WORDS_IN_CALL = "<|endoftext|>", 20_000


# ---------------------------------------------------------------- tokens
class ChunkTokens:
    """Token ids of chunks, kept for the life of a worker and emptied when it holds too many."""

    held: dict[str, ChunkTokens] = {}

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # Spark's tasks are the parallelism
        self.tokenizer = Tokenizer.from_file(path)
        self.mark = self.tokenizer.token_to_id(SEPARATOR)
        self.clear()

    def clear(self) -> None:
        self.keys, self.at, self.size = np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, np.int32)
        self.pool, self.used = np.zeros(1 << 16, np.uint32), 0

    @classmethod
    def of(cls, path: str) -> ChunkTokens:
        if path not in cls.held:
            cls.held[path] = cls(path)
        return cls.held[path]

    def encode(self, words: Words, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids and their number for each of these words: many words a call, with a special token between them."""
        mark = np.frombuffer(SEPARATOR.encode(), np.uint8)
        ids, sizes = [], []
        for k in range(0, len(which), WORDS_IN_CALL):
            part = which[k : k + WORDS_IN_CALL]
            size = words.end[part] - words.start[part]
            ends = np.cumsum(size + len(mark))
            text = np.empty(int(ends[-1]), np.uint8)
            text[ranges(ends - size - len(mark), size)] = words.data[ranges(words.start[part], size)]
            text[ranges(ends - len(mark), np.full(len(part), len(mark)))] = np.tile(mark, len(part))
            got = np.array(self.tokenizer.encode_batch_fast([text.tobytes().decode()], add_special_tokens=False)[0].ids, np.uint32)
            bounds = np.flatnonzero(got == self.mark)
            if len(bounds) == len(part):
                ids.append(got[got != self.mark])
                sizes.append(np.diff(bounds, prepend=-1) - 1)
            else:  # a text holds the separator itself
                found = [e.ids for e in self.tokenizer.encode_batch_fast([words.word(i).decode() for i in part], add_special_tokens=False)]
                ids.append(np.array([x for f in found for x in f], np.uint32))
                sizes.append(np.array([len(f) for f in found], np.int64))
        return np.concatenate(ids), np.concatenate(sizes)

    def ids(self, words: Words) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words of a batch, on end, and how many each word has."""
        unique, where, inverse = np.unique(words.hash, return_index=True, return_inverse=True)
        if len(self.keys) > CACHE_WORDS:
            self.clear()
        slot = np.searchsorted(self.keys, unique)
        slot[slot == len(self.keys)] = 0
        known = self.keys[slot] == unique if len(self.keys) else np.zeros(len(unique), bool)
        new = np.flatnonzero(~known)
        if len(new):
            ids, size = self.encode(words, where[new])
            if self.used + len(ids) > len(self.pool):
                self.pool = np.concatenate([self.pool[: self.used], np.zeros(self.used + 2 * len(ids), np.uint32)])
            self.pool[self.used : self.used + len(ids)] = ids
            place = np.searchsorted(self.keys, unique[new])
            self.keys, self.at, self.size = (np.insert(x, place, y) for x, y in ((self.keys, unique[new]), (self.at, self.used + np.cumsum(size) - size), (self.size, size)))
            self.used += len(ids)
            slot = np.searchsorted(self.keys, unique)
        at, size = self.at[slot][inverse], self.size[slot][inverse].astype(np.int64)
        begin = np.cumsum(size) - size
        return self.pool[np.arange(int(size.sum())) + np.repeat(at - begin, size)], size


PIECES = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("piece", T.IntegerType()), T.StructField("start", T.LongType()), T.StructField("length", T.LongType()), T.StructField("items_crc", T.LongType()), T.StructField("chunk", T.LongType()), T.StructField("local_rank", T.LongType())])


def tokenised_pieces(docs: DataFrame, path: str, capacity: int, doc_id: str = "doc_id", text: str = "text", end: int = 0, with_ids: bool = False) -> DataFrame:
    """One row per piece; local_rank numbers pieces of one length within the task `chunk`."""
    schema = T.StructType([*PIECES.fields, *([T.StructField("token_ids", T.ArrayType(T.IntegerType()))] if with_ids else [])])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, seen, chunk = ChunkTokens.of(path), np.zeros(capacity + 1, np.int64), TaskContext.get().partitionId()
        for whole in batches:
            for batch in slices(whole, text, 1 << 20):
                words = Words(batch.column(batch.schema.get_field_index(text)), SPACE_WORDS)
                ids, size = cache.ids(words)
                bound = np.concatenate([[0], np.cumsum(size)])[words.first]
                keys, rows = batch.column(batch.schema.get_field_index(doc_id)).to_pylist(), []
                for d, key in enumerate(keys):
                    tokens = np.append(ids[bound[d] : bound[d + 1]], np.uint32(end)).astype("<u4")
                    for k, s in enumerate(range(0, len(tokens), capacity)):
                        piece = tokens[s : s + capacity]
                        rows.append((key, k, s, len(piece), zlib.crc32(piece.tobytes()), chunk, int(seen[len(piece)]), *([piece.astype(np.int32)] if with_ids else [])))
                        seen[len(piece)] += 1
                if rows:
                    types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=False)], names=schema.fieldNames())

    return docs.select(F.col(doc_id).cast("long").alias(doc_id), text).mapInArrow(trimmed(run), schema)


# ---------------------------------------------------------------- the plan
def configurations(sizes: np.ndarray, demand: np.ndarray, capacity: int, rounds: int = 400) -> list[tuple[np.ndarray, int]]:
    """Patterns of sizes and how often to use each: covering program by column generation, rounded down."""
    m = len(sizes)
    if not m:
        return []
    basis = np.diag((capacity // sizes).astype(float))
    for _ in range(rounds):
        duals = np.linalg.solve(basis.T, np.ones(m))
        value, last = np.zeros(capacity + 1), np.full(capacity + 1, -1)
        best, used = value, last
        order = sorted(range(m), key=lambda i: sizes[i])
        for i in order:  # unbounded knapsack: a size may be used again and again
            if duals[i] <= 1e-12:
                continue
            s = int(sizes[i])
            for lo in range(s, capacity + 1, s):
                hi = min(lo + s, capacity + 1)
                take = best[lo - s : hi - s] + duals[i]
                better = take > best[lo:hi] + 1e-12
                best[lo:hi] = np.where(better, take, best[lo:hi])
                used[lo:hi] = np.where(better, i, used[lo:hi])
        if best[capacity] <= 1 + 1e-7:
            break
        column, room = np.zeros(m), capacity
        while room > 0 and (i := used[room]) >= 0:
            column[i] += 1
            room -= int(sizes[i])
        x, step = np.linalg.solve(basis, demand.astype(float)), np.linalg.solve(basis, column)
        ratio = np.where(step > 1e-9, x / np.maximum(step, 1e-9), np.inf)
        leave = int(np.argmin(ratio))
        if not np.isfinite(ratio[leave]):
            break
        basis[:, leave] = column
    x = np.linalg.solve(basis, demand.astype(float))
    return [(basis[:, j].round().astype(int), int(np.floor(x[j] + 1e-9))) for j in np.argsort(-x) if x[j] >= 1]


class Plan:
    """Runs of sequences that are filled alike, and which pieces go where."""

    def __init__(self, capacity: int):
        self.capacity, self.bins = capacity, 0
        self.large = self.configured = 0  # large pieces, and those of them that a configuration places
        self.rows: list[tuple[int, int, int, int, int]] = []  # length, first rank, count, first sequence, offset
        self.room: dict[int, list[tuple[int, int]]] = {}  # room left: (first sequence, count)
        self.rooms: list[int] = []

    def put(self, length: int, rank: int, count: int, first: int, fill: int) -> None:
        self.rows.append((length, rank, count, first, fill))

    def free(self, room: int, first: int, count: int) -> None:
        if count and room:
            if room not in self.room:
                self.room[room] = []
                insort(self.rooms, room)
            self.room[room].append((first, count))

    def best_fit(self, length: int, rank: int, count: int) -> None:
        """Place `count` pieces of one length where least room stays; open sequences when none has room."""
        while count:
            at = bisect_left(self.rooms, length)
            if at < len(self.rooms):
                room = self.rooms[at]
                first, n = self.room[room].pop()
                if not self.room[room]:
                    del self.room[room], self.rooms[at]
                take = min(n, count)
            else:
                room, first, n = self.capacity, self.bins, -(-count // (self.capacity // length))
                take, self.bins = min(n, count), self.bins + n
            self.put(length, rank, take, first, self.capacity - room)
            self.free(room - length, first, take)
            self.free(room, first + take, n - take)
            rank, count = rank + take, count - take


def plan(histogram: np.ndarray, capacity: int) -> Plan:
    """The grouping with the fewest sequences: coarse groups waste room, fine ones leave more configurations rounded down."""
    return min((grouped_plan(histogram, capacity, g) for g in GROUPS), key=lambda p: p.bins)


def grouped_plan(histogram: np.ndarray, capacity: int, groups: int) -> Plan:
    """histogram[l]: pieces of length l, for l in 0..capacity."""
    out = Plan(capacity)
    todo = histogram.astype(np.int64).copy()
    rank = np.zeros(capacity + 1, np.int64)
    if todo[capacity]:  # full pieces fill a sequence each
        out.put(capacity, 0, int(todo[capacity]), 0, 0)
        out.bins, todo[capacity] = int(todo[capacity]), 0
    large = [l for l in range(capacity - 1, capacity // LARGE, -1) if todo[l]]
    if total := int(sum(todo[l] for l in large)):
        out.large = total
        target, queues, size, held, have = -(-total // groups), [], [], [], 0
        for l in large:  # a group takes whole or split lengths until it has its share
            left = int(todo[l])
            while left:
                take = min(left, target - have)
                if not held:
                    size.append(l)
                held.append([l, take])
                left, have = left - take, have + take
                if have == target:
                    queues.append(held)
                    held, have = [], 0
        if held:
            queues.append(held)
        merged: dict[int, list] = {}
        for s, q in zip(size, queues, strict=True):
            merged.setdefault(s, []).extend(q)
        sizes = np.array(list(merged), np.int64)
        queue = [merged[s] for s in sizes]
        demand = np.array([sum(c for _, c in q) for q in queue])
        for pattern, times in configurations(sizes, demand, capacity):
            runs = [(out.bins, times, 0)]
            out.bins += times
            for g in range(len(sizes)):
                for _ in range(pattern[g]):
                    after = []
                    for first, n, fill in runs:
                        while n and queue[g]:  # actual lengths take the slot, the group's longest first
                            l, c = queue[g][0]
                            take = min(n, c)
                            out.put(l, int(rank[l]), take, first, fill)
                            out.configured += take
                            after.append((first, take, fill + l))
                            rank[l] += take
                            todo[l] -= take
                            first, n = first + take, n - take
                            if take == c:
                                queue[g].pop(0)
                            else:
                                queue[g][0][1] -= take
                        if n:
                            after.append((first, n, fill))
                    runs = after
            for first, n, fill in runs:
                out.free(capacity - fill, first, n)
    for l in range(capacity, 0, -1):
        if todo[l]:
            out.best_fit(l, int(rank[l]), int(todo[l]))
    return out


# ---------------------------------------------------------------- putting pieces in place
def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """pieces (as tokenised_pieces gives them) with sequence_id and offset."""
    spark = pieces.sparkSession
    pieces = materialise(pieces, "pieces")
    counts = materialise(pieces.groupBy("chunk", "length").agg(F.count(F.lit(1)).alias("n")), "piece-counts")
    before = counts.withColumn("base", F.sum("n").over(Window.partitionBy("length").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1))).select("chunk", "length", F.coalesce("base", F.lit(0)).alias("base"))
    histogram = np.zeros(capacity + 1, np.int64)
    for length, n in counts.groupBy("length").agg(F.sum("n")).collect():  # at most `capacity` rows
        histogram[length] = n
    made = plan(histogram, capacity)
    rows = np.array(sorted(made.rows), np.int64).reshape(-1, 5)
    shared = spark.sparkContext.broadcast((rows, np.searchsorted(rows[:, 0], np.arange(capacity + 2))))
    ranked = pieces.join(small(materialise(before, "piece-bases")), ["chunk", "length"]).withColumn("rank", F.col("base") + F.col("local_rank")).drop("base", "chunk", "local_rank")
    schema = T.StructType([*ranked.schema.fields, T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())])

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, bounds = shared.value
        wide = np.int64(1 << 40)
        key = rows[:, 0] * wide + rows[:, 1]
        for b in batches:
            length, rank = (b.column(b.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in ("length", "rank"))
            at = np.searchsorted(key, length * wide + rank, "right") - 1
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(rows[at, 3] + rank - rows[at, 1]), pa.array(rows[at, 4])], names=[f.name for f in schema])

    return ranked.mapInArrow(trimmed(place), schema).drop("rank")


def pack_documents(docs: DataFrame, path: str, capacity: int = CAPACITY, with_ids: bool = True) -> DataFrame:
    """Training sequences' pieces with their token ids."""
    return pack(tokenised_pieces(docs, path, capacity, with_ids=with_ids), capacity).withColumnRenamed("items_crc", "ids_crc32")


def vocabulary() -> str:
    from slicemm import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = pack_documents(documents(spark, sf_dir, "doc_id", "text"), vocabulary(), with_ids=False)
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
