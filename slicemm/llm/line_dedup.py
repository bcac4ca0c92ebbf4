"""Line dedup by an exact set-similarity join of lines.

A line is the set of its words, letter case folded; words and sets are known by 64-bit hashes, sets by two of them.  A line
is removed if an earlier line (by document, then line) has a Jaccard similarity of at least `percent`, itself removed or
not; equal sets are such lines.

Words of a line are ordered by rarity: by how often their bin is used in the corpus, then by hash.  Each place of that order
is an item: the word itself if it is rare, else the word and its successor, since lines that share one frequent word grow
with the square of the corpus.  Of two lines that are alike, one lacks at most D words of the other's and has at most G more;
D words gone and G come in break at most D rare items, and 2 D + G in all.  So the first item that both have stands within
that many places plus one in either line: this is the prefix, and for a pair of sizes the position filter.  Lengths, and the
number of differing bits of 128-bit parities of the sets (never more than the words that differ), rule out most others.

1. One scan keeps each distinct set's first line; all others are removed.
2. Prefix items go to their part of the hash range.  There each line keeps its most alike earlier line of each item.  Items
   that offer more than one go on.
3. Each line's best offer is verified on the full sets.  Lines that it does not settle, and that have more offers, are then
   compared with all lines of their items, set by set, inside tasks.

So no step lists the pairs of an item.  A part that outgrows memory comes in
portions; its lines then count as having more offers, so nothing is lost.

Defined results: null text has no lines; lines without a word are kept and match nothing; rows that repeat an id are versions
of one document: a line number that goes from one goes from all; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ODD, SPACE_WORDS, Words, discard, documents, materialise, mix, ranges, signed, slices, small, small_lists, trimmed
from .minhash import distinct
from .packed import PIECE, by_part, pack, pieces, unpack

PERCENT = 80
BINS, BLOCK = 1 << 20, 1 << 16
RARE = 0  # a word used more often is an item together with its successor; 0: every word is, whatever the size of the corpus
END = np.uint64(0xE0D)
SHORT = 80  # lines of so many words have 64 bits of parity, longer ones 128
LEAST_PARTS = 256
PART_WORDS, MOST_PARTS, PART_BYTES, SLICE = 1_000_000, 1 << 14, 64 << 20, 2 << 20
IDS_IN_BROADCAST, WAITING_IN_TASK = 200_000, 2000
GROUP = 4096  # earlier lines of one item that a line is compared with at once
MOST = (1 << 16) - 1


def at_first_place(set1: np.ndarray, set2: np.ndarray, doc: np.ndarray, line: np.ndarray) -> np.ndarray:
    """Which of these lines stand at the smallest place of their set; more than one where a row is repeated."""
    order = np.lexsort((line, doc, set2, set1))
    new = np.ones(len(order), bool)
    new[1:] = (np.diff(set1[order]) != 0) | (np.diff(set2[order]) != 0)
    head = order[np.maximum.accumulate(np.where(new, np.arange(len(order)), 0))]
    out = np.empty(len(order), bool)
    out[order] = (doc[order] == doc[head]) & (line[order] == line[head])
    return out


class Lines:
    """Lines of a batch of texts that hold a word, and their distinct word hashes."""

    def __init__(self, column: pa.Array):
        self.words = words = Words(column, SPACE_WORDS, lower=True)
        breaks = np.flatnonzero(words.data == 10)
        # the line of a word, counted over the whole batch: line breaks and ends of texts before it
        step = np.zeros(len(words.start) + 1, np.int64)
        for cut in (breaks, words.off[1:-1]):
            np.add.at(step, np.searchsorted(words.start, cut), 1)
        of_word = np.cumsum(step[:-1])
        new = np.ones(len(of_word), bool)
        new[1:] = of_word[1:] != of_word[:-1]
        self.at = np.flatnonzero(new)
        self.doc = np.searchsorted(words.first, self.at, "right") - 1
        before = np.searchsorted(breaks, words.off[:-1])
        self.number = of_word[self.at] - before[self.doc] - self.doc  # counted from 0 within the text, lines without words included
        self.row, self.item = distinct(np.cumsum(new) - 1, words.hash)
        self.size = np.bincount(self.row, minlength=len(self.at))
        self.begin = np.cumsum(self.size) - self.size
        self.set1, self.set2 = (self.over(np.add, mix(x)) for x in (self.item, self.item ^ ODD))

    def over(self, op: np.ufunc, x: np.ndarray) -> np.ndarray:
        return op.reduceat(x, self.begin) if len(x) else np.zeros(0, np.uint64)

    def first_of_sets(self, doc: np.ndarray) -> np.ndarray:
        """Is a line at the first place of its set in this batch, by the ids of its texts?"""
        return at_first_place(self.set1, self.set2, doc[self.doc], self.number)

    def parity(self) -> tuple[np.ndarray, np.ndarray]:
        """128 bits, each the parity of the words that fall on it, in two halves; of a short line the halves fall together."""
        h = mix(self.item)
        bit, high = np.uint64(1) << (h >> np.uint64(58)), (h >> np.uint64(57) & np.uint64(1)).astype(bool)
        even, odd = (self.over(np.bitwise_xor, np.where(keep, bit, np.uint64(0))) for keep in (high, ~high))
        short = self.size <= SHORT
        return np.where(short, even ^ odd, even), np.where(short, np.uint64(0), odd)


# ---------------------------------------------------------------- first scan
COPIES = T.StructType([T.StructField("doc", T.LongType()), T.StructField("line", T.IntegerType()), T.StructField("bins", T.IntegerType()), T.StructField("levels", T.BinaryType()), T.StructField("words", T.LongType())])


def first_scan(docs: DataFrame, parts: int) -> DataFrame:
    """Places of all lines but the first of each set; and for each block of bins its `levels`: eight times the binary logarithm
    of the uses of each bin's words.  Bins in which many words meet cost speed, not pairs.

    A task sends each set's first line of a few megabytes of text only, so a part holds a hot line once for each of these.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(BINS, np.int64)
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                x = Lines(batch.column(1))
                total += np.bincount(signed(x.words.hash % np.uint64(BINS)), minlength=BINS)
                ids = batch.column(0).to_numpy(zero_copy_only=False)
                doc = ids[x.doc]
                part = (x.set1 % np.uint64(parts)).astype(np.int64)
                first = x.first_of_sets(ids)
                order = np.argsort(part.astype(np.uint16), kind="stable")
                sent, copy = order[first[order]], np.flatnonzero(~first)
                yield pieces(part[sent], (x.set1[sent], x.set2[sent], doc[sent], x.number[sent]))
                if len(copy):
                    yield pieces(np.full(len(copy), -1), (x.set1[copy], x.set2[copy], doc[copy], x.number[copy]))
        some = np.flatnonzero(total)
        yield pieces(parts + some // BLOCK, (some % BLOCK, total[some]))

    def solve(part: int, held: list[np.ndarray]) -> pa.RecordBatch:
        if part < parts:
            copy = ~at_first_place(*held) if part >= 0 else np.ones(len(held[0]), bool)
            n = int(copy.sum())
            return pa.RecordBatch.from_arrays([pa.array(held[2][copy]), pa.array(held[3][copy].astype(np.int32)), *(pa.nulls(n, t) for t in (pa.int32(), pa.binary(), pa.int64()))], names=COPIES.fieldNames())
        total = np.bincount(held[0], held[1], BLOCK)
        levels = np.minimum(255, 8 * np.log2(1 + total)).astype(np.uint8).tobytes()
        return pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, pa.int32()), pa.array([part - parts], pa.int32()), pa.array([levels], pa.binary()), pa.array([int(total.sum())], pa.int64())], names=COPIES.fieldNames())

    return by_part(docs.where("doc is not null").mapInArrow(trimmed(run), PIECE), COPIES, lambda part, held, whole: iter([solve(part, held)]), None)


def word_levels(found: DataFrame) -> tuple[np.ndarray, int]:
    """Levels of all bins, and all words: the driver sees BINS bytes, whatever the corpus."""
    out, words = np.zeros(BINS, np.uint8), 0
    for row in found.where("bins is not null").select("bins", "levels", "words").collect():
        out[row.bins * BLOCK : (row.bins + 1) * BLOCK] = np.frombuffer(row.levels, np.uint8)
        words += row.words
    return out, words


# ---------------------------------------------------------------- filters
def overlap(n, m, percent: int):
    """Least common words of sets of n and m words that are alike enough."""
    return -(-percent * (n + m) // (100 + percent))


def broken(gone, come, rare, pairs: bool):
    """Most items that can be broken, before one that is not, in a line whose first `rare` items are single words, if `gone` of
    its words are not in the other line and `come` of the other's are not in it."""
    return np.where(gone < rare, gone, 2 * gone + come - rare) if pairs else gone


_prefix: dict[tuple[int, int, int], int] = {}


def prefix(n: np.ndarray, rare: np.ndarray, percent: int) -> np.ndarray:
    """Places of a line of n words, `rare` of them first and single, that can hold the first shared item."""
    key, at = np.unique(n << 24 | np.minimum(rare, n), return_inverse=True)
    out = np.empty(len(key), np.int64)
    for i, k in enumerate(key.tolist()):
        size, s = k >> 24, k & ((1 << 24) - 1)
        if (percent, size, s) not in _prefix:
            m = np.arange(-(-percent * size // 100), 100 * size // percent + 1)
            c = overlap(size, m, percent)
            _prefix[percent, size, s] = min(size, 1 + int(broken(size - c, m - c, s, successors(percent)).max()))
        out[i] = _prefix[percent, size, s]
    return out[at]


def successors(percent: int) -> bool:
    """May frequent words be items with their successors?  Above one half, lines that are alike keep one such item at least
    (the last word's successor is the end); else all items are single words, of which they always share one."""
    return percent > 50


def may_match(n, m, differ, at, their_at, percent: int):
    """Length, parity and position filters; numbers of two lines as numpy arrays or columns."""
    all_of, both = 100 + percent, n + m
    sizes = (100 * n >= percent * m) & (100 * m >= percent * n)
    parity = all_of * differ <= (100 - percent) * both
    return sizes & parity & (all_of * at <= all_of * (n + both) - 3 * percent * both) & (all_of * their_at <= all_of * (m + both) - 3 * percent * both)


def differing(even, odd, n, their_even, their_odd, m) -> np.ndarray:
    """Bits that differ in the parities of two lines of n and m words: all numbers unsigned but n and m."""
    even, odd = even ^ their_even, odd ^ their_odd
    return np.where((n <= SHORT) | (m <= SHORT), np.bitwise_count(even ^ odd), np.bitwise_count(even) + np.bitwise_count(odd)).astype(np.int64)


def items(x: Lines, doc: np.ndarray, levels: np.ndarray, percent: int, rare_uses: int = RARE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash, line and place of the prefix items of every distinct line of a batch; doc: ids of its texts."""
    level = levels[(x.item % np.uint64(BINS)).astype(np.int64)]
    order = np.argsort(x.row.astype(np.int64) << 8 | level, kind="stable")  # items of a line come sorted by hash
    word, level = x.item[order], level[order]
    at = np.arange(len(word)) - np.repeat(x.begin, x.size)
    rare = level <= 8 * np.log2(1 + rare_uses) if successors(percent) else np.ones(len(word), bool)
    after = np.append(word[1:], np.uint64(0)) if len(word) else word
    after[x.begin + x.size - 1] = END
    item = np.where(rare, word, mix(word * ODD + mix(after)))
    length = np.where(x.first_of_sets(doc), prefix(x.size, x.over(np.add, rare.astype(np.uint64)).astype(np.int64), percent), 0)
    keep = np.flatnonzero(at < np.repeat(length, x.size))
    return item[keep], x.row[keep], at[keep]


# ---------------------------------------------------------------- steps
def entries(docs: DataFrame, levels: np.ndarray, parts: int, percent: int, rare_uses: int) -> DataFrame:
    """Prefix items by part: low half of the item, document, line, words, place, parities, low half of the set."""
    shared = docs.sparkSession.sparkContext.broadcast(levels)
    inner = np.array([(1 << 64) * i // parts for i in range(1, parts)], np.uint64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                x = Lines(batch.column(1))
                doc = batch.column(0).to_numpy(zero_copy_only=False)
                item, row, at = items(x, doc, shared.value, percent, rare_uses)
                part = np.searchsorted(inner, item, "right")
                order = np.argsort(np.minimum(x.size[row], MOST).astype(np.uint16), kind="stable")
                order = order[np.argsort(part[order].astype(np.uint16), kind="stable")]
                item, row, at = item[order], row[order], at[order]
                yield pieces(part[order], (signed(item & np.uint64(0xFFFFFFFF)), doc[x.doc][row], x.number[row], x.size[row], np.minimum(at, MOST), *(p[row] for p in x.parity()), signed(x.set1[row] & np.uint64(0xFFFFFFFF))))

    return docs.where("doc is not null").mapInArrow(trimmed(run), PIECE)


OFFER = T.StructType([T.StructField("doc", T.LongType()), T.StructField("line", T.IntegerType()), T.StructField("their_doc", T.LongType()), T.StructField("their_line", T.IntegerType()), T.StructField("differ", T.IntegerType()), T.StructField("more", T.BooleanType()), T.StructField("body", T.BinaryType())])


def offers(shipped: DataFrame, percent: int, part_bytes: int, group_rows: int) -> DataFrame:
    """For each line and item, its most alike earlier line that passes the filters, and whether there are `more`; and, as
    packed columns in `body`, the entries of items that have an offer."""

    def solve(part: int, held: list[np.ndarray], whole: bool) -> Iterator[pa.RecordBatch]:
        order = np.argsort(held[0])
        by_item = held[0][order]
        several = np.append(False, by_item[1:] == by_item[:-1])
        several[:-1] |= several[1:].copy()
        if whole:  # most items have one line; in a portion it may have others elsewhere
            held = [c[order[several]] for c in held]
        # of equal sets only the first line is asked for and offered: all others are copies
        order = np.lexsort((held[2], held[1], held[7], held[0]))
        same = np.zeros(len(order), bool)
        same[1:] = np.all([np.diff(c[order]) == 0 for k, c in enumerate(held) if k not in (1, 2)], axis=0)
        order = order[~same]
        order = order[np.lexsort((held[2][order], held[1][order], held[0][order]))]
        item, doc, line, n, at, even, odd = (c[order] for c in held[:7])
        new = np.append(True, item[1:] != item[:-1])
        head = np.flatnonzero(new)
        group = np.cumsum(new) - 1
        size = np.diff(np.append(head, len(item)))
        rank = np.arange(len(item)) - head[group]
        found = np.zeros(len(item), np.int32)
        best = np.full(len(item), 1 << 20, np.int64)
        which = np.full(len(item), -1, np.int64)
        rows, back = np.flatnonzero(size[group] > 1), 0
        while back < group_rows:  # each row with the one `back` places before it in its group
            back += 1
            rows = rows[rank[rows] >= back]
            if not len(rows):
                break
            other = rows - back
            differ = differing(even[rows], odd[rows], n[rows], even[other], odd[other], n[other])
            near = np.flatnonzero((100 + percent) * differ <= (100 - percent) * (n[rows] + n[other]))
            rows_near, other, differ = rows[near], other[near], differ[near]
            good = may_match(n[rows_near], n[other], differ, at[rows_near], at[other], percent) & ((doc[rows_near] != doc[other]) | (line[rows_near] != line[other]))
            mine, differ, other = rows_near[good], differ[good], other[good]
            found[mine] += 1
            nearer = differ <= best[mine]
            best[mine[nearer]], which[mine[nearer]] = differ[nearer], other[nearer]
        unseen = (rank > group_rows) if whole else np.ones(len(item), bool)
        more = (found > 1) | unseen
        said = np.flatnonzero((which >= 0) | more)
        other = which[said]
        null = lambda x, t: pa.array(np.where(other < 0, 0, x[other]), t, mask=other < 0)
        if len(said):
            k = len(said)
            yield pa.RecordBatch.from_arrays([pa.array(doc[said]), pa.array(line[said].astype(np.int32)), null(doc, pa.int64()), null(line.astype(np.int32), pa.int32()), null(best.astype(np.int32), pa.int32()), pa.array(more[said]), pa.nulls(k, pa.binary())], names=OFFER.fieldNames())
        wide = np.zeros(len(head), bool)
        wide[group[more | (found > 0)]] = True
        rest = np.flatnonzero(wide[group])
        for k in range(0, len(rest), 1 << 16):
            r = rest[k : k + (1 << 16)]
            body = pack((item[r], doc[r], line[r], n[r], at[r], even[r], odd[r]))
            yield pa.RecordBatch.from_arrays([*(pa.nulls(1, pa.from_numpy_dtype(t) if t else pa.bool_()) for t in (np.int64, np.int32, np.int64, np.int32, np.int32, None)), pa.array([body], pa.binary())], names=OFFER.fieldNames())

    return by_part(shipped, OFFER, solve, part_bytes)


def these_lines(column: pa.Array, of: np.ndarray, number: np.ndarray) -> tuple[np.ndarray, np.ndarray, pa.Array]:
    """The lines of these numbers of texts `of`, where there are such, as texts of their own: only they are cut into words."""
    column = column.cast(pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"")
    off = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    body = column.buffers()[2]
    data = np.frombuffer(body, np.uint8)[off[0] : off[-1]] if body is not None else np.zeros(0, np.uint8)
    off = off - off[0]
    breaks = np.flatnonzero(data == 10)
    before = np.searchsorted(breaks, off)
    there = number <= np.diff(before)[of]
    of, number = of[there], number[there]
    at = before[of] + number
    start = np.where(number > 0, np.append(-1, breaks)[at] + 1, off[of])
    size = np.minimum(np.append(breaks, len(data))[at], off[of + 1]) - start
    ends = np.concatenate([[0], np.cumsum(size)])
    return of, number, pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(of), [None, pa.py_buffer(ends), pa.py_buffer(data[ranges(start, size)])])


def line_sets(docs: DataFrame, places: DataFrame) -> DataFrame:
    """(doc, line, items) of the lines at these places."""
    schema = T.StructType([T.StructField("doc", T.LongType()), T.StructField("line", T.IntegerType()), T.StructField("items", T.ArrayType(T.LongType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", SLICE):
                wanted = batch.column(2)
                of = np.repeat(np.arange(batch.num_rows), np.diff(wanted.offsets.to_numpy()))
                of, number, texts = these_lines(batch.column(1), of, wanted.flatten().to_numpy().astype(np.int64))
                x = Lines(texts)
                bound = np.concatenate([[0], np.cumsum(x.size)]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(of[x.doc])), pa.array(number[x.doc].astype(np.int32)), pa.ListArray.from_arrays(pa.array(bound), pa.array(signed(x.item)))], names=schema.fieldNames())

    lists = materialise(places.groupBy("doc").agg(F.collect_set("line").alias("wanted")), "wanted-lines")
    sets = materialise(docs.join(small_lists(lists, "wanted"), "doc").select("doc", "text", "wanted").mapInArrow(trimmed(run), schema), "line-sets")
    discard(lists)
    return sets


PLACE, THEIRS = ["doc", "line"], ["their_doc", "their_line"]


def verified(docs: DataFrame, pairs: DataFrame, percent: int) -> DataFrame:
    """Places of the lines in `pairs` that are alike enough to one of theirs, by the full sets."""
    places = pairs.select(*PLACE).union(pairs.select(*THEIRS)).distinct()
    sets = line_sets(docs, places)
    theirs = sets.select(F.col("doc").alias("their_doc"), F.col("line").alias("their_line"), F.col("items").alias("theirs"))
    common, both = F.size(F.array_intersect("items", "theirs")), F.size("items") + F.size("theirs")
    full = pairs.join(theirs, THEIRS).join(sets, PLACE).where((100 + percent) * common.cast("long") >= percent * both.cast("long"))
    out = materialise(full.select(*PLACE).distinct(), "verified")
    discard(sets)
    return out


def entry_rows(bodies: DataFrame) -> DataFrame:
    schema = T.StructType([T.StructField(c, T.LongType()) for c in ("item", "doc", "line", "n", "at", "even", "odd")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for body in batch.column(0):
                yield pa.RecordBatch.from_arrays([pa.array(signed(c) if c.dtype == np.uint64 else c) for c in unpack(body.as_py())], names=schema.fieldNames())

    return bodies.select("body").mapInArrow(trimmed(run), schema)


def similar_lines(docs: DataFrame, found: DataFrame, copies: DataFrame, percent: int, rare_uses: int, part_words: int, part_bytes: int, group_rows: int) -> DataFrame:
    """(doc, line): lines, but for `copies`, with an earlier line that is alike enough."""
    levels, words = word_levels(found)
    parts = max(LEAST_PARTS, min(MOST_PARTS, words // part_words))
    offered = materialise(offers(entries(docs, levels, parts, percent, rare_uses), percent, part_bytes, group_rows), "offers")
    their = F.struct("differ", *THEIRS)
    best = offered.where("body is null").groupBy(*PLACE).agg(F.min(F.when(F.col("their_doc").isNotNull(), their)).alias("b"), F.max("more").alias("more"), F.min(F.struct(*THEIRS)).alias("low"), F.max(F.struct(*THEIRS)).alias("high"))
    best = best.withColumn("more", F.col("more") | (F.col("low") != F.col("high"))).select(*PLACE, "b.their_doc", "b.their_line", "more")
    best = materialise(best.join(copies, PLACE, "left_anti"), "best-offers")
    settled = verified(docs, best.where("their_doc is not null").select(*PLACE, *THEIRS), percent)
    waiting = materialise(best.where("more").select(*PLACE).join(settled, PLACE, "left_anti"), "open-lines")
    if waiting.take(1):
        rows = materialise(entry_rows(offered.where("body is not null")), "open-entries")
        late = settled_late(docs, rows, waiting, percent)
        settled = materialise(settled.union(late), "settled")
        discard(rows, late)
    discard(offered, best, waiting)
    return settled


def settled_late(docs: DataFrame, rows: DataFrame, waiting: DataFrame, percent: int) -> DataFrame:
    """Those of the lines `waiting` that any earlier line of one of their items is like.

    No pair is listed.  A task has the waiting lines of an item (some thousands; more are dealt over salts) with their sets;
    all its lines, with theirs, stream past.
    """
    waiting = small(waiting, IDS_IN_BROADCAST)
    asked = rows.join(waiting, PLACE, "left_semi").groupBy("item").agg(F.ceil(F.count(F.lit(1)) / WAITING_IN_TASK).cast("int").alias("salts"))
    asked = materialise(asked, "open-items")
    members = materialise(rows.join(small(asked, IDS_IN_BROADCAST), "item"), "open-members")
    columns = ["item", "salt", "role", *PLACE, "n", "at", "even", "odd"]

    def dealt(members: DataFrame, *more: str) -> DataFrame:
        """Rows by item and salt, the waiting lines (role 0) first."""
        theirs = members.withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1))).withColumn("role", F.lit(1))
        mine = members.join(waiting, PLACE, "left_semi").withColumn("salt", F.pmod(F.xxhash64(*PLACE), F.col("salts")).cast("int")).withColumn("role", F.lit(0))
        both = mine.select(*columns, *more).union(theirs.select(*columns, *more))
        return both.repartition("item", "salt").sortWithinPartitions("item", "salt", "role")

    # first without sets: the lines of an item that the filters leave to a waiting one, and that one
    near = materialise(dealt(members).mapInArrow(trimmed(lambda batches: meetings(batches, percent, None)), NEAR).distinct(), "near-lines")
    sets = line_sets(docs, near.select(*PLACE).distinct())
    members = materialise(members.join(near, ["item", *PLACE], "left_semi"), "near-members")
    with_sets = members.join(sets, PLACE)
    out = materialise(dealt(with_sets, "items").mapInArrow(trimmed(lambda batches: meetings(batches, percent, 9)), NEAR).select(*PLACE).distinct(), "settled-late")
    discard(sets, asked, near, members)
    return out


NEAR = T.StructType([T.StructField("item", T.LongType()), T.StructField("doc", T.LongType()), T.StructField("line", T.IntegerType())])


def meetings(batches: Iterator[pa.RecordBatch], percent: int, sets: int | None) -> Iterator[pa.RecordBatch]:
    """Rows as dealt.  sets: number of the column with the sets: waiting lines that a line of their item and salt is like;
    None: waiting lines and lines that the filters leave to each other."""

    def meet(xs: list[tuple], ys: pa.RecordBatch) -> tuple[set[int], np.ndarray]:
        """Numbers of the waiting lines of xs that a line of ys is like, or may be, and a flag for each of ys that may."""
        doc, line, n, at, even, odd = (ys.column(k).to_numpy() for k in range(3, 9))
        even, odd = even.view(np.uint64), odd.view(np.uint64)  # of signed numbers numpy counts the bits of the absolute
        if sets is not None:
            lists = ys.column(sets)
            off, words = lists.offsets.to_numpy(), lists.values.to_numpy()
        done, asked = set(), np.zeros(len(doc), bool)
        for i, (x_doc, x_line, x_n, x_at, x_even, x_odd, *x_words) in enumerate(xs):
            differ = differing(even, odd, n, np.uint64(x_even % (1 << 64)), np.uint64(x_odd % (1 << 64)), x_n)
            earlier = (doc < x_doc) | ((doc == x_doc) & (line < x_line))
            near = np.flatnonzero(earlier & may_match(x_n, n, differ, x_at, at, percent))
            if not len(near):
                continue
            asked[near] = True
            if sets is not None:
                size = off[near + 1] - off[near]
                same = np.isin(words[ranges(off[near].astype(np.int64), size)], x_words[0])
                common = np.add.reduceat(same, np.cumsum(size) - size, dtype=np.int64)
                if not ((100 + percent) * common >= percent * (size + len(x_words[0]))).any():
                    continue
            done.add(i)
        return done, asked

    def rows(item: int, places: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([item] * len(places), pa.int64()), *(pa.array([x[k] for x in places], t) for k, t in ((0, pa.int64()), (1, pa.int32())))], names=NEAR.fieldNames())

    key, xs = None, []
    for batch in batches:
        mark = np.stack([batch.column(k).to_numpy() for k in range(3)])
        edges = np.append(np.flatnonzero((np.diff(mark, axis=1) != 0).any(0)) + 1, batch.num_rows)
        last = 0
        for e in edges[: batch.num_rows]:
            part = batch.slice(last, e - last)
            if key != (mark[0, last], mark[1, last]):
                key, xs = (mark[0, last], mark[1, last]), []
            if mark[2, last] == 0:
                more = [] if sets is None else [(np.array(v.values) for v in part.column(sets))]
                xs += zip(*(part.column(k).to_pylist() for k in range(3, 9)), *more, strict=True)
            elif xs:
                done, asked = meet(xs, part)
                if done:
                    yield rows(int(key[0]), [xs[i] for i in done])
                if sets is None:
                    yield rows(int(key[0]), list(zip(part.column(3).filter(pa.array(asked)).to_pylist(), part.column(4).filter(pa.array(asked)).to_pylist(), strict=True)))
                else:
                    xs = [x for i, x in enumerate(xs) if i not in done]
            last = e


def removed_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", percent: int = PERCENT, rare_uses: int = RARE, part_words: int = PART_WORDS, part_bytes: int = PART_BYTES, group_rows: int = GROUP) -> DataFrame:
    """(doc, lines): numbers of the lines that go, for each document that has some."""
    if not 0 < percent <= 100:
        raise ValueError("percent is above 0 and at most 100")
    docs = docs.select(F.col(doc_id).cast("long").alias("doc"), F.col(text).alias("text"))
    parts = min(MOST_PARTS, 4 * int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    found = materialise(first_scan(docs, parts), "copies")
    copies = found.where("bins is null").select(*PLACE)
    alike = similar_lines(docs, found, copies, percent, rare_uses, part_words, part_bytes, group_rows)
    removed = materialise(copies.union(alike).groupBy("doc").agg(F.sort_array(F.collect_set("line")).alias("lines")), "removed-lines")
    discard(found, alike)
    return removed


def without_lines(docs: DataFrame, removed: DataFrame, doc_id: str, text: str) -> DataFrame:
    """docs with their removed lines gone, and `lines`, the numbers of those; a text all of whose lines go is empty."""
    names = docs.columns
    inner = docs.toDF(*[f"c{i}" for i in range(len(names))]).alias("d")  # no name of the table can clash with those used here
    key, body = (F.col(f"d.c{names.index(c)}") for c in (doc_id, text))
    joined = inner.join(small_lists(removed, "lines").alias("r"), key.cast("long") == F.col("r.doc"), "left")
    left = lambda whole: F.array_except(F.sequence(F.lit(0), F.size(whole) - 1), F.col("r.lines"))
    join = lambda whole: F.array_join(F.transform(left(whole), lambda i: F.get(whole, i)), "\n")
    kept = F.get(F.transform(F.array(F.split(body, "\n", -1)), join), 0)  # as a variable of transform the lines are split once
    cut = F.when(F.col("r.lines").isNull(), body).otherwise(kept)
    return joined.select(*[(cut if c == text else F.col(f"d.c{i}")).alias(c) for i, c in enumerate(names)], F.col("r.lines"))


def dedup_lines(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", percent: int = PERCENT, **options) -> DataFrame:
    """docs with every line gone that is like an earlier one; order and other columns stay."""
    return without_lines(docs, removed_lines(docs, doc_id, text, percent, **options), doc_id, text).drop(F.col("r.lines"))


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir, "doc_id", "text")
    cut = without_lines(docs, removed_lines(docs), "doc_id", "text")
    worded = lambda c: F.size(F.filter(F.split(F.coalesce(c, F.lit("")), "\n"), lambda s: s.rlike(r"[^\x20\x09-\x0D]"))).cast("long")
    n_removed = F.greatest(F.coalesce(F.size("r.lines"), F.lit(0)), F.lit(0)).cast("long")
    return cut.select("doc_id", (worded(F.col("text")) + n_removed).alias("n_lines"), n_removed.alias("n_removed"), F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))
