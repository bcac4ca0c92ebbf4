"""Shared helpers: scratch tables, size-checked broadcast, and byte-level word scanning in numpy."""

from __future__ import annotations

import contextlib
import ctypes
import tempfile
import uuid
from functools import wraps

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

WHITE = tuple(b"\x20\x09\x0a\x0b\x0c\x0d")
SPACE_RE = r"[\x20\x09-\x0D]+"
BROADCAST_ROWS = 20_000


# ---------------------------------------------------------------- scratch tables
def scratch_root(spark: SparkSession) -> str:
    """The shared folder named by spark.checkpoint.dir; a temporary one only where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith(("local[", "local-cluster")) and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = getattr(scratch_root, "local", None)
        if base is None:
            base = scratch_root.local = "file://" + tempfile.mkdtemp(prefix="slicemm-")
    return base.rstrip("/")


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
BATCH, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", 8 << 20  # both sides of a Python worker hold a batch or two


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet in the shared scratch folder and read it back: lineage ends here.

    Spark's own setting for it lets the shuffle files of this one query go when the query ends, as nothing reads them again.
    """
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/slicemm-{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    batch = spark.conf.get(BATCH)
    spark.conf.set(CLEANUP, "true")
    if not (at_most := batch.rstrip("bB")).isdigit() or int(at_most) > BATCH_BYTES:
        spark.conf.set(BATCH, BATCH_BYTES)
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
        spark.conf.set(BATCH, batch)
    try:
        jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
        jpath.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(jpath)
    except AttributeError:  # no JVM handle (a remote session): the folder's owner cleans up
        pass
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete scratch tables that nothing reads any more."""
    for df in tables:
        spark = df.sparkSession
        jpath = spark._jvm.org.apache.hadoop.fs.Path(df._scratch)
        jpath.getFileSystem(spark._jsc.hadoopConfiguration()).delete(jpath, True)


def small(df: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Mark a materialised df for broadcast only if it has at most `limit` rows; else leave it to a shuffle join."""
    return F.broadcast(df) if df.limit(limit + 1).count() <= limit else df


def shielded(f):
    """For operators on whole tables: columns of the input that begin with two underscores stand aside under other names, so
    none can clash with an operator's own.  They come back as they were, but for those whose name the operator itself adds."""

    @wraps(f)
    def run(docs: DataFrame, *args, **options):
        used = {x for x in (*args, *options.values()) if isinstance(x, str)}
        aside = {f"__in{i}": c for i, c in enumerate(docs.columns) if c.startswith("__") and c not in used}
        out = f(docs.withColumnsRenamed({c: new for new, c in aside.items()}), *args, **options)
        own = {c.lower() for c in out.columns if c not in aside}
        return out.select(*[F.col(f"`{c}`").alias(aside.get(c, c)) for c in out.columns if c not in aside or aside[c].lower() not in own])

    return run


def trim() -> None:
    """Give freed memory back to the system, Arrow's too: an idle Python worker would hold what its largest batch took."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def trimmed(run):
    """run for mapInArrow, that gives memory back when a task ends: its batches and arrays are gone by then."""

    def task(batches):
        yield from run(batches)
        trim()

    return task


def small_lists(lists: DataFrame, column: str, rows: int = 300_000) -> DataFrame:
    """Mark rows with an array of numbers for broadcast if rows and numbers are within bounds: at most some 25 MB."""
    n, numbers = lists.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.greatest(F.size(column), F.lit(0))), F.lit(0))).first()
    return F.broadcast(lists) if n <= rows and numbers <= 4 * rows else lists


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    df = table(spark, sf_dir, "documents")
    return df.select(*columns) if columns else df


def crc_bucket(column, modulus: int):
    """crc32 of the id written as text, modulo: fixes folds."""
    return F.crc32(column.cast("string").cast("binary")) % modulus


# ---------------------------------------------------------------- words in bytes
def word_table(kind: str) -> np.ndarray:
    """256 booleans: which bytes belong to a word.  Bytes of 0x80 and more always do, so UTF-8 is kept whole."""
    ok = np.ones(256, bool)
    if kind == "space":
        ok[list(WHITE)] = False
    else:  # letters and digits
        ok[:128] = False
        ok[0x30:0x3A] = ok[0x61:0x7B] = True
    return ok


SPACE_WORDS, ALNUM_WORDS = word_table("space"), word_table("alnum")
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32

ODD = np.uint64(0x9E3779B97F4A7C15)
INV = np.uint64(pow(int(ODD), -1, 1 << 64))
_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(30))
    x = x * _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    x ^= x >> np.uint64(31)
    return x


_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """ODD**i and ODD**-i modulo 2**64, for i in 0..n-1."""
    size = 1 << max(16, int(n - 1).bit_length())
    if size not in _powers:
        _powers.clear()
        up, down = np.full(size, ODD), np.full(size, INV)
        up[0] = down[0] = 1
        _powers[size] = np.multiply.accumulate(up), np.multiply.accumulate(down)
    up, down = _powers[size]
    return up[:n], down[:n]


class Words:
    """Words of a batch of texts, without a Python object for each.

    data: bytes of all texts on end; start, end: of each word in data; first: index of each text's first word
    (with one more entry for the end); hash: 64 bits of each word.
    """

    def __init__(self, column: pa.Array, inside: np.ndarray, lower: bool = False, hashed: bool = True):
        column = column.cast(pa.large_binary())
        if column.null_count:
            column = column.fill_null(b"")
        n = len(column)
        off = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + n + 1]
        body = column.buffers()[2]
        raw = np.frombuffer(body, np.uint8)[off[0] : off[-1]] if body is not None and n else np.zeros(0, np.uint8)
        self.data = data = LOWER[raw] if lower else raw
        self.off = off = off - off[0] if n else np.zeros(1, np.int64)
        mask = np.zeros(len(data) + 1, bool)
        mask[:-1] = inside[data]
        begins = mask[:-1].copy()
        begins[1:] &= ~mask[:-2]
        ends = mask[:-1] & ~mask[1:]
        inner = off[1:-1]
        inner = inner[(inner > 0) & (inner < len(data))]
        begins[inner] |= mask[inner]  # a word never runs on into the next text
        ends[inner - 1] |= mask[inner - 1]
        self.start, self.end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        self.first = np.searchsorted(self.start, off)
        self.n = np.diff(self.first)
        self.hash = self.hashes(self.start, self.end) if hashed else None

    def hashes(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hash of byte ranges: a polynomial in an odd base from prefix sums, then mixed with the length."""
        if not len(start):
            return np.zeros(0, np.uint64)
        out = np.empty(len(start), np.uint64)
        step = 1 << 19  # bytes a block: bounded memory for any text
        i = 0
        while i < len(start):
            lo = start[i]
            j = max(i + 1, int(np.searchsorted(end, lo + step)))
            hi = end[j - 1]
            up, down = powers(int(hi - lo) + 1)
            total = np.zeros(hi - lo + 1, np.uint64)
            np.cumsum((self.data[lo:hi].astype(np.uint64) + np.uint64(1)) * up[:-1], out=total[1:])
            s, e = start[i:j] - lo, end[i:j] - lo
            out[i:j] = (total[e] - total[s]) * down[s]
            i = j
        return mix(out ^ mix((end - start).astype(np.uint64)))

    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.n)), self.n)

    def word(self, i: int) -> bytes:
        return self.data[self.start[i] : self.end[i]].tobytes()


def ngram_hash(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of every run of n word hashes; entry i covers i..i+n-1."""
    m = len(h) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(m, np.uint64)
    if n <= 8:
        for k in range(n):
            out = mix(out * ODD + h[k : k + m] + np.uint64(k + 1))
        return out
    up, down = powers(len(h) + 1)
    total = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(mix(h) * up[:-1], out=total[1:])
    return mix((total[n:] - total[:-n]) * down[:m])


def inside_text(first: np.ndarray, n: int, total: int) -> np.ndarray:
    """For starts 0..total-n: does a run of n words from there stay within one text?"""
    m = total - n + 1
    if m <= 0:
        return np.zeros(0, bool)
    ok = np.ones(m + 1, np.int8)
    counts = np.diff(first)
    last = np.repeat(first[1:], counts)[:m]
    return np.arange(m) + n <= last if m else ok[:0].astype(bool)


def slide(x: np.ndarray, w: int, op=np.minimum) -> np.ndarray:
    """op over every window of w entries, by doubling; entry i covers i..i+w-1."""
    have = 1
    while have * 2 <= w:
        x = op(x[:-have], x[have:])
        have *= 2
    return op(x[: len(x) - (w - have)], x[w - have :]) if w > have else x


def signed(x: np.ndarray) -> np.ndarray:
    return x.astype(np.uint64).view(np.int64)


def ranges(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """start[i], start[i]+1, ... count[i] entries each, on end."""
    total = int(count.sum())
    if not total:
        return np.zeros(0, np.int64)
    begin = np.cumsum(count) - count
    return np.arange(total, dtype=np.int64) - np.repeat(begin - start, count)


def slices(batch: pa.RecordBatch, column: str, limit: int = 4 << 20):
    """The batch cut into runs of rows of about `limit` bytes of text: memory follows the limit, not Spark's batch."""
    text = batch.column(batch.schema.get_field_index(column)).cast(pa.large_binary())
    n = batch.num_rows
    if not n:
        return
    off = np.frombuffer(text.buffers()[1], np.int64)[text.offset : text.offset + n + 1]
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(off, off[i] + limit, "right")) - 1)
        yield batch.slice(i, min(j, n) - i)
        i = min(j, n)
