"""The dense route: packed bands of labelled cells meet per output block, in Arrow tasks that own disjoint parts of the result.

A band's cells are packed and compressed once, by chunks of strips, and kept; only packed bands are copied, and only to those
groups of output blocks whose opposite bands hold the same chunk.  A task gets the groups of bands whose blocks it owns, walks
them block by block and strip by strip, and hands each block on when it is done, so memory is one output block and the packed
cells of its bands, and no partial result is shuffled.  Groups are as fine as copies of `COPIED` bytes allow.  Pairs that the
table calls sparse, and non-finite slices, are matched element by element in the same task where both routes are wanted.
"""

from __future__ import annotations

import math
import zlib
from collections import OrderedDict
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..config import EngineConfig
from ..functions.kernels import matched_pairs, strip_product, together
from ..sources.scratch import kept

RESULT = T.StructType([T.StructField("row", T.LongType(), False), T.StructField("col", T.LongType(), False), T.StructField("v", T.DoubleType(), False)])  # no nulls: Spark then takes rows over without looking for them
PACKED = "band long, chunk long, height int, size int, payload binary"
CHUNK = 256  # strips of a payload
FIELDS = (("row", np.int32), ("strip", np.int32), ("col", np.int32), ("bucket", np.int16), ("odd", np.bool_), ("v", np.float64))
COPIED = 192 << 20  # bytes of packed bands that may be copied for more tasks than there must be
GRAIN = 256 << 10  # bytes of packed bands for which another group pays
HELD = 64 << 20  # bytes of packed bands of one side in a task, and of its unpacked bands that are kept
SPLITS = (90, 64, 45, 32, 22, 16, 11, 8, 6, 4, 3, 2, 1)  # groups of bands a side
WIDE = 8  # strips of one array product
SMALL = 500_000  # rows of (band, chunk) that are broadcast


def shrink(columns: list[np.ndarray]) -> bytes:
    """Columns as bytes, equal bytes of the values together, compressed."""
    return zlib.compress(b"".join(np.ascontiguousarray(c).view(np.uint8).reshape(len(c), -1).T.tobytes() for c in columns), 1)


def grow(payload: bytes) -> dict[str, np.ndarray]:
    raw = np.frombuffer(zlib.decompress(payload), np.uint8)
    widths = [np.dtype(kind).itemsize for _, kind in FIELDS]
    n, at, out = len(raw) // sum(widths), 0, {}
    for (name, kind), width in zip(FIELDS, widths, strict=True):
        out[name] = np.ascontiguousarray(raw[at : at + n * width].reshape(width, n).T).view(kind).ravel()
        at += n * width
    return out


def pack(cells: DataFrame, band: int, k_c: int) -> DataFrame:
    """(band, chunk, height, payload) of labelled cells, written once; rows, columns and strips are counted from their band, strip and chunk."""
    placed = cells.select(F.expr(f"row div {band}").alias("band"), F.expr(f"strip div {CHUNK}").alias("chunk"), "row", "col", F.col("v").cast("double").alias("v"), "strip", F.col("bucket").cast("short").alias("bucket"), F.col("slice_odd").alias("odd"))

    def run(key, t):
        b, chunk = (int(k.as_py()) for k in key)
        col = {name: t.column(name).to_numpy() for name, _ in FIELDS}
        order = np.lexsort((col["col"], col["row"], col["strip"]))
        col = {name: c[order] for name, c in col.items()}
        col["col"] = col["col"] - col["strip"] * k_c
        col["strip"] = col["strip"] - chunk * CHUNK
        col["row"] = col["row"] - b * band
        payload = shrink([col[name].astype(kind) for name, kind in FIELDS])
        return pa.table([pa.array([b], pa.int64()), pa.array([chunk], pa.int64()), pa.array([int(col["row"].max()) + 1], pa.int32()), pa.array([len(payload)], pa.int32()), pa.array([payload], pa.binary())], names=["band", "chunk", "height", "size", "payload"])

    return kept(placed.groupBy("band", "chunk").applyInArrow(run, PACKED), "bands")


def splits(a: DataFrame, b: DataFrame) -> tuple[int, int, int]:
    """Bands of a group on either side, and groups on the right: the finest for which copies keep to COPIED, else the coarsest
    that feeds every core and keeps a group within HELD."""
    spark = a.sparkSession
    sizes = [(r.n or 0, r.size or 0) for r in (x.agg((F.max("band") + 1).alias("n"), F.sum("size").alias("size")).first() for x in ((a,) if b is a else (a, b)))]
    (n_a, held_a), (n_b, held_b) = sizes[0], sizes[-1]
    least = max(math.ceil(math.sqrt(2 * spark.sparkContext.defaultParallelism)), math.ceil(max(held_a, held_b) / HELD))
    most = max(least, (held_a + held_b) // GRAIN)
    tall = {s: (max(1, -(-n_a // s)), max(1, -(-n_b // s))) for s in sorted({*SPLITS, least}) if least <= s <= most}
    if len(tall) == 1 or (held_a + held_b) * max(tall) <= COPIED:
        s = max(tall)
        return *tall[s], -(-n_b // tall[s][1]) or 1
    tried = lambda keys, i: keys.select("chunk", F.inline(F.array(*[F.struct(F.lit(s).alias("s"), F.expr(f"band div {tall[s][i]}").alias("group")) for s in tall]))).distinct().groupBy("s", "chunk").agg(F.count(F.lit(1)).alias("n"))
    sent = lambda keys, other, i: keys.groupBy("chunk").agg(F.sum("size").alias("size")).join(tried(other, i), "chunk").groupBy("s").agg(F.sum(F.col("size") * F.col("n")).alias("bytes"))
    copied = sent(a, b, 1).unionByName(sent(b, a, 0)).groupBy("s").agg(F.sum("bytes").alias("bytes")).collect()
    s = max((r.s for r in copied if r.bytes <= COPIED), default=least)
    return *tall[s], -(-n_b // tall[s][1])


def blocks(a: DataFrame, b: DataFrame) -> DataFrame:
    """Packed bands of both operands, copied to the groups of output blocks that need them, one task a group."""
    own_a, own_b, wide = splits(a, b)
    left, right = (x.select(F.expr(f"band div {own}").alias(name), "chunk").distinct() for x, own, name in ((a, own_a, "I"), (b, own_b, "J")))
    small = lambda keys: F.broadcast(keys) if keys.count() <= SMALL else keys
    task = (F.col("I") * wide + F.col("J")).cast("int").alias("task")
    x = a.withColumn("I", F.expr(f"band div {own_a}")).join(small(right), "chunk").select(task, F.lit(0).alias("side"), "band", "chunk", "height", "payload")
    y = b.withColumn("J", F.expr(f"band div {own_b}")).join(small(left), "chunk").select(task, F.lit(1).alias("side"), "band", "chunk", "height", "payload")
    last = a.agg(F.max("band")).first()[0]
    return x.unionByName(y).repartitionById(((last or 0) // own_a + 1) * wide, "task").groupBy("task")


def scatter(rows: np.ndarray, cols: np.ndarray, v: np.ndarray, shape: tuple[int, int], dtype) -> np.ndarray:
    out = np.zeros(shape, dtype)
    out[rows, cols] = v
    return out


class Strip:
    """A band's cells of one strip: the finite ones as an array, over all rows of the band if half of them have a cell."""

    def __init__(self, cells: dict[str, np.ndarray], strip: int, height: int, k_c: int, dtype, structural: bool):
        lo, hi = np.searchsorted(cells["strip"], (strip, strip + 1))
        self.cells = {name: c[lo:hi] for name, c in cells.items()}
        odd = self.cells["odd"]
        self.odd = bool(odd.any())
        own = {name: c[~odd] for name, c in self.cells.items()} if self.odd else self.cells
        self.bucket = np.full(height, -1)
        self.bucket[own["row"]] = own["bucket"]
        self.rows = np.flatnonzero(self.bucket >= 0)
        self.classes = np.unique(self.bucket[self.rows])
        self.whole = 2 * len(self.rows) >= height
        at = own["row"]
        if not self.whole:
            at, self.bucket = np.searchsorted(self.rows, at), self.bucket[self.rows]
        shape = (len(self.bucket), k_c)
        self.x = scatter(at, own["col"], own["v"], shape, dtype)
        self.p = scatter(at, own["col"], 1.0, shape, np.float32) if structural else None
        self.k_c = k_c

    @property
    def used(self) -> np.ndarray:
        out = np.zeros(self.k_c, bool)
        out[self.cells["col"]] = True
        return out


def multiply_block(left: dict[int, dict], right: dict[int, dict], heights: tuple[int, int], k_c: int, product: Callable, sparse: np.ndarray | None, structural: bool, dtype: str, whole: np.ndarray | None = None, skip: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows and columns within their bands, and values, of one output block; left, right: unpacked cells by chunk.

    product(x, bx, y, by) multiplies the dense parts of a strip; sparse[a, b] says which pairs of buckets are matched element by
    element, as those of an odd slice are (None: neither is multiplied); whole[a, b] which pairs may be part of one array
    product: strips of such pairs alone are multiplied several at once.
    """
    out = np.zeros(heights, dtype)
    seen = np.zeros(heights, np.float32) if structural else None
    pending: list[tuple[Strip, Strip]] = []

    def flush() -> None:
        nonlocal out, seen
        if not pending:
            return
        at = np.concatenate([x.used & y.used for x, y in pending])
        some = np.flatnonzero(at) if skip and 4 * at.sum() < 3 * len(at) else slice(None)
        for total, name in ((out, "x"), (seen, "p")):
            if total is not None:
                x, y = (np.hstack([getattr(pair[i], name) for pair in pending])[:, some] for i in (0, 1))
                total += x @ y.T
        pending.clear()

    for now in sorted(left.keys() & right.keys()):
        for strip in np.intersect1d(left[now]["strip"], right[now]["strip"]):
            x, y = (Strip(side[now], strip, height, k_c, dtype, structural) for side, height in zip((left, right), heights, strict=True))
            if len(x.rows) and len(y.rows):
                if whole is not None and x.whole and y.whole and whole[np.ix_(x.classes, y.classes)].all():
                    pending.append((x, y))
                    if len(pending) == WIDE:
                        flush()
                else:
                    where = np.ix_(*[np.arange(h) if s.whole else s.rows for s, h in zip((x, y), heights, strict=True)])
                    out[where] += product(x.x, x.bucket, y.x, y.bucket)
                    if structural:
                        seen[where] += product(x.p, x.bucket, y.p, y.bucket)
            if sparse is not None and (x.odd or y.odd or sparse[np.ix_(x.classes, y.classes)].any()):
                for i, j, v in matched_pairs(x.cells, y.cells, sparse):
                    np.add.at(out, (i, j), v.astype(dtype))
                    if structural:
                        seen[i, j] = 1
    flush()
    at = np.flatnonzero(seen if structural else out)
    i = at // max(1, heights[1])
    return i, at - i * heights[1], out.ravel()[at].astype(np.float64, copy=False)


def multiply_group(batches: Iterator[pa.RecordBatch], multiply: Callable) -> Iterator[tuple]:
    """(left band, right band, multiply(left, right, heights)) of each output block of a task; left and right are unpacked cells by chunk."""
    packed: tuple[dict, dict] = ({}, {})
    for t in batches:
        for side, band, chunk, height, payload in zip(*[t.column(c).to_pylist() for c in ("side", "band", "chunk", "height", "payload")], strict=True):
            packed[side].setdefault(band, {})[chunk] = (height, payload)
    unpacked: OrderedDict = OrderedDict()  # right bands that several left ones meet
    held = 0
    for i, left in sorted(packed[0].items()):
        x = None
        for j, right in sorted(packed[1].items()):
            shared = left.keys() & right.keys()
            if not shared:
                continue
            x = x or {chunk: grow(payload) for chunk, (_, payload) in left.items()}
            for chunk in shared:
                if (j, chunk) not in unpacked:
                    unpacked[j, chunk] = grow(right[chunk][1])
                    held += sum(c.nbytes for c in unpacked[j, chunk].values())
            y = {chunk: unpacked[j, chunk] for chunk in shared}
            yield i, j, multiply(x, y, tuple(max(h for h, _ in side.values()) for side in (left, right)))
            while held > HELD and unpacked:
                held -= sum(c.nbytes for c in unpacked.popitem(last=True)[1].values())


def by_block(a: DataFrame, b: DataFrame, cfg: EngineConfig, product: Callable, sparse: np.ndarray | None, structural: bool = True, dtype: str = "float64", whole: np.ndarray | None = None, skip: bool = True) -> DataFrame:
    band, k_c = cfg.band, cfg.k_c

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for i, j, (r, c, v) in multiply_group(batches, lambda x, y, heights: multiply_block(x, y, heights, k_c, product, sparse, structural, dtype, whole, skip)):
            yield pa.RecordBatch.from_arrays([pa.array(r + i * band), pa.array(c + j * band), pa.array(v)], names=RESULT.fieldNames())

    left = pack(a, band, k_c)
    return blocks(left, left if b is a else pack(b, band, k_c)).applyInArrow(run, RESULT)


def dense_route(a: DataFrame, b: DataFrame, cfg: EngineConfig, table: np.ndarray, structural: bool = True, both: bool = False) -> DataFrame:
    """a, b: labelled cells.  Their product over all pairs that the table does not call sparse; both: over all pairs."""
    skip = "skipping" not in cfg.ablate
    return by_block(a, b, cfg, lambda x, bx, y, by: strip_product(x, bx, y, by, table, skip), table == 0 if both else None, structural, "float32" if cfg.dtype == "float" else "float64", together(table), skip)


def block_gemm(a: DataFrame, b: DataFrame, cfg: EngineConfig, how: str = "blas", light: str | None = None) -> DataFrame:
    """Baseline: plain blocked dense product (of finite values), every position multiplied; cells with a partner come out.

    how='einsum' is a second dense implementation without the matrix library.  light: a predicate over `row`, `col` and further
    columns; cells that fulfil it, in whole columns of both operands, are matched element by element.
    """
    plain = lambda m: m.withColumn("strip", F.expr(f"col div {cfg.k_c}")).withColumn("bucket", F.lit(0)).withColumn("slice_odd", F.expr(light or "false"))
    product = (lambda x, bx, y, by: np.einsum("ik,jk->ij", x, y)) if how == "einsum" else (lambda x, bx, y, by: x @ y.T)
    x = plain(a)
    return by_block(x, x if b is a else plain(b), cfg, product, np.zeros((1, 1), bool) if light else None, whole=None if how == "einsum" else np.ones((1, 1), bool), skip=False)


def dense_tiles(c: DataFrame, band: int) -> DataFrame:
    """Dense output: (I, J, n_rows, n_cols, payload), payload the block's doubles row by row, little-endian."""
    schema = "I int, J int, n_rows int, n_cols int, payload binary"

    def run(key, t):
        i, j = int(t.column("I")[0].as_py()), int(t.column("J")[0].as_py())
        out = scatter(t.column("row").to_numpy() - i * band, t.column("col").to_numpy() - j * band, t.column("v").to_numpy(), (band, band), "<f8")
        return pa.table([pa.array([i], pa.int32()), pa.array([j], pa.int32()), pa.array([band], pa.int32()), pa.array([band], pa.int32()), pa.array([out.tobytes()], pa.binary())], names=["I", "J", "n_rows", "n_cols", "payload"])

    placed = c.select(F.expr(f"cast(row div {band} as int)").alias("I"), F.expr(f"cast(col div {band} as int)").alias("J"), "row", "col", F.col("v").cast("double").alias("v"))
    return placed.groupBy("I", "J").applyInArrow(run, schema)
