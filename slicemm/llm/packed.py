"""Columns of unsigned numbers in one binary value, each in the narrowest type that holds its range, and whole parts of them.

Rows of arrays that travel by hash part are shipped as such values: a shuffle row is a piece of a column, not a number.
"""

from __future__ import annotations

import struct
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .common import trimmed

PIECE = T.StructType([T.StructField("part", T.IntegerType()), T.StructField("body", T.BinaryType())])
TYPES = (np.uint8, np.uint16, np.uint32, np.uint64)
LIMITS = np.array([np.iinfo(t).max for t in TYPES], np.uint64)
HEADER = np.dtype([("kind", "i1"), ("signed", "i1"), ("low", "<i8")])  # of a column


def pack(columns: tuple[np.ndarray, ...]) -> bytes:
    """Columns of equal length, int64 or uint64: their number, then for each the type, the least value and the differences to it."""
    n = len(columns[0])
    out = [struct.pack("<q", n)]
    for c in columns:
        signed = c.dtype != np.uint64
        low = int(c.min()) if n else 0
        span = int(c.max()) - low if n else 0
        kind = int(np.searchsorted(LIMITS, np.uint64(span)))
        diff = c.view(np.uint64) - np.array(low, np.int64 if signed else np.uint64).view(np.uint64)
        out += [struct.pack("<bbq", kind, signed, low if signed else low - (1 << 64) * (low >> 63)), diff.astype(TYPES[kind]).tobytes()]
    return b"".join(out)


def unpack(body: bytes) -> list[np.ndarray]:
    (n,) = struct.unpack_from("<q", body)
    at, out = 8, []
    while at < len(body):
        kind, signed, low = struct.unpack_from("<bbq", body, at)
        diff = np.frombuffer(body, TYPES[kind], n, at + 10).astype(np.uint64)
        at += 10 + n * np.dtype(TYPES[kind]).itemsize
        value = diff + np.array(low, np.int64).view(np.uint64)
        out.append(value.view(np.int64) if signed else value)
    return out


def pieces(parts: np.ndarray, columns: tuple[np.ndarray, ...]) -> pa.RecordBatch:
    """One row for each part that occurs in `parts`, which is sorted: what `pack` makes of its columns, found for all parts at once."""
    head = np.flatnonzero(np.append(True, parts[1:] != parts[:-1])) if len(parts) else np.zeros(0, np.int64)
    if not len(head):
        return pa.RecordBatch.from_arrays([pa.nulls(0, pa.int32()), pa.nulls(0, pa.binary())], names=PIECE.fieldNames())
    count = np.diff(np.append(head, len(parts)))
    bounds = list(zip(head.tolist(), (head + count).tolist(), strict=True))
    bodies = [[n] for n in items_of(count.astype("<i8"))]
    for c in columns:
        low, high = (op.reduceat(c, head).view(np.uint64) for op in (np.minimum, np.maximum))
        kind = np.searchsorted(LIMITS, high - low)
        diff = c.view(np.uint64) - np.repeat(low, count)
        said = np.empty(len(head), HEADER)
        said["kind"], said["signed"], said["low"] = kind, c.dtype != np.uint64, low.view(np.int64)
        values = {k: memoryview(diff.astype(TYPES[k])) for k in np.unique(kind).tolist()}
        for body, top, k, (a, b) in zip(bodies, items_of(said), kind.tolist(), bounds, strict=True):
            body += (top, values[k][a:b])
    return pa.RecordBatch.from_arrays([pa.array(parts[head].astype(np.int32)), pa.array([b"".join(b) for b in bodies], pa.binary())], names=PIECE.fieldNames())


def items_of(x: np.ndarray) -> list[bytes]:
    """The bytes of each entry."""
    whole, size = x.tobytes(), x.dtype.itemsize
    return [whole[k : k + size] for k in range(0, len(whole), size)]


def by_part(df: DataFrame, schema: T.StructType, solve: Callable[[int, list[np.ndarray], bool], Iterator[pa.RecordBatch]], limit: int | None) -> DataFrame:
    """solve(part, columns, whole) for each part; one of more than `limit` bytes comes in portions, none of which is `whole`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[bytes] = []
        now, size, cut = None, 0, False

        def flush(whole: bool) -> Iterator[pa.RecordBatch]:
            columns = [unpack(b) for b in held]
            held.clear()
            yield from solve(now, [np.concatenate(c) for c in zip(*columns, strict=True)], whole)

        for batch in batches:
            for part, body in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if part != now:
                    if held:
                        yield from flush(not cut)
                    now, size, cut = part, 0, False
                elif limit is not None and size > limit:
                    yield from flush(False)
                    size, cut = 0, True
                held.append(body.as_py())
                size += len(held[-1])
        if held:
            yield from flush(not cut)

    return df.repartition("part").sortWithinPartitions("part").mapInArrow(trimmed(run), schema)
