"""Exact set-similarity candidates by prefixes of rare items.

Items are ordered by how many sets hold them, then by hash.  Two sets with Jaccard t or more share an item among their
first n - ceil(t n) + 1 each; lengths and positions rule out more.  Any fixed order gives the same pairs in the end, so
frequencies are kept in a fixed number of bins, which are all the driver ever sees.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import trimmed

BINS = 1 << 16


def bin_counts(items: DataFrame, column: str, bins: int = BINS) -> np.ndarray:
    """Sets that hold an item of each bin; `column` is an array of distinct longs.  At most `bins` rows reach the driver."""
    rows = items.select(F.explode(column).alias("x")).groupBy(F.pmod("x", F.lit(bins)).cast("int").alias("bin")).agg(F.count(F.lit(1)).alias("n")).collect()
    out = np.zeros(bins, np.int64)
    for b, n in rows:
        out[b] = n
    return out


def prefix_length(n: np.ndarray, percent: int) -> np.ndarray:
    return np.where(n > 0, n - -(-n * percent // 100) + 1, 0)


def prefixes(items: DataFrame, node: str, column: str, counts: np.ndarray, percent: int) -> DataFrame:
    """(item, node, n, at): each set's first items, with its size and the item's place."""
    schema = T.StructType([T.StructField("item", T.LongType()), T.StructField("node", T.LongType()), T.StructField("n", T.IntegerType()), T.StructField("at", T.IntegerType())])
    shared = items.sparkSession.sparkContext.broadcast(counts)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = shared.value
        for batch in batches:
            for k in range(0, batch.num_rows, 500):
                part = batch.slice(k, 500)
                lists = part.column(1)
                size = np.diff(lists.offsets.to_numpy()).astype(np.int64)
                x = lists.flatten().to_numpy()
                yield emit(part.column(0), *first_items(x, size, counts, percent), size)

    def emit(nodes, item, row, at, size):
        return pa.RecordBatch.from_arrays([pa.array(item), nodes.cast(pa.int64()).take(pa.array(row)), pa.array(size[row].astype(np.int32)), pa.array(at.astype(np.int32))], names=schema.fieldNames())

    return items.select(node, column).mapInArrow(trimmed(run), schema)


def first_items(x: np.ndarray, size: np.ndarray, counts: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Item, set and place of every prefix item; x: the sets' items on end."""
    row = np.repeat(np.arange(len(size)), size)
    order = np.lexsort((x, counts[x % len(counts)], row))
    at = np.arange(len(x)) - np.repeat(np.cumsum(size) - size, size)
    keep = at < prefix_length(size, percent)[row]
    return x[order][keep], row[keep], at[keep]


def may_reach(n: str, m: str, at: str, other_at: str, percent: int) -> Column:
    """Length and position filters: could sets of these sizes, meeting at these places, overlap enough?"""
    n, m, at, other_at = map(F.col, (n, m, at, other_at))
    most = 1 + F.least(n - at - 1, m - other_at - 1)
    return (100 * F.least(n, m) >= percent * F.greatest(n, m)) & ((100 + percent) * most >= percent * (n + m))
