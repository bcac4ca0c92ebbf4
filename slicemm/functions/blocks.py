"""Sums of an output block whose products come column by column, as lists of cells of either side."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

#: name: (values that two lists of values make, what adds them up, what a place holds before); as in SQL, NaN is the greatest value
SEMIRINGS = {
    "plus_times": (np.multiply, np.add, 0.0),
    "or_and": (lambda x, y: ((x != 0) & (y != 0)).astype(np.float64), np.maximum, -np.inf),
    "min_plus": (np.add, np.fmin, np.nan),
    "max_times": (np.multiply, np.maximum, -np.inf),
}
STEP = 1 << 16  # products made at once
FULL = 16  # a block with fewer products than this share of its places is sorted
EMIT = 1 << 16  # cells of a batch that comes out


class BlockSum:
    """A block of side x side places."""

    def __init__(self, side: int, semiring: str = "plus_times"):
        self.side = side
        self.combine, self.total, self.empty = SEMIRINGS[semiring]
        self.out = self.seen = None
        self.waiting: list[tuple[np.ndarray, np.ndarray]] = []
        self.held = 0

    def put(self, x: dict[str, np.ndarray], y: dict[str, np.ndarray], x_ends: np.ndarray, y_ends: np.ndarray, cut: np.ndarray | None = None) -> None:
        """x, y: at, v and, with cut, bucket and slice_odd of the cells; those of column k lie from ends[k] to ends[k + 1]."""
        n_y, column = np.diff(y_ends), np.repeat(np.arange(len(x_ends) - 1), np.diff(x_ends))
        order = np.argsort(x["at"], kind="stable")  # by row: products made at once then lie in few rows of the block
        x = {name: c[order] for name, c in x.items()}
        n, first = n_y[column[order]], y_ends[:-1][column[order]]
        rows, cols = x["at"].astype(np.int64) * self.side, y["at"].astype(np.int64)
        upto, begin = np.cumsum(n, dtype=np.int64), 0
        while begin < len(n):
            end = max(begin + 1, int(np.searchsorted(upto, (upto[begin - 1] if begin else 0) + STEP, "right")))
            here, q = n[begin:end], spread(first[begin:end], n[begin:end])
            left = {name: np.repeat(c[begin:end], here) for name, c in (x | {"at": rows}).items()}
            if cut is not None:
                keep = (y["bucket"][q] < cut[left["bucket"]]) | left["slice_odd"] | y["slice_odd"][q]
                left, q = {name: c[keep] for name, c in left.items()}, q[keep]
            self.add(left["at"] + cols[q], self.combine(left["v"], y["v"][q]))
            begin = end

    def add(self, at: np.ndarray, v: np.ndarray) -> None:
        if not len(at):
            return
        self.waiting.append((at, v))
        self.held += len(at)
        if self.out is not None or FULL * self.held >= self.side**2:
            self.flush()

    def flush(self) -> None:
        """Places count as seen where they aren't zero, as long as all there is to add is above zero."""
        if self.out is None:
            self.out = np.full(self.side**2, self.empty)
            self.seen = None if self.total is np.add else np.zeros(self.side**2, bool)
        for at, v in self.waiting:
            if self.seen is None and not v.min() > 0:
                self.seen = self.out != 0
            self.total.at(self.out, at, v)
            if self.seen is not None:
                self.seen[at] = True
        self.waiting, self.held = [], 0

    def cells(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Rows, columns and values of the places that a product has reached, some at a time."""
        if self.out is not None:
            at = np.flatnonzero(self.out if self.seen is None else self.seen)
            v = self.out[at] if len(at) < len(self.out) else self.out
        elif self.waiting:
            at, v = (np.concatenate(c) for c in zip(*self.waiting, strict=True))
            order = np.argsort(at, kind="stable")
            at = at[order]
            head = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
            at, v = at[head], self.total.reduceat(v[order], head)
        else:
            return
        for begin in range(0, len(at), EMIT):
            here = at[begin : begin + EMIT]
            i = here // self.side
            yield i, here - i * self.side, v[begin : begin + EMIT]


def spread(first: np.ndarray, n: np.ndarray) -> np.ndarray:
    """n numbers from first on, one run after another."""
    upto = np.cumsum(n, dtype=np.int64)
    out = np.repeat(first - (upto - n), n)
    out += np.arange(len(out))
    return out
