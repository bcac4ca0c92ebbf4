"""Kernels over one strip of a tile: dense left block times dense right block, class by class of slice density.

Rows carry the bucket of their slice.  For each left bucket the right rows fall into at most three groups by kernel, so a
group is one array operation; which pairs meet under which kernel is as if slices were taken one by one.
"""

from __future__ import annotations

import numpy as np


def common(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Columns that hold a non-zero on either side."""
    return np.flatnonzero(x.any(0) & y.any(0))


def kernel_dd(x: np.ndarray, y: np.ndarray, skip: bool = True) -> np.ndarray:
    """Dense times dense over common columns only; over all of them if none can be skipped."""
    if skip:
        at = common(x, y)
        if len(at) < x.shape[1]:
            return x[:, at] @ y[:, at].T
    return x @ y.T


def kernel_sd(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Sparse left: each of its elements scales a column of the dense right block."""
    r, c = np.nonzero(x)
    out = np.zeros((x.shape[0], y.shape[0]), np.result_type(x, y))
    if len(r):
        part = x[r, c][:, None] * y.T[c]
        head = np.flatnonzero(np.append(True, r[1:] != r[:-1]))
        out[r[head]] = np.add.reduceat(part, head, axis=0)
    return out


def kernel_ds(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Sparse right: the mirror image."""
    return kernel_sd(y, x).T


def kernel_ss(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Sparse times sparse within a tile, for calibration: match elements by column."""
    (r, c), (s, d) = np.nonzero(x), np.nonzero(y)
    order = np.argsort(d, kind="stable")
    s, d = s[order], d[order]
    lo, hi = np.searchsorted(d, c, "left"), np.searchsorted(d, c, "right")
    i = np.repeat(np.arange(len(c)), hi - lo)
    j = np.arange(len(i)) - np.repeat(np.cumsum(hi - lo) - (hi - lo) - lo, hi - lo)
    out = np.zeros((x.shape[0], y.shape[0]), np.result_type(x, y))
    np.add.at(out, (r[i], s[j]), x[r[i], c[i]] * y[s[j], d[j]])
    return out


AREA = 256  # multiplications of an array product that take as long as one of an element that scales a column (300 to 600 measured)


def together(table: np.ndarray) -> np.ndarray:
    """Which pairs of buckets lose nothing in one array product with others: neither sparse nor so thin that single elements are quicker."""
    filled = np.arange(1, len(table) + 1)
    return (table != 0) & (AREA * np.minimum.outer(filled, filled) >= len(table))


BY_NUMBER = {1: kernel_sd, 2: kernel_ds, 3: kernel_dd}


def strip_product(x: np.ndarray, bx: np.ndarray, y: np.ndarray, by: np.ndarray, table: np.ndarray, skip: bool = True) -> np.ndarray:
    """Sum of all pairs that are not sparse; bx, by: bucket of each row (-1: not in the dense route)."""
    out = np.zeros((x.shape[0], y.shape[0]), np.result_type(x, y))
    for a in np.unique(bx[bx >= 0]):
        rows = np.flatnonzero(bx == a)
        kind = np.where(by >= 0, table[a][np.maximum(by, 0)], 0)
        for k in (1, 2, 3):
            cols = np.flatnonzero(kind == k)
            if len(cols):
                left, right = x[rows], y[cols]
                out[np.ix_(rows, cols)] += kernel_dd(left, right, skip) if k == 3 else BY_NUMBER[k](left, right)
    return out


def matched_pairs(x: dict[str, np.ndarray], y: dict[str, np.ndarray], sparse: np.ndarray, most: int = 1 << 21):
    """Elements of a strip that meet in a column and whose buckets are sparse to each other or whose slice is odd: (rows, rows, products), some at a time.

    x, y: row, col, bucket, odd and v of the elements.
    """
    bx, px = np.unique(x["bucket"], return_inverse=True)
    by, py = np.unique(y["bucket"], return_inverse=True)
    near = sparse[np.ix_(bx, by)]
    odd_x, odd_y = np.unique(x["col"][x["odd"]]), np.unique(y["col"][y["odd"]])
    x = {k: c[near.any(1)[px] | x["odd"] | np.isin(x["col"], odd_y)] for k, c in x.items()}  # the others meet no partner here
    y = {k: c[near.any(0)[py] | y["odd"] | np.isin(y["col"], odd_x)] for k, c in y.items()}
    order = np.argsort(y["col"], kind="stable")
    y = {k: c[order] for k, c in y.items()}
    lo, hi = np.searchsorted(y["col"], x["col"], "left"), np.searchsorted(y["col"], x["col"], "right")
    upto = np.cumsum(hi - lo)
    begin = 0
    while begin < len(lo):
        end = max(begin + 1, int(np.searchsorted(upto, (upto[begin - 1] if begin else 0) + most, "right")))
        n = (hi - lo)[begin:end]
        i = np.repeat(np.arange(begin, end), n)
        j = np.arange(len(i)) - np.repeat(np.cumsum(n) - n - lo[begin:end], n)
        keep = sparse[x["bucket"][i], y["bucket"][j]] | x["odd"][i] | y["odd"][j]
        i, j = i[keep], j[keep]
        yield x["row"][i], y["row"][j], x["v"][i] * y["v"][j]
        begin = end
