"""Large sparse products are joined as arrays of a column and summed block by block; results are those of the plain join."""

import numpy as np
import pytest

from slicemm.functions.blocks import BlockSum
from slicemm.operators import sparse_path
from slicemm.operators.matrix import RelMatrix
from slicemm.operators.multiply import prepare
from slicemm.config import EngineConfig
from slicemm.plans.kernel_table import KernelTable


@pytest.fixture(scope="module")
def operand(spark):
    """Values on either side of zero, so that sums cancel, zeros, and NaN and infinity in one column each."""
    rng = np.random.default_rng(7)
    rows = [(int(i * 7), int(j), float(rng.integers(-2, 3))) for i in range(50) for j in range(40) if rng.random() < (0.6 if j % 3 else 0.05)]
    rows += [(3, 50, float("nan")), (5, 50, 1.0), (340, 50, 0.0), (3, 51, float("inf")), (5, 51, 2.0)]
    return spark.createDataFrame(rows, "row long, col long, v double")


def cells(df):
    return sorted((r.row, r.col, repr(r.v + 0.0)) for r in df.collect())


WAYS = {
    **{s: lambda m, s=s: sparse_path.join_aggregate(m, m, s) for s in sparse_path.SEMIRINGS},
    "merge": lambda m: sparse_path.join_aggregate(m, m, hint="merge"),
    "hash": lambda m: sparse_path.join_aggregate(m, m, hint="shuffle_hash"),
    "rowwise": lambda m: sparse_path.rowwise_spgemm(m, m),
}


@pytest.mark.parametrize("way", WAYS)
@pytest.mark.parametrize("band", [128, 1024])
def test_blocks_are_summed_in_their_task(spark, operand, monkeypatch, way, band):
    want = cells(WAYS[way](operand))
    monkeypatch.setattr(sparse_path, "PLAIN", 0)
    monkeypatch.setattr(sparse_path, "BAND", band)
    df = WAYS[way](operand)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapGroupsInArrow" in plan and "explode" not in plan
    assert {"merge": "SortMergeJoin", "hash": "ShuffledHashJoin"}.get(way, "Join") in plan
    assert cells(df) == want


@pytest.mark.parametrize("most", [1, 3, 100])
def test_sparse_route_keeps_its_cutoffs(spark, operand, monkeypatch, most):
    """Pairs of buckets beyond the cut-off stay out, those of odd slices come in."""
    kernel = np.where(np.add.outer(np.arange(100), np.arange(100)) < most, 0, 3)
    cfg, table = EngineConfig(k_c=16), KernelTable(kernel).repair()
    m = RelMatrix(operand).sized()
    left, right = (prepare(m, h, cfg).cells for h in (2, 3))
    want = cells(sparse_path.sparse_route(left, right, table))
    monkeypatch.setattr(sparse_path, "PLAIN", 0)
    monkeypatch.setattr(sparse_path, "BAND", 128)
    df = sparse_path.sparse_route(left, right, table)
    assert "FlatMapGroupsInArrow" in df._jdf.queryExecution().executedPlan().toString()
    assert cells(df) == want


@pytest.mark.parametrize("semiring", ["plus_times", "max_times", "min_plus"])
@pytest.mark.parametrize("low", [1, -3])
def test_full_and_thin_blocks(semiring, low):
    """Blocks held as an array and blocks that are sorted, filled in several calls."""
    rng = np.random.default_rng(1)
    for side, share in ((32, 0.6), (300, 0.02)):
        block, want = BlockSum(side, semiring), {}
        for _ in range(3):
            sides = [np.where(rng.random((side, 9)) < share, rng.integers(low, 4, (side, 9)), 99) for _ in range(2)]
            lists = [[np.flatnonzero(s[:, k] != 99) for k in range(9)] for s in sides]
            ends = [np.cumsum([0, *map(len, x)]) for x in lists]
            block.put(*[{"at": np.concatenate(x).astype(np.int16), "v": np.concatenate([s[i, k] for k, i in enumerate(x)]).astype(float)} for s, x in zip(sides, lists, strict=True)], *ends)
            for k in range(9):
                for i in lists[0][k]:
                    for j in lists[1][k]:
                        a, b = float(sides[0][i, k]), float(sides[1][j, k])
                        now = want.get((i, j))
                        want[i, j] = {"plus_times": lambda: a * b + (now or 0), "max_times": lambda: a * b if now is None else max(now, a * b), "min_plus": lambda: a + b if now is None else min(now, a + b)}[semiring]()
        got = {(i, j): v for part in block.cells() for i, j, v in zip(*part, strict=True)}
        assert got == want and (block.out is None) == (side == 300)
