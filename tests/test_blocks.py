"""No partial product is shuffled where there are many of them, whatever the route; results are those of the plain join."""

import numpy as np
import pytest

from slicemm.config import EngineConfig
from slicemm.functions.kernels import matched_pairs
from slicemm.operators import baselines, dense_path, sparse_path
from slicemm.operators.matrix import RelMatrix
from slicemm.operators.multiply import multiply


@pytest.fixture(scope="module")
def operand(spark):
    """Forty rows in two far groups that share only every third column; columns of one and of many cells."""
    rng = np.random.default_rng(5)
    rows = [(int(i + 5000 * (i >= 20)), int(j + (100 if i >= 20 and j % 3 else 0)), float(rng.integers(1, 9))) for i in range(40) for j in range(60) if rng.random() < (0.9 if j % 5 else 0.1)]
    x = np.zeros((5040, 160))
    for i, j, v in rows:
        x[i, j] = v
    return RelMatrix(spark.createDataFrame(rows, "row long, col long, v double"), 5040, 160), x @ x.T


def exchanges(df):
    return [line for line in df._jdf.queryExecution().executedPlan().toString().split("\n") if "Exchange hashpartitioning" in line]


def cells(df):
    return {(r.row, r.col): r.v for r in df.collect()}


WAYS = {
    "join": lambda m: sparse_path.join_aggregate(m.df, m.df),
    "merge": lambda m: sparse_path.join_aggregate(m.df, m.df, hint="merge"),
    "hash": lambda m: sparse_path.join_aggregate(m.df, m.df, hint="shuffle_hash"),
    "rowwise": lambda m: sparse_path.rowwise_spgemm(m.df, m.df),
    "sparse_only": lambda m: multiply(m, m, EngineConfig(k_c=16), mode="sparse_only"),
    "hybrid": lambda m: multiply(m, m, EngineConfig(k_c=16, band=8), mode="hybrid"),
    "gemm": lambda m: multiply(m, m, EngineConfig(band=8), mode="gemm"),
    "coarse": lambda m: baselines.coarse_partition(m, m, 45, EngineConfig(band=8)),
    "heavy_light": lambda m: baselines.heavy_light_self(m, 10, EngineConfig(band=8)),
    "big_tile": lambda m: baselines.big_tile(m, m, 32, EngineConfig(band=8)),
}


@pytest.mark.parametrize("way", WAYS)
def test_partial_products_stay_in_their_task(spark, operand, monkeypatch, way):
    monkeypatch.setattr(sparse_path, "PLAIN", 0)
    monkeypatch.setattr(sparse_path, "BAND", 8)
    m, want = operand
    df = WAYS[way](m)
    summed = lambda line: "(row#" in line and ", col#" in line or "b_row#" in line and way != "coarse"  # noqa: E731 - one join of coarse has too few products here to be dealt
    assert not [line for line in exchanges(df) if summed(line)]
    assert cells(df) == {(int(i), int(j)): want[i, j] for i, j in zip(*np.nonzero(want), strict=True)}


def test_bands_meet_only_where_they_share_a_chunk(spark, monkeypatch):
    """Two bands without a common column make two blocks, not four, and each band is copied once a side."""
    monkeypatch.setattr(dense_path, "CHUNK", 1)
    rows = [(i, i // 4 * 64 + j, "bucket") for i in range(8) for j in range(5)]
    cfg = EngineConfig(band=4)
    x = spark.createDataFrame(rows, "row long, col long, v string").selectExpr("row", "col", "1.0d as v", "col div 64 as strip", "0 as bucket", "false as slice_odd")
    packed = dense_path.pack(x, cfg.band, cfg.k_c)
    assert packed.count() == 2
    assert len(cells(dense_path.block_gemm(x.select("row", "col", "v"), x.select("row", "col", "v"), cfg))) == 32
    assert dense_path.blocks(packed, packed).count().count() == 2


def test_matched_pairs_in_small_steps():
    rng = np.random.default_rng(2)
    x, y = ({"row": rng.integers(0, 9, 80), "col": rng.integers(0, 16, 80), "bucket": rng.integers(0, 4, 80), "odd": rng.random(80) < 0.1, "v": rng.random(80)} for _ in range(2))
    sparse = np.add.outer(np.arange(4), np.arange(4)) < 3
    want, got = np.zeros((9, 9)), np.zeros((9, 9))
    for i in range(80):
        for j in range(80):
            if x["col"][i] == y["col"][j] and (sparse[x["bucket"][i], y["bucket"][j]] or x["odd"][i] or y["odd"][j]):
                want[x["row"][i], y["row"][j]] += x["v"][i] * y["v"][j]
    for i, j, v in matched_pairs(x, y, sparse, 7):
        np.add.at(got, (i, j), v)
    assert np.allclose(got, want)


def test_columns_of_one_side_only(spark):
    """Operands whose columns lie apart have an empty product in every mode, and nothing is laid out for it."""
    a = RelMatrix(spark.range(30).selectExpr("id as row", "id % 5 as col", "1.0d as v"))
    b = RelMatrix(spark.range(30).selectExpr("id as row", "10 + id % 5 as col", "1.0d as v"))
    for mode in ("auto", "hybrid", "dense_only"):
        df = multiply(a, b, mode=mode)
        assert df.count() == 0 and "InArrow" not in df._jdf.queryExecution().executedPlan().toString()


def test_copies_travel_as_arrays(spark, monkeypatch):
    """Where a column has many cells in a band, copies of them are one row each; nothing is lost, nulls and repeated cells included."""
    rows = [(r * 100 if r % 9 else None, c, float(r % 5) if r % 7 else None) for r in range(60) for c in range(6) if (r + c) % 3] + [(100, 1, 2.0), (-5, 2, 3.0)]
    m = spark.createDataFrame(rows, "row long, col long, v double")
    order = lambda df: sorted((tuple(r) for r in df.collect()), key=repr)
    want, whole = order(sparse_path.join_aggregate(m, m)), order(sparse_path.rowwise_spgemm(m, m))
    monkeypatch.setattr(sparse_path, "PLAIN", 0)
    monkeypatch.setattr(sparse_path, "BAND", 1000)
    x, y, keys = sparse_path.by_bands(sparse_path.prefixed(m, "a_"), sparse_path.prefixed(m, "b_"))
    assert keys and all("explode" in df._jdf.queryExecution().toString() for df in (x, y))
    assert x.columns == ["a_row", "a_col", "a_v", "a_a", "a_b"] and y.columns == ["b_row", "b_col", "b_v", "b_b", "b_a"]
    assert order(sparse_path.join_aggregate(m, m)) == want and order(sparse_path.rowwise_spgemm(m, m)) == whole
    assert order(sparse_path.join_aggregate(m, m, hint="merge")) == want == order(sparse_path.join_aggregate(m, m, hint="shuffle_hash"))


def test_groups_of_blocks_bound_copies(spark, monkeypatch):
    """Thirty-two bands that all meet are copied once a group of the opposite side, not once a band, and no block is lost."""
    rng = np.random.default_rng(3)
    x = np.where(rng.random((32, 40)) < 0.5, rng.integers(1, 9, (32, 40)), 0).astype(float)
    m = spark.createDataFrame([(int(i), int(j), float(x[i, j])) for i, j in zip(*np.nonzero(x), strict=True)], "row long, col long, v double")
    want = x @ x.T
    cfg = EngineConfig(band=1, k_c=8)
    labelled = m.selectExpr("row", "col", "v", "col div 8 as strip", "0 as bucket", "false as slice_odd")
    packed = dense_path.pack(labelled, 1, 8)
    assert sum(r["count"] for r in dense_path.blocks(packed, packed).count().collect()) <= 2 * 32 * 4
    monkeypatch.setattr(dense_path, "HELD", 1)  # bands are unpacked anew
    monkeypatch.setattr(dense_path, "SPLITS", (5, 2))
    for way in (dense_path.block_gemm(m, m, cfg), multiply(RelMatrix(m), RelMatrix(m), EngineConfig(band=7, k_c=8), mode="hybrid")):
        assert cells(way) == {(int(i), int(j)): want[i, j] for i, j in zip(*np.nonzero(want), strict=True)}


def test_nothing_is_shuffled_for_columns_that_lie_apart(spark):
    a = RelMatrix(spark.range(30).selectExpr("id as row", "id % 5 as col", "1.0d as v"))
    b = RelMatrix(spark.range(30).selectExpr("id as row", "10 + id % 5 as col", "2 as v"))
    df = multiply(a, b)
    assert df.collect() == [] and "Exchange" not in df._jdf.queryExecution().optimizedPlan().toString() + df._jdf.queryExecution().executedPlan().toString()
    assert df.schema == sparse_path.join_aggregate(a.df, b.df).schema
