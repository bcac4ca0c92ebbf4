"""The worked example: subrow ranges, buckets, bucket-ordered columns and cut-offs, product."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from slicemm.config import EngineConfig
from slicemm.operators import layout
from slicemm.operators.matrix import RelMatrix, canonical, value_policy
from slicemm.operators.multiply import multiply, prepare
from slicemm.plans.kernel_table import KernelTable
from slicemm.sources.io import rows_source

ROWS = {0: [1, 3, 4, 5, 7], 1: [4, 6], 2: [5, 7], 3: [0, 4, 6], 4: [0, 1, 2, 7], 5: [2, 3, 5, 6]}
CFG = EngineConfig(m_r=3, n_r=3, k_c=4, buckets=2)
PRODUCT = [[145, 75, 380, 175, 468, 552], [75, 514, 0, 1154, 0, 969], [380, 0, 1460, 0, 1344, 1456], [175, 1154, 0, 3555, 1271, 2109], [468, 0, 1344, 1271, 7598, 2279], [552, 969, 1456, 2109, 2279, 12110]]


@pytest.fixture(scope="module")
def example(spark):
    return RelMatrix(rows_source(spark, [(r, c, float(10 * r + c + 1)) for r, cs in ROWS.items() for c in cs]).df, 6, 8)


def test_subrows_and_buckets(example):
    got = {(r.row, r.strip): (r.start, r.end) for r in layout.subrow_ranges(example.df, 4).collect()}
    assert got == {(0, 0): (0, 2), (0, 1): (2, 5), (1, 1): (5, 7), (2, 1): (7, 9), (3, 0): (9, 10), (3, 1): (10, 12), (4, 0): (12, 15), (4, 1): (15, 16), (5, 0): (16, 18), (5, 1): (18, 20)}
    sub = layout.subrows(example.df, 4)
    sl = layout.slices(sub, 3, CFG, 8)
    assert {(r.strip, r.slice): (r.nnz, r.bucket) for r in sl.collect()} == {(0, 0): (6, 0), (0, 1): (2, 0), (1, 0): (7, 1), (1, 1): (5, 0)}
    buckets = {(r.row, r.strip): r.bucket for r in layout.label(sub, sl, 3).collect()}
    assert [buckets[k] for k in sorted(buckets)] == [0, 1, 1, 1, 0, 0, 0, 0, 0, 0]


def test_bucket_ordered_column(example):
    cells = prepare(example, 3, CFG).cells
    column = [(r.row, r.bucket) for r in layout.bucket_columns(cells, 1).where("col = 4").collect()]
    assert column == [(3, 0), (0, 1), (1, 1)]
    offsets = {(r.bucket): (r.start, r.end) for r in layout.bucket_offsets(cells).where("col = 4").collect()}
    assert offsets == {0: (0, 1), 1: (1, 3)}


@pytest.mark.parametrize("mode", ["auto", "hybrid", "dense_only", "sparse_only", "gemm", "spgemm", "spmm"])
def test_product(example, mode):
    cells = {(r.row, r.col): r.v for r in multiply(example, example, CFG, mode=mode).collect()}
    assert len(cells) == 30
    assert all(cells.get((i, j), 0) == PRODUCT[i][j] for i in range(6) for j in range(6))


def random_matrix(spark, rng, n, k, density):
    x = rng.integers(-3, 4, (n, k)) * (rng.random((n, k)) < density)
    return x, RelMatrix(spark.createDataFrame([(int(i), int(j), float(x[i, j])) for i, j in zip(*np.nonzero(x), strict=True)], "row long, col long, v double"), n, k)


@pytest.mark.parametrize(("n", "k", "m", "density"), [(1, 1, 1, 1.0), (7, 5, 9, 0.5), (40, 130, 33, 0.06), (30, 64, 30, 0.3)])
def test_random_products(spark, n, k, m, density):
    rng = np.random.default_rng(n)
    x, a = random_matrix(spark, rng, n, k, density)
    y, b = random_matrix(spark, rng, m, k, density)
    want, meets = x @ y.T, (x != 0).astype(int) @ (y != 0).astype(int).T
    for mode in ("auto", "hybrid", "dense_only"):
        got = {(r.row, r.col): r.v for r in multiply(a, b, EngineConfig(k_c=16, m_r=3, n_r=4), mode=mode).collect()}
        assert set(got) == set(zip(*(map(int, z) for z in np.nonzero(meets)), strict=True))  # structural zeros stay
        assert all(v == want[i, j] for (i, j), v in got.items())


def test_every_pair_on_one_route(spark):
    """Ones times ones count how often each pair was multiplied."""
    rng = np.random.default_rng(3)
    rows = [(int(i), int(j), 1.0) for i in range(60) for j in range(100) if rng.random() < (0.02 if i % 3 else 0.7)]
    a = RelMatrix(spark.createDataFrame(rows, "row long, col long, v double"), 60, 100)
    table = KernelTable.measured(rng.random((4, 100, 100)))
    got = {(r.row, r.col): r.v for r in multiply(a, a, EngineConfig(k_c=16, m_r=3, n_r=4), mode="hybrid", table=table).collect()}
    x = np.zeros((60, 100))
    x[tuple(np.array([r[:2] for r in rows]).T)] = 1
    want = x @ x.T
    assert all(got.get((i, j), 0) == want[i, j] for i in range(60) for j in range(60))


def test_table_closure():
    rng = np.random.default_rng(0)
    for b in (2, 10, 50):
        t = KernelTable.measured(rng.random((4, b, b)))
        assert all((t.pick(i, j) == "SS") == (j < t.cutoff(i)) for i in range(b) for j in range(b))


def test_edge_cases(spark):
    empty = RelMatrix(spark.createDataFrame([], "row long, col long, v double"), 0, 0)
    assert multiply(empty, empty).count() == 0
    m = rows_source(spark, [(0, 0, 0.0), (0, 1, float("nan")), (1, 1, 2.0), (2, 5, -1.0), (3, 5, 1.0)])
    got = {(r.row, r.col): r.v for r in multiply(m, m, mode="hybrid").collect()}
    assert np.isnan(got[0, 1]) and np.isnan(got[0, 0]) and got[1, 1] == 4 and got[2, 3] == -1 and len(got) == 8
    cancel = rows_source(spark, [(0, 0, 1.0), (0, 1, 1.0), (1, 0, 1.0), (1, 1, -1.0)])
    for mode in ("dense_only", "spgemm"):
        assert {(r.row, r.col): r.v for r in multiply(cancel, cancel, mode=mode).collect()}[0, 1] == 0
    assert multiply(cancel, cancel, emit="nonzero").count() == 2
    with pytest.raises(ValueError):
        multiply(rows_source(spark, [(-1, 0, 1.0)]), m).count()
    with pytest.raises(ValueError):
        multiply(RelMatrix(m.df, 4, 6), RelMatrix(m.df, 4, 7))
    nulls = spark.createDataFrame([(0, 0, None), (0, 1, 3.0), (None, 1, 1.0)], "row long, col long, v double")
    assert value_policy(nulls, nulls="skip").count() == 2
    assert RelMatrix.of(nulls, "row", "col", "v").df.count() == 2
    with pytest.raises(Exception):
        value_policy(nulls).collect()
    twice = rows_source(spark, [(0, 0, 1.0), (0, 0, 2.0)])
    assert canonical(twice.df).first().v == 3.0


def test_wide_values(spark):
    """Whole numbers beyond the exact range of doubles, and decimals, never meet floating point."""
    big = RelMatrix(spark.createDataFrame([(0, 0, 2**40 + 1), (1, 0, 2**20 + 1)], "row long, col long, v long"))
    assert {(r.row, r.col): r.v for r in multiply(big, big).where("row <> col").collect()} == {(0, 1): (2**40 + 1) * (2**20 + 1), (1, 0): (2**40 + 1) * (2**20 + 1)}
    far = RelMatrix(spark.createDataFrame([(2**33, 7, 1.5), (1, 7, 2.0)], "row long, col long, v double"))
    assert {r.row for r in multiply(far, far, mode="spgemm").collect()} == {1, 2**33}
    money = RelMatrix(big.df.withColumn("v", F.lit("1.10").cast("decimal(12,2)")))
    assert str(multiply(money, money).first().v).startswith("1.21")
