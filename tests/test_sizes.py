"""Products and layouts of a matrix larger than one output band and than the tables at scale factor 0.01."""

import pytest

from slicemm import catalogue

QUERIES = catalogue.queries()


@pytest.fixture(scope="module")
def wide(spark, tmp_path_factory):
    """lineitem with full and thin rows, suppliers on either side of 1024 and parts beyond 2000."""
    rows = [(i, j, float(1 + (i * 7 + j) % 50)) for i in (*range(8), *range(1500, 1508), 2100) for j in (*range(64), *range(2496, 2560))]
    rows += [(i, j, 2.0) for i in range(3000, 3012) for j in (5, 2500)]
    path = str(tmp_path_factory.mktemp("wide"))
    spark.createDataFrame(rows, "l_suppkey long, l_partkey long, l_quantity double").write.parquet(f"{path}/lineitem.parquet")
    return path, rows


def test_routes_make_the_whole_product(spark, wide):
    path, rows = wide
    by_part, want, got = {}, {}, {}
    for i, j, v in rows:
        by_part.setdefault(j, []).append((i, v))
    for cells in by_part.values():
        for i, v in cells:
            for k, w in cells:
                want[i, k] = want.get((i, k), 0.0) + v * w
    for name in ("M23_dense_route", "M29_sparse_route"):
        for r in QUERIES[name](spark, path).collect():
            got[r.row, r.col] = got.get((r.row, r.col), 0.0) + r.v
    assert got == pytest.approx(want)


def test_effective_buckets_beyond_column_2000(spark, wide):
    got = QUERIES["M13_effective_capacity"](spark, wide[0]).collect()
    # width 64 in all strips of this matrix
    assert {(r.strip, r.slice): r.bucket for r in got} == {(r.strip, r.slice): min(99, (r.nnz - 1) * 100 // (r.n_sub * 64)) for r in got}
    r = QUERIES["M14_skipped_subrows"](spark, wide[0]).first()
    assert (r.all_subrows, r.filled) == (3012 * 40, 2 * (17 + 12))
