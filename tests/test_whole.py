"""Queries over whole tables, by their SQL and by rows of ids that a small table does not have."""

import duckdb
import pytest

from slicemm import catalogue

SF = "/root/testdata/sf0.001"
QUERIES, SQL = catalogue.queries(), catalogue.oracle_sql()


@pytest.mark.parametrize("name", ["W14_triangles", "O33_self_join", "O24_left_outer", "O24_right_outer", "O24_full_outer", "O76_except_all", "U4_cogrouped_map"])
def test_whole_table(spark, duck, name):
    df = QUERIES[name](spark, SF)
    got = sorted(map(tuple, df.collect()), key=repr)
    columns = ", ".join(f'"{c}"' for c in df.columns)
    assert got == sorted(duck.execute(f"select {columns} from ({SQL[name]})").fetchall(), key=repr) and got


def test_whole_segment(spark, tmp_path):
    """The same tables with customers from 300 on: their product is not empty."""
    con = duckdb.connect()
    for t, change in (("lineitem", ""), ("orders", "replace (o_custkey + 300 as o_custkey)"), ("customer", "replace (c_custkey + 300 as c_custkey)")):
        con.execute(f"copy (select * {change} from '{SF}/{t}.parquet') to '{tmp_path}/{t}.parquet' (format parquet)")
        con.execute(f"create view {t} as select * from '{tmp_path}/{t}.parquet'")
    got = {(r.row, r.col): r.v for r in QUERIES["W17_pipeline"](spark, str(tmp_path)).collect()}
    want = {(i, j): v for i, j, v in con.execute(f'select "row", col, v from ({SQL["W17_pipeline"]})').fetchall()}
    assert got == pytest.approx(want, rel=1e-9) and len(got) > 0
