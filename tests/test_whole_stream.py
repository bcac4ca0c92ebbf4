"""The maintained product takes events of every id."""

import shutil

from slicemm import catalogue

SF = "/root/testdata/sf0.001"


def test_maintained_product_of_all_events(spark, duck, tmp_path):
    duck.execute(f"copy (select * replace (event_id + 1500 as event_id) from '{SF}/events.parquet') to '{tmp_path}/all.parquet' (format parquet)")
    shutil.move(tmp_path / "all.parquet", tmp_path / "events.parquet")
    cells = f"select user_id as r, cast(date_diff('hour', timestamp '2024-01-01', ts) as bigint) as c, count(*)::double as v from '{tmp_path}/events.parquet' {{}} group by 1, 2"
    product = lambda where: dict(((i, j), v) for i, j, v in duck.execute(f"with m as ({cells.format(where)}) select a.r, b.r, sum(a.v * b.v) from m a join m b on a.c = b.c group by 1, 2").fetchall())
    got = {(x.row, x.col): x.v for x in catalogue.queries()["S2_maintained_product"](spark, str(tmp_path)).collect()}
    assert got == product("")
    assert got != product("where event_id < 2000")
