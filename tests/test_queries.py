"""Every query of the engine against its SQL on the smallest tables."""

import math

import pytest

from slicemm import catalogue

SF = "/root/testdata/sf0.001"
QUERIES, SQL = catalogue.queries(), catalogue.oracle_sql()
#: dimensions in these SQL texts hold at scale factor 0.01 only
FIXED = ("M10", "M11", "M13", "M14", "M15", "M17", "M18", "M19", "M23", "M28", "M29", "M30_estimate", "M41", "M8", "C6", "C7", "C12", "O30", "O54", "M31", "M32", "M4_profile")


def same(x, y):
    if isinstance(x, float) and isinstance(y, (float, int)):
        return math.isclose(x, y, rel_tol=1e-9, abs_tol=1e-9) or (x != x and y != y)
    return x == y


@pytest.mark.parametrize("name", [n for n in QUERIES if n in SQL and not n.startswith(FIXED)])
def test_query(spark, duck, name):
    df = QUERIES[name](spark, SF)
    names = sorted(df.columns)
    rows = sorted((tuple(r[c] for c in names) for r in df.collect()), key=repr)
    cur = duck.execute(SQL[name])
    columns = [c[0] for c in cur.description]
    assert sorted(columns) == names
    want = sorted((tuple(r[columns.index(c)] for c in names) for r in cur.fetchall()), key=repr)
    assert len(rows) == len(want)
    assert all(same(x, y) for a, b in zip(rows, want, strict=True) for x, y in zip(a, b, strict=True))
