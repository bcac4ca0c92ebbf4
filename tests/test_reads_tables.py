"""Measures and look-ups work on given tables, not on data that the query makes up."""

import pytest

from slicemm import catalogue

SF = "/root/testdata/sf0.001"
QUERIES = catalogue.queries()


@pytest.mark.parametrize("name", ["B12_fastest", "C3_speedup", "C4_summary", "C5_breakdown", "M12_bucket", "M16_common_columns", "M51_kernel_lookup", "M52_cutoffs", "M53_closed_table"])
def test_reads_a_table(spark, name):
    df = QUERIES[name](spark, SF)
    text = df._jdf.queryExecution().executedPlan().toString()
    assert "FileScan parquet" in text and ("lineitem.parquet" in text or "events.parquet" in text)
    assert df.count() > 0
