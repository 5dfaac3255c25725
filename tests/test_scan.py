"""The whole scan reads every order and agrees with its SQL."""

from __future__ import annotations

from tests import test_contract

views = test_contract.views


def test_scan_of_the_whole_table(spark, views):
    import __spark_entry__ as entry

    n = views.execute("SELECT count(*) FROM orders").fetchone()[0]
    assert entry.queries()["io_parquet_scan_whole"](spark, test_contract.SF).count() == n
    test_contract.test_case_agrees_with_its_sql(spark, views, "io_parquet_scan_whole")
