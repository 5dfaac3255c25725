"""Cases named for the returned-lines graph run on it, as does their SQL."""

from __future__ import annotations

import pytest

from cohesion.contract import all_cases
from tests import test_contract

views = test_contract.views
SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("key", ["group_counts_g2", "access_counts_g2", "exp2_index_size_g2"])
def test_case_on_the_larger_graph(spark, views, key):
    rows = {tuple(r) for r in all_cases()[key].run(spark, SF).collect()}
    assert rows != {tuple(r) for r in all_cases()[key.replace("g2", "g4")].run(spark, SF).collect()}
    if key == "access_counts_g2":
        assert all(r[2] > 0 for r in rows)
    if key == "exp2_index_size_g2":
        assert "leveltree" in {r[0] for r in rows}
    test_contract.test_case_agrees_with_its_sql(spark, views, key)
