"""The driver contract: it imports without the training-data operators, and cases agree with their SQL."""

from __future__ import annotations

import subprocess
import sys

import duckdb
import pytest

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["g_page_link", "vertices_cust_part", "bicore_g2_5_5", "pred_bridged_g2", "index_nodes_g4", "core_search_g4", "join_asof", "join_interval", "agg_cube", "win_range_frame", "fn_array_hof", "st_session_users", "udf_hindex_native", "sql_functions", "exp5_vary_beta_g1"]


def test_imports_without_the_llm_folders():
    code = "import sys; sys.modules['cohesion.llm'] = None; import __spark_entry__ as e; q = e.queries(); assert len(q) > 100 and not any(k.startswith('op1_') or k == 'pipeline' for k in q); e.oracle_sql()"
    root = __file__.rsplit("/tests/", 1)[0]
    assert subprocess.run([sys.executable, "-c", code], cwd=root, capture_output=True).returncode == 0


def test_nothing_outside_imports_the_llm_folder():
    from pathlib import Path

    root = Path(__file__).parent.parent / "cohesion"
    assert not [p for p in root.rglob("*.py") if "llm" not in p.parts and "cohesion.llm" in p.read_text()]


@pytest.fixture(scope="module")
def views():
    con = duckdb.connect()
    for name in TABLES:
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{SF}/{name}.parquet'")
    return con


@pytest.mark.parametrize("key", SAMPLE)
def test_case_agrees_with_its_sql(spark, views, key):
    import __spark_entry__ as entry

    df = entry.queries()[key](spark, SF)
    columns = sorted(df.columns)
    expected = sorted(map(tuple, views.execute(f"SELECT {', '.join(columns)} FROM ({entry.oracle_sql()[key]})").fetchall()), key=repr)
    assert sorted((tuple(r[c] for c in columns) for r in df.collect()), key=repr) == expected


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["comp", "vid", "side", "key"]
