"""Every query of the engine that SQL can express, against that SQL on the small tables."""

from __future__ import annotations

import pytest
from conftest import DATA
from oracle import compare, connection

from sortruns.queries import ORACLES, QUERIES

FOLDER = DATA / "sf0.001"


@pytest.fixture(scope="module")
def con():
    return connection(FOLDER)


#: These assume more records than the smallest tables have.
LARGER = {"dh_alternate_release_orders", "rs_random_orders", "independent_sorters"}


@pytest.mark.parametrize("name", sorted(set(ORACLES) - LARGER))
def test_query_matches_sql(spark, con, name):
    compare(spark, con, FOLDER, QUERIES[name], ORACLES[name])


@pytest.mark.parametrize("name", sorted(LARGER))
def test_query_matches_sql_on_more_records(spark, name):
    folder = DATA / "sf0.01"
    compare(spark, connection(folder), folder, QUERIES[name], ORACLES[name])


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(ORACLES)))
def test_query_gives_rows(spark, name):
    assert QUERIES[name](spark, str(FOLDER)).count() > 0


def test_entry_imports_without_the_corpus_operators(tmp_path):
    import shutil
    import subprocess
    import sys

    from conftest import ROOT

    shutil.copytree(ROOT / "sortruns", tmp_path / "sortruns", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'flagship_sort' in q and not any(k.startswith('op') for k in q); assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-B", "-c", code], cwd=tmp_path, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)}, check=True)


@pytest.mark.parametrize("name", ["ST_continuous_runs", "ST_two_heaps", "ST_merging_sink", "ST_watermark", "dh_full_alternate_orders", "dh_replay_release_useful", "L_null_order", "flagship_sort"])
def test_whole_tables_match_sql(spark, name):
    """On tables of many memories."""
    folder = DATA / "sf0.01"
    compare(spark, connection(folder), folder, QUERIES[name], ORACLES[name])


def test_no_query_takes_a_prefix():
    import re

    for name, sql in ORACLES.items():
        assert not re.search(r"WHERE (event_id|arrival|o_orderkey) < \d", sql), name
