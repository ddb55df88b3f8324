"""The driver's contract: names, schemas, and a few queries against their SQL."""

import os
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry

REPO = Path(__file__).resolve().parent.parent
SAMPLE = ["m_ingest_J", "m_match_C_2", "m_trail_sum", "m_trail_open_left", "m_q1", "m_via_region", "m_zoom_region", "m_packed_match", "m_parts_match", "m_match_with_views", "b_triplet_division", "m_fragments_pairs", "join_asof", "agg_cube", "win_rank_all", "fn_array", "src_walks", "str_assemble", "udtf_paths"]


def test_every_sql_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 180


def test_entry(spark):
    df = entry.entry(spark)
    assert df.columns == ["rec_id", "path", "value"]
    assert df.count() > 0


@pytest.mark.parametrize("name", SAMPLE)
def test_against_sql(spark, data, name):
    con = duckdb.connect()
    for t in os.listdir(data):
        con.execute(f"CREATE VIEW {t.split('.')[0]} AS SELECT * FROM '{data}/{t}'")
    c = con.execute(entry.oracle_sql()[name])
    cols = [x[0] for x in c.description]
    want = sorted(map(str, c.fetchall()))
    df = entry.queries()[name](spark, data)
    assert sorted(df.columns) == sorted(cols)
    import decimal

    plain = lambda v: float(v) if isinstance(v, decimal.Decimal) else v
    got = sorted(str(tuple(plain(v) for v in r)) for r in df.select(*(f"`{x}`" for x in cols)).collect())
    assert got == want


def test_imports_without_the_operators(tmp_path):
    """The rest works when the operators' folder and the pipeline are gone."""
    import shutil

    shutil.copytree(REPO / "tracemart", tmp_path / "tracemart", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(REPO / "__spark_entry__.py", tmp_path)
    run = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); assert 'm_q1' in q and not any(n.startswith('op') or n == 'pipeline' for n in q); e.oracle_sql()"], cwd=tmp_path, env=os.environ | {"PYTHONPATH": str(tmp_path)}, capture_output=True, text=True)
    assert run.returncode == 0, run.stderr
