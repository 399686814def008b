"""A sample of registered queries against their SQL; the driver compares them all."""

import math

import duckdb
import pytest

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["slice_axis1_line3", "scan_source_zorder", "scan_source_chunk", "hilbert_code", "w11_paper_half_x", "c13_slice_reads", "stream_append", "half_exclusive_axis0", "brick_placement_component_k3", "plan_runs", "combined_k", "w14_fluctuation", "scan_datasource", "udtf_plan", "join_asof", "stream_tumbling", "w19_storage"]


@pytest.fixture(scope="module")
def con(small):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 6) + 0.0
    return tuple(map(plain, v)) if isinstance(v, (list, tuple)) else str(v) if not isinstance(v, (int, str, type(None))) else v


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, con, small, name):
    from gridslice import catalogue

    df = catalogue.queries()[name](spark, small)
    cols = sorted(df.columns)
    ours = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    found = con.execute(catalogue.oracle_sql()[name])
    names = [c[0] for c in found.description]
    assert sorted(names) == cols
    assert ours == sorted((tuple(plain(row[names.index(c)]) for c in cols) for row in found.fetchall()), key=repr)


def test_entry_runs(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_text_operators_are_optional(tmp_path):
    """A copy without the text operators imports, lists its queries and imports nothing of them."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    shutil.copytree(root / "gridslice", tmp_path / "gridslice", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'slice_axis1_line3' in q and not [n for n in q if n.startswith('op') and n[2:3].isdigit()]; assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, timeout=120)
