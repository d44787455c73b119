"""Registered queries against their SQL twins at the smallest size; the entry works without the training-data part."""

import shutil
import subprocess
import sys
from collections import Counter
from pathlib import Path

import duckdb
import pytest

from nearorder import workloads
from nearorder.sources.positioned import shared_folder

FAST = ["sort_orders_jitter", "sort_desc", "sort_multikey_conversations", "global_sorted_flags", "join_near_group_overflow", "except_all_near", "group_near", "op_range_join", "op_asof_join", "op_sessions", "op_cube", "op_table_function", "op_pivot", "stream_dedup", "exchange_bound", "sink_formats"]


@pytest.mark.parametrize("name", FAST)
def test_query_and_twin(spark, sf, name):
    con = duckdb.connect()
    for t in workloads.TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = workloads.QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    twin = con.sql(workloads.ORACLES[name])
    assert sorted(twin.columns) == columns
    assert Counter(map(tuple, df.select(*columns).collect())) == Counter(twin.project(", ".join(f'"{c}"' for c in columns)).fetchall())


@pytest.mark.parametrize("gone", [["nearorder/llm", "tests/llm"], ["nearorder/llm", "tests/llm", "corpus_pipeline.py"]])
def test_entry_without_the_optional_part(gone, tmp_path):
    """In a copy without these folders the entry gives all other queries and twins, and the other tests are found."""
    root = Path(__file__).parent.parent
    copy = shutil.copytree(root, tmp_path / "copy", ignore=shutil.ignore_patterns(".git", "__pycache__", "spark-warehouse"))
    for name in gone:
        shutil.rmtree(copy / name) if (copy / name).is_dir() else (copy / name).unlink()
    code = "import sys, __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()), [m for m in sys.modules if m.startswith('nearorder.llm.') or m == 'corpus_pipeline'])"
    out = subprocess.run([sys.executable, "-c", code], cwd=copy, capture_output=True, text=True, check=True).stdout.strip()
    assert out == f"{len(workloads.QUERIES)} {len(workloads.ORACLES)} []"
    found = subprocess.run([sys.executable, "-m", "pytest", "tests", "--collect-only", "-q"], cwd=copy, capture_output=True, text=True)
    assert found.returncode == 0, found.stdout


def test_shared_folder_is_never_local_on_a_cluster():
    class Context:
        master = "spark://host:7077"
        getCheckpointDir = staticmethod(lambda: None)

    class Session:
        sparkContext = Context()
        conf = {}

    with pytest.raises(ValueError, match="checkpoint"):
        shared_folder(Session())


def test_every_twin_has_a_query():
    assert set(workloads.ORACLES) <= set(workloads.QUERIES)
