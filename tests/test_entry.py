"""The entry module, with and without the subpackage that may be deleted."""

import shutil
import subprocess
import sys
from pathlib import Path

import __spark_entry__ as entry_module

REPO = Path(__file__).resolve().parents[1]


def test_entry(spark):
    df = entry_module.entry(spark)
    assert df.count() == 6_000 and "rank" in df.columns


def test_oracles_have_queries():
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())


def test_works_without_the_training_data_operators(tmp_path):
    for name in ("spillway", "__spark_entry__.py"):
        source = REPO / name
        shutil.copytree(source, tmp_path / name, ignore=shutil.ignore_patterns("llm", "__pycache__")) if source.is_dir() else shutil.copy(source, tmp_path / name)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'one_pass_interleaved' in q and 'pipeline' not in q and not any(n.startswith('op1_') for n in q); e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, timeout=120)


def test_nothing_else_imports_them():
    for p in (REPO / "spillway").rglob("*.py"):
        if "llm" not in p.parts:
            assert "spillway.llm" not in p.read_text(), p
