"""The entry module: registry, oracles, and that it works without the optional parts."""

import re
import subprocess
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parent.parent
SF = "/root/testdata/sf0.001"


def test_every_oracle_has_a_query():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_entry_has_rows(spark):
    import __spark_entry__ as e

    if not Path(SF).exists():
        pytest.skip("no test data")
    got = e.entry(spark)
    assert got.columns == ["grp", "times", "streams", "n_times", "n_streams"] and got.count() > 0


def test_library_does_not_need_the_optional_parts(tmp_path):
    import shutil

    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "spark-warehouse", "__pycache__"))
    code = "import __spark_entry__ as e; q = e.queries(); assert q and not any(n.startswith('op') or n == 'pipeline' for n in q); assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-B", "-c", code], cwd=copy, check=True, timeout=120)
    for f in copy.rglob("*.py"):
        assert not re.search(r"^\s*(from|import) .*\bllm\b", f.read_text(), re.M) or f.name == "__spark_entry__.py"
