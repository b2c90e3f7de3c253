"""The driver's contract, with and without the optional parts."""

import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_entry_runs(spark):
    import __spark_entry__ as e

    if os.path.isdir(e.SMOKE_DIR):
        assert e.entry(spark).columns == ["a", "b", "c", "score"]
    assert set(e.oracle_sql()) <= set(e.queries())


def test_entry_without_optional_parts(tmp_path):
    shutil.copytree(os.path.join(ROOT, "rankjoin"), tmp_path / "rankjoin", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(os.path.join(ROOT, "__spark_entry__.py"), tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'line2_oneshot' in q and 'pipeline' not in q and not any(n.startswith('op1_') for n in q); assert set(e.oracle_sql()) <= set(q)"
    assert subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env={**os.environ, "PYTHONPATH": str(tmp_path)}).returncode == 0
