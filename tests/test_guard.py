"""The main library without the training-data operators: what the entry offers when their folders, or the pipeline too, are gone."""

import os
import shutil
import subprocess
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
CALL = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert not any(n.startswith('op') and '_' in n and n[2].isdigit() or n == 'pipeline' for n in q), q; assert set(o) <= set(q); print(len(q))"


@pytest.mark.parametrize("gone", [("cohist/llm", "tests/llm"), ("cohist/llm", "tests/llm", "corpus_pipeline.py")])
def test_operators_deleted(tmp_path, gone):
    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", ".pytest_cache", ".hypothesis"))
    for name in gone:
        at = copy / name
        if at.is_dir():
            shutil.rmtree(at)
        elif at.exists():
            at.unlink()
    own = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    told = subprocess.run([sys.executable, "-c", CALL], cwd=copy, env=own, capture_output=True, text=True, timeout=120)
    assert told.returncode == 0, told.stderr
    assert int(told.stdout.split()[-1]) > 100
    found = subprocess.run([sys.executable, "-m", "pytest", "--collect-only", "-q", "tests"], cwd=copy, env=own, capture_output=True, text=True, timeout=120)
    assert found.returncode == 0, found.stdout[-2000:]
