import os
import shutil
import subprocess
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
ASK = "import __spark_entry__ as e; q, s = e.queries(), e.oracle_sql(); assert set(s) <= set(q); print(sorted(n for n in q if n == 'pipeline' or n[:2] == 'op' and n[2].isdigit()))"


@pytest.mark.parametrize("gone", [("nearset/llm", "tests/llm"), ("nearset/llm", "tests/llm", "corpus_pipeline.py")])
def test_entry_without_the_training_data_operators(tmp_path, gone):
    copy = tmp_path / "copy"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", ".pytest_cache", *(os.path.basename(g) for g in gone)))
    found = subprocess.run([sys.executable, "-c", ASK], cwd=copy, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"}, capture_output=True, text=True)
    assert found.returncode == 0 and found.stdout.strip() == "[]", found.stderr
