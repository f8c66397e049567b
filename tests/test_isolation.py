"""The library without its subpackage of training-data operators."""

import os
import shutil
import subprocess
import sys

import pytest

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
CODE = """
import __spark_entry__ as e
q, s = e.queries(), e.oracle_sql()
assert not any(k.startswith("op") and k[2].isdigit() or k == "pipeline" for k in (*q, *s)), sorted(q)
from taxomine.session import local_session
spark = local_session(2, 2)
print(e.entry(spark).count(), q["level_prob_table"](spark, "/root/testdata/sf0.001").count())
"""


@pytest.mark.parametrize("gone", [["taxomine/llm", "tests/llm"], ["taxomine/llm", "tests/llm", "corpus_pipeline.py"]])
def test_runs_without_the_subpackage(tmp_path, gone):
    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", "spark-warehouse", "metastore_db"))
    for name in gone:
        path = copy / name
        shutil.rmtree(path) if path.is_dir() else path.unlink(missing_ok=True)
    env = os.environ | {"PYTHONPATH": str(copy), "PYTHONDONTWRITEBYTECODE": "1"}
    done = subprocess.run([sys.executable, "-c", CODE], cwd=copy, env=env, capture_output=True, text=True, timeout=300)
    assert done.returncode == 0, done.stderr[-2000:]
