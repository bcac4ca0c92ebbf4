"""The engine stands alone: with the training-data folders gone, entry points and queries still work."""

import os
import shutil
import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent.parent
CODE = """
import __spark_entry__ as e
from pyspark.sql import SparkSession
names = set(e.queries())
assert names and set(e.oracle_sql()) <= names and not any(n.startswith("op") or n == "pipeline" for n in names)
s = SparkSession.builder.master("local[1]").config("spark.ui.enabled", "false").getOrCreate()
assert e.entry(s).columns
"""


def test_without_training_operators(tmp_path):
    copy = tmp_path / "copy"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "llm", "__pycache__", ".*cache"))
    env = {k: v for k, v in os.environ.items() if not k.startswith(("PYSPARK", "SPARK"))} | {"PYTHONPATH": str(copy)}
    done = subprocess.run([sys.executable, "-c", CODE], cwd=copy, env=env, capture_output=True, text=True, timeout=300)
    assert done.returncode == 0, done.stderr[-2000:]
