"""The library without its training-data operators: the driver deletes them, and all else must go on."""

import os
import shutil
import subprocess
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parent.parent
CODE = """
import __spark_entry__ as e
from mfblocks.registry import ORACLE, QUERIES
assert set(e.queries()) == set(QUERIES) and set(e.oracle_sql()) == set(ORACLE), set(e.queries()) ^ set(QUERIES)
"""


@pytest.mark.parametrize("pipeline", [True, False], ids=["pipeline left", "pipeline deleted"])
def test_entry_without_the_operators(tmp_path, pipeline):
    shutil.copytree(ROOT / "mfblocks", tmp_path / "mfblocks", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    for name in ("__spark_entry__.py", *["corpus_pipeline.py"] * pipeline):
        shutil.copy(ROOT / name, tmp_path / name)
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    done = subprocess.run([sys.executable, "-c", CODE], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=120)
    assert done.returncode == 0, done.stderr
