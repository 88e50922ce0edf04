"""The contract holds in a copy of the repository without the training-data operators, with and without the pipeline's file."""

import os
import shutil
import subprocess
import sys

import pytest

from .conftest import ROOT

ASK = "import __spark_entry__ as e; q, s = e.queries(), e.oracle_sql(); assert 'flagship' in q and set(s) <= set(q); print(sum(n == 'pipeline' or n.startswith('op1_') for n in q))"


def asked(root) -> str:
    env = {**os.environ, "PYTHONPATH": str(root)}
    return subprocess.run([sys.executable, "-c", ASK], cwd=root, env=env, capture_output=True, text=True, check=True).stdout.strip()


@pytest.mark.parametrize("pipeline", [True, False])
def test_without_the_training_data_operators(tmp_path, pipeline):
    root = tmp_path / "copy"
    shutil.copytree(ROOT, root, ignore=shutil.ignore_patterns(".git", "__pycache__", "llm", "spark-warehouse", *([] if pipeline else ["corpus_pipeline.py"])))
    assert not (root / "foldgraph" / "llm").exists()
    assert asked(root) == "0"
