"""The driver's contract, with and without the text operators."""

import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
SHOW = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert set(o) <= set(q); print(len(q), sum(n.startswith(('op', 'pipeline')) for n in q))"


def names(folder):
    done = subprocess.run([sys.executable, "-c", SHOW], cwd=folder, capture_output=True, text=True, timeout=300, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"})
    assert done.returncode == 0, done.stderr
    return [int(x) for x in done.stdout.split()[-2:]]


def test_entry_without_the_text_operators(tmp_path):
    """Any part of them may be gone: the subpackage, its tests, the pipeline."""
    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", "spark-warehouse"))
    every, texts = names(copy)
    if (copy / "colocate/llm").exists() and (copy / "corpus_pipeline.py").exists():
        assert texts == 11
    shutil.rmtree(copy / "colocate/llm", ignore_errors=True)
    shutil.rmtree(copy / "tests/llm", ignore_errors=True)
    assert names(copy) == [every - texts, 0]
    (copy / "corpus_pipeline.py").unlink(missing_ok=True)
    assert names(copy) == [every - texts, 0]
