import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
LOOK = "import __spark_entry__ as e; q = e.queries(); assert set(e.oracle_sql()) <= set(q); print(len(q), any(k.startswith('op') or k == 'pipeline' for k in q))"


def _listed(root):
    out = subprocess.run([sys.executable, "-c", LOOK], cwd=root, capture_output=True, text=True, env={**os.environ, "PYTHONPATH": str(root)})
    assert out.returncode == 0, out.stderr
    n, text = out.stdout.split()[-2:]
    return int(n), text == "True"


def test_entry_works_without_the_text_operators(tmp_path):
    """With the text operators' folders deleted, and with the pipeline deleted as well, all other queries are there."""
    shutil.copytree(ROOT, tmp_path / "repo", ignore=shutil.ignore_patterns(".git", "__pycache__", "llm", "spark-warehouse"))
    without = _listed(tmp_path / "repo")
    (tmp_path / "repo" / "corpus_pipeline.py").unlink(missing_ok=True)
    assert without == _listed(tmp_path / "repo") and not without[1] and without[0] > 50
