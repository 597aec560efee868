"""The entry file, with and without the training-data subpackage."""

import shutil
import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parents[1]
LIST = "import __spark_entry__ as e; q = e.queries(); o = e.oracle_sql(); assert set(o) <= set(q), set(o) - set(q); print(len(q), sum(n.startswith('op') or n == 'pipeline' for n in q))"


def listed(folder) -> tuple[int, int]:
    done = subprocess.run([sys.executable, "-c", LIST], cwd=folder, capture_output=True, text=True, timeout=300, check=False)
    assert done.returncode == 0, done.stderr[-2000:]
    return tuple(map(int, done.stdout.split()[-2:]))


def test_entry_without_the_subpackage(tmp_path):
    bare = tmp_path / "bare"
    shutil.copytree(ROOT, bare, ignore=shutil.ignore_patterns(".git", "__pycache__", "llm"))
    for leaves_the_pipeline in (True, False):
        if not leaves_the_pipeline:
            (bare / "corpus_pipeline.py").unlink(missing_ok=True)
        n, dealt = listed(bare)
        assert n > 70 and dealt == 0
    core, dealt = listed(ROOT)
    assert core - dealt == n
