"""The registry with and without the text operators."""

import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_registry_without_the_text_operators(tmp_path):
    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", "llm"))
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 100 and 'pipeline' not in q and not any(k.startswith('op1_') for k in q); assert set(e.oracle_sql()) <= set(q)"
    for name in ("kept", "gone"):
        if name == "gone" and (copy / "corpus_pipeline.py").exists():
            os.remove(copy / "corpus_pipeline.py")
        subprocess.run([sys.executable, "-c", code], cwd=copy, check=True, timeout=120)
