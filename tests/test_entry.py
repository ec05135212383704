"""The entry point without the corpus operators' folders."""

import shutil
import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent.parent


def test_entry_without_corpus_folders(tmp_path):
    shutil.copytree(ROOT / "ruleflow", tmp_path / "ruleflow", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q, s = e.queries(), e.oracle_sql(); assert set(s) <= set(q); assert not any(n.startswith('op') or n == 'pipeline' for n in q); print(len(q))"
    said = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, text=True, timeout=300)
    assert said.returncode == 0, said.stderr
    assert int(said.stdout.split()[-1]) > 100
