"""The clustering engine without the corpus operators."""

from __future__ import annotations

import shutil
import subprocess
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parents[1]
PROBE = """
import __spark_entry__ as e
names = set(e.queries())
assert "pipeline_documents" in names and "pipeline" not in names
assert not any(n.startswith("op") and n[2].isdigit() for n in names)
assert set(e.oracle_sql()) <= names
"""


@pytest.mark.parametrize("with_pipeline", [False, True])
def test_entry_without_corpus_operators(tmp_path, with_pipeline):
    shutil.copytree(ROOT / "gridpull", tmp_path / "gridpull", ignore=lambda d, names: [n for n in names if n in ("llm", "__pycache__")])
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    if with_pipeline and (ROOT / "corpus_pipeline.py").exists():
        shutil.copy(ROOT / "corpus_pipeline.py", tmp_path)
    subprocess.run([sys.executable, "-c", PROBE], cwd=tmp_path, check=True, timeout=120)
