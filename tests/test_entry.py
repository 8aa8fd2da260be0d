import shutil
import subprocess
import sys

import pytest

from .conftest import ROOT

SAYS = "import __spark_entry__ as e; q = e.queries(); print(len(q), any(n.startswith('op') or n == 'pipeline' for n in q), set(e.oracle_sql()) <= set(q))"


@pytest.mark.parametrize("gone", [("subgraph_engine/llm", "tests/llm"), ("subgraph_engine/llm", "tests/llm", "corpus_pipeline.py"), ("corpus_pipeline.py",)])
def test_entry_imports_without_the_text_operators(tmp_path, gone):
    for name in ("subgraph_engine", "__spark_entry__.py", "corpus_pipeline.py"):
        if (ROOT / name).is_dir():
            shutil.copytree(ROOT / name, tmp_path / name, ignore=shutil.ignore_patterns("__pycache__"))
        elif (ROOT / name).exists():
            shutil.copy(ROOT / name, tmp_path / name)
    for name in gone:
        shutil.rmtree(tmp_path / name, ignore_errors=True)
        if (tmp_path / name).is_file():
            (tmp_path / name).unlink()
    out = subprocess.run([sys.executable, "-c", SAYS], cwd=tmp_path, env={"PATH": "/usr/bin:/bin"}, capture_output=True, text=True)
    assert out.returncode == 0, out.stderr[-800:]
    n, text, sound = out.stdout.split()
    there = (tmp_path / "subgraph_engine/llm").exists()
    assert int(n) > 100 and sound == "True" and (text == "True") == there
