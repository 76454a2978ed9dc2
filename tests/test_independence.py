"""The rest of the library stands without the optional subpackage."""

import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parents[1]


def test_nothing_else_imports_it():
    for f in (ROOT / "haloframe").rglob("*.py"):
        if "llm" not in f.relative_to(ROOT).parts:
            assert "haloframe.llm" not in f.read_text()


def test_entry_imports_without_it(tmp_path):
    import shutil

    shutil.copytree(ROOT / "haloframe", tmp_path / "haloframe", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; assert len(e.queries()) > 100 and not any(k.startswith('op1') for k in e.queries()); e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PATH": "/usr/bin", "PYTHONPATH": str(tmp_path)})
