"""The driver's contract, with and without the training-data operators."""

import shutil
import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent.parent


def test_names_agree():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert len(e.queries()) > 100


def test_imports_without_the_optional_parts(tmp_path):
    for p in ROOT.iterdir():
        if p.name in ("spatial_anon", "__spark_entry__.py"):
            (subprocess.run(["cp", "-r", str(p), str(tmp_path)], check=True))
    shutil.rmtree(tmp_path / "spatial_anon" / "llm", ignore_errors=True)
    code = "import __spark_entry__ as e; q = e.queries(); assert q and 'pipeline' not in q and not any(k.startswith('op') for k in q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True)
