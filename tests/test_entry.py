"""The entry module can be read before a session is started, and without the text operators."""

import shutil
import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parents[1]


def test_import_without_session():
    code = "import __spark_entry__ as e; assert set(e.oracle_sql()) <= set(e.queries())"
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True, timeout=120)


def copy(tmp_path):
    for name in ("citeviews", "__spark_entry__.py"):
        source = ROOT / name
        (shutil.copytree if source.is_dir() else shutil.copy)(source, tmp_path / name)
    shutil.rmtree(tmp_path / "citeviews" / "llm", ignore_errors=True)
    return tmp_path


def test_without_text_operators(tmp_path):
    code = "import __spark_entry__ as e; q = e.queries(); assert 'a1_ssla_full' in q and not [n for n in q if n == 'pipeline' or n[:2] == 'op' and n[2].isdigit()]"
    subprocess.run([sys.executable, "-c", code], cwd=copy(tmp_path), check=True, timeout=120, env={"PATH": "/usr/bin"})


def test_other_missing_modules_are_faults(tmp_path):
    root = copy(tmp_path)
    (root / "citeviews" / "llm").mkdir()
    (root / "citeviews" / "llm" / "__init__.py").write_text("")
    (root / "citeviews" / "llm" / "queries.py").write_text("import no_such_module\n")
    code = "import __spark_entry__ as e\ntry:\n    e.queries()\nexcept ModuleNotFoundError as x:\n    assert x.name == 'no_such_module'\nelse:\n    raise SystemExit(1)"
    subprocess.run([sys.executable, "-c", code], cwd=root, check=True, timeout=120, env={"PATH": "/usr/bin"})
