import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent.parent


def test_entry_works_without_the_optional_parts():
    code = "import sys; sys.modules['blockbudget.llm'] = None; import __spark_entry__ as e; q = e.queries(); assert q and 'pipeline' not in q; assert set(e.oracle_sql()) <= set(q)"
    done = subprocess.run([sys.executable, "-c", code], cwd=ROOT, capture_output=True, text=True)
    assert done.returncode == 0, done.stderr


def test_nothing_else_imports_the_subpackage():
    for path in (ROOT / "blockbudget").rglob("*.py"):
        if "llm" not in path.parts:
            assert "llm" not in path.read_text(), path
