"""The driver contract, with and without the optional subpackage."""

import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent.parent

WITHOUT = """
import importlib.abc, sys
class Block(importlib.abc.MetaPathFinder):
    def find_spec(self, name, path=None, target=None):
        if name == "corpus_pipeline" or name.startswith("repnn.llm"):
            raise ImportError(name)
sys.meta_path.insert(0, Block())
import __spark_entry__ as e
assert "one_list_search" in e.queries() and not any(k.startswith("op1") or k == "pipeline" for k in e.queries())
print("fine")
"""


def test_entry(spark):
    import __spark_entry__ as contract

    got = contract.entry(spark)
    assert got.columns == ["qid", "point_id", "dist", "rank"] and got.count() == 110
    assert contract.oracle_sql().keys() <= contract.queries().keys()


def test_without_corpus_operators():
    done = subprocess.run([sys.executable, "-c", WITHOUT], cwd=ROOT, capture_output=True, text=True, timeout=120)
    assert "fine" in done.stdout, done.stderr[-2000:]


def test_nothing_else_imports_the_subpackage():
    for path in (ROOT / "repnn").rglob("*.py"):
        if "llm" not in path.parts:
            assert "repnn.llm" not in path.read_text()
