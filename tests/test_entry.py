"""The driver's contract: importing needs no session, names match, the flagship runs."""

import subprocess
import sys
from pathlib import Path

import __spark_entry__ as driver

ROOT = str(Path(__file__).resolve().parents[1])


def test_import_without_a_session():
    code = f"import sys; sys.path.insert(0, {ROOT!r}); import __spark_entry__ as e; assert len(e.queries()) > 150"
    subprocess.run([sys.executable, "-c", code], check=True, timeout=120)


def test_oracles_belong_to_queries():
    assert set(driver.oracle_sql()) <= set(driver.queries())


def test_flagship(spark):
    rows = driver.entry(spark).collect()
    assert len(rows) == 20 and [r.rank for r in rows] == list(range(1, 21))


def test_nothing_else_imports_llm():
    package = Path(ROOT, "cooccur")
    for path in package.rglob("*.py"):
        if "llm" not in path.parts:
            assert "cooccur.llm" not in path.read_text(), path
