"""The driver's contract, also where the corpus operators are absent."""

import subprocess
import sys
from pathlib import Path

import __spark_entry__

ROOT = Path(__file__).resolve().parent.parent


def test_every_oracle_has_a_query():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_entry_runs(spark):
    df = __spark_entry__.entry(spark)
    assert df.columns == ["rank", "node", "gain", "covered"] and df.count() == 10


def test_without_the_corpus_operators(tmp_path):
    (tmp_path / "spark_influence").mkdir()
    for p in (ROOT / "spark_influence").iterdir():
        if p.name not in {"llm", "__pycache__"}:
            (tmp_path / "spark_influence" / p.name).symlink_to(p)
    (tmp_path / "__spark_entry__.py").write_text((ROOT / "__spark_entry__.py").read_text())
    code = "import __spark_entry__ as e; q = e.queries(); assert 'solve_ic_g5' in q and not any(n.startswith('op1_') or n == 'pipeline' for n in q); e.oracle_sql()"
    subprocess.run([sys.executable, "-B", "-c", code], cwd=tmp_path, check=True, timeout=120)


def test_nothing_else_imports_the_corpus_operators():
    for p in (ROOT / "spark_influence").rglob("*.py"):
        if "llm" not in p.parts:
            assert "llm" not in p.read_text(), p
