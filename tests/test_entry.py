"""The driver contract holds with and without the training-data operators."""

import re

import __spark_entry__ as entry


def test_names_and_oracles():
    names, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(names) and len(names) > 150


def test_nothing_else_imports_the_training_data_operators():
    from pathlib import Path

    root = Path(entry.__file__).resolve().parent
    for path in [*(root / "hopreach").rglob("*.py"), root / "bench.py"]:
        if "llm" not in path.parts and path.exists():
            assert not re.search(r"hopreach\.llm|from hopreach import llm", path.read_text()), path


def test_flagship(spark):
    rows = entry.entry(spark).collect()
    assert len(rows) == 100 and {r.k for r in rows} == {2, 4, 8}
