"""The driver's contract: registration, and the optional subpackage."""

import importlib.util

import __spark_entry__ as entry


def test_registration():
    names, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(names) and len(names) > 85
    assert sum(not n.startswith("op") for n in sql) > 70


def test_flagship(spark):
    rows = entry.entry(spark).collect()
    assert len(rows) == 1000 and rows[0].rank_q >= rows[-1].rank_q


def test_core_does_not_import_the_optional_part():
    import pathlib

    root = pathlib.Path(entry.__file__).parent / "rankmesh"
    for f in root.rglob("*.py"):
        if "llm" not in f.parts:
            assert "rankmesh.llm" not in f.read_text(), f
    assert importlib.util.find_spec("rankmesh.operators") is not None
