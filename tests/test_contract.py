"""The driver's contract, and rules that the code keeps."""

import re
from pathlib import Path

import __spark_entry__ as entry

ROOT = Path(__file__).resolve().parents[1]


def test_every_sql_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_flagship_runs(spark):
    rows = entry.entry(spark).collect()
    assert rows
    assert {r["name"] for r in rows} == {"mean", "total", "n"}
    assert all(r["est"] > 0 and r["half"] >= 0 for r in rows)


def test_the_rest_does_not_import_the_corpus_operators():
    for path in (ROOT / "boundq").rglob("*.py"):
        if "llm" not in path.parts:
            assert not re.search(r"boundq\.llm|from \.+llm|corpus_pipeline", path.read_text()), path


def test_rules_for_lost_executors_and_settings():
    for path in [*(ROOT / "boundq").rglob("*.py"), ROOT / "__spark_entry__.py"]:
        text = path.read_text()
        assert "localCheckpoint" not in text, path
        assert ".conf.set(" not in text, path
