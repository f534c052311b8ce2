"""The driver contract: names, guards, and SQL beside queries."""

import __spark_entry__ as entry


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 80


def test_entry_runs(spark):
    assert entry.entry(spark).count() == 151


def test_library_does_not_need_the_corpus_operators():
    import pathlib
    import re

    root = pathlib.Path(entry.__file__).parent / "keyweave"
    for f in root.rglob("*.py"):
        if "llm" not in f.parts:
            assert not re.search(r"keyweave\.llm|corpus_pipeline", f.read_text()), f
