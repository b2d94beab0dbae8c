import importlib
import sys

import __spark_entry__ as entry


def test_flagship(spark):
    assert entry.entry(spark).count() > 0


def test_names_match():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_works_without_the_optional_operators(monkeypatch):
    for name in [m for m in sys.modules if m.startswith("phraselens.llm") or m in ("corpus_pipeline", "__spark_entry__")]:
        monkeypatch.delitem(sys.modules, name)
    monkeypatch.setitem(sys.modules, "phraselens.llm", None)
    monkeypatch.setitem(sys.modules, "corpus_pipeline", None)
    bare = importlib.import_module("__spark_entry__")
    assert not [q for q in bare.queries() if q.startswith("op") and q[2].isdigit()] and "smj" in bare.queries()
