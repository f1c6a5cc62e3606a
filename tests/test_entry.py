import __spark_entry__
from blockpar import queries


def test_entry_runs(spark):
    assert __spark_entry__.entry(spark).count() > 0


def test_sql_names_are_queries():
    known = __spark_entry__.queries()
    assert set(__spark_entry__.oracle_sql()) <= set(known) and set(queries.QUERIES) <= set(known)


def test_entry_works_without_the_pipeline_folder(monkeypatch):
    import importlib
    import sys

    hidden = [m for m in sys.modules if m == "corpus_pipeline" or m.startswith("blockpar.llm")]
    for m in hidden:
        monkeypatch.delitem(sys.modules, m)

    class Gone:
        def find_spec(self, name, path=None, target=None):
            if name == "corpus_pipeline" or name.startswith("blockpar.llm"):
                raise ModuleNotFoundError(f"No module named {name!r}", name=name)

    monkeypatch.setattr(sys, "meta_path", [Gone(), *sys.meta_path])
    again = importlib.reload(__spark_entry__)
    assert set(again.queries()) == set(queries.QUERIES)
    monkeypatch.undo()
    importlib.reload(__spark_entry__)
