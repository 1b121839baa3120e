import importlib


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["i", "beta"] and e.entry(spark).count() == 20
    q, o = e.queries(), e.oracle_sql()
    assert set(o) <= set(q) and len(q) > 180


def test_the_rest_does_not_need_the_training_data_operators():
    import os

    import matplan

    root = os.path.dirname(matplan.__file__)
    for folder, _, names in os.walk(root):
        if os.path.basename(folder) != "llm":
            for f in names:
                if f.endswith(".py"):
                    assert "llm" not in open(os.path.join(folder, f)).read(), f
    assert importlib.import_module("matplan.workloads").queries()
