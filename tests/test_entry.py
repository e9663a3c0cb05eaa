import __spark_entry__ as entry_module


def test_entry_gives_rows(spark):
    df = entry_module.entry(spark)
    assert df.columns == ["itemset", "k", "n"] and df.count() > 0


def test_queries_can_be_named_without_a_session():
    import subprocess
    import sys

    code = "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"
    assert subprocess.run([sys.executable, "-c", code], capture_output=True, check=True).stdout


def test_every_twin_has_a_query():
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())
