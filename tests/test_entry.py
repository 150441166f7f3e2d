import __spark_entry__ as E


def test_entry_runs(spark):
    assert E.entry(spark).count() == 720


def test_oracles_belong_to_queries():
    assert set(E.oracle_sql()) <= set(E.queries())
    assert len(E.queries()) > 120
