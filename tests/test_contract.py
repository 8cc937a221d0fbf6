import __spark_entry__ as e


def test_names():
    q, o = e.queries(), e.oracle_sql()
    assert q and set(o) <= set(q)


def test_entry(spark):
    assert e.entry(spark).columns == ["i", "j", "lcs", "d"]
