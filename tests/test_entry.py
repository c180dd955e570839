import __spark_entry__ as entry


def test_registered_names_and_sql_agree():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 60
