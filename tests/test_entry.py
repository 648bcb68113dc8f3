import __spark_entry__


def test_entry_and_registry(spark):
    assert __spark_entry__.entry(spark).count() == 18
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
