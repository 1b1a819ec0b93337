import __spark_entry__ as entry
from tallysieve import workloads


def test_entry_and_registry(spark):
    assert entry.entry(spark).count() > 0
    names = set(entry.queries())
    assert set(entry.oracle_sql()) <= names and set(workloads.QUERIES) <= names
