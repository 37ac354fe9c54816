import __spark_entry__ as entry


def test_entry_and_registry(spark):
    out = entry.entry(spark)
    assert out.count() > 0 and {"qid", "id", "dist", "true_dist"} <= set(out.columns)
    names = entry.queries()
    assert set(entry.oracle_sql()) <= set(names) and len(names) > 90
