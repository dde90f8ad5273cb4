import re

import __spark_entry__ as entry


def test_registered_queries_have_matching_sql():
    names = entry.queries()
    assert set(entry.oracle_sql()) <= set(names) and len(names) > 100
    assert all(re.fullmatch(r"\w+", n) for n in names)


def test_flagship(spark):
    got = entry.entry(spark)
    assert got.columns == ["q_id", "ix", "iy", "leaf_id", "visits"] and got.count() > 0
