import re

import __spark_entry__ as entry


def test_every_sql_has_a_query_and_names_are_plain():
    queries, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(queries) and all(re.fullmatch(r"\w+", q) for q in queries)
    assert len(queries) >= 180


def test_flagship(spark):
    assert entry.entry(spark).count() == 9258
