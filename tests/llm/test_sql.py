import pytest

from ruletune.llm import queries

from against_sql import differences


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_query_equals_sql(spark, small, name):
    assert differences(queries.queries()[name](spark, small), queries.oracle_sql()[name], small) == []


def test_every_operator_has_a_query():
    assert sorted(int(n[2:].split("_")[0]) for n in queries.queries()) == list(range(1, 11))
