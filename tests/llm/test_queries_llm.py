import pytest
from compare import rows_of, sql_rows

from series_speech.llm.queries import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(name, spark, duck, small):
    assert rows_of(QUERIES[name](spark, small)) == sql_rows(duck, ORACLES[name])
