import pytest

from framewise.llm.entries import ORACLES, QUERIES
from tests.conftest import rows_of


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_oracle(name, spark, small, duck):
    ours, theirs = QUERIES[name](spark, small).toPandas(), duck.execute(ORACLES[name]).df()
    assert sorted(ours.columns) == sorted(theirs.columns)
    assert rows_of(ours) == rows_of(theirs)
