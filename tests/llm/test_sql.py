import pytest

from driftcontrast.llm.queries import QUERIES, SQL
from tests.compare import both


@pytest.mark.parametrize("name", sorted(SQL))
@pytest.mark.parametrize("size", ["sf0.001", "sf0.01"])
def test_query_equals_its_sql(spark, name, size):
    d = f"/root/testdata/{size}"
    ours, theirs = both(QUERIES[name](spark, d), SQL[name], d)
    assert ours == theirs
