import pytest

from tilefathom.llm.oracles import ORACLE
from tilefathom.llm.queries import queries

from ..test_catalog import TABLES, canonical, duck  # noqa: F401


@pytest.mark.parametrize("name", sorted(ORACLE))
def test_query_equals_sql(spark, sf, duck, name):  # noqa: F811
    df = queries()[name](spark, sf)
    found = duck.sql(ORACLE[name])
    assert canonical(df.columns, [tuple(r) for r in df.collect()]) == canonical(found.columns, found.fetchall())
    assert TABLES
