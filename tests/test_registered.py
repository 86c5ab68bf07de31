"""Every registered query of the engine against its SQL, on the smallest tables."""

import pytest

from tests.conftest import SMALL
from tupleforge import queries


def canonical(rows):
    show = lambda x: f"{x:.9g}" if isinstance(x, float) else f"{float(x):.9g}" if type(x).__name__ == "Decimal" else str(x)
    return sorted(tuple(show(x) for x in r) for r in rows)


@pytest.mark.parametrize("name", sorted(queries.queries()))
def test_query(spark, duck, name):
    df = queries.queries()[name](spark, SMALL)
    columns = sorted(df.columns)
    rows = canonical(df.select(*columns).collect())
    sql = queries.oracle_sql().get(name)
    if sql is None:
        assert rows
        return
    relation = duck.sql(sql)
    assert sorted(relation.columns) == columns
    assert canonical(relation.select(*[f'"{c}"' for c in columns]).fetchall()) == rows
