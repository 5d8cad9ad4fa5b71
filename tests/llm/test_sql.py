import duckdb
import pytest
from test_operators import SMALL, odd, small  # noqa: F401

from gridjoin.llm import queries


def rows(found, names):
    return sorted(repr(tuple(round(r[n], 6) if isinstance(r[n], float) else r[n] for n in names)) for r in found)


@pytest.mark.parametrize("name", list(queries.oracle_sql()))
def test_sql_equals_operator(spark, odd, name):  # noqa: F811
    """On the given tables, on odd cases and on an empty table."""
    for folder in (SMALL, odd[0], f"{odd[0]}/none"):
        path = f"{folder}/documents.parquet"
        db = duckdb.connect()
        db.execute(f"CREATE VIEW documents AS SELECT * FROM '{path if folder == SMALL else path + '/*.parquet'}'")
        done = db.execute(queries.oracle_sql()[name])
        names = sorted(c[0] for c in done.description)
        want = [dict(zip((c[0] for c in done.description), r)) for r in done.fetchall()]
        got = queries.queries()[name](spark, folder)
        assert sorted(got.columns) == names
        assert rows(got.collect(), names) == rows(want, names)
