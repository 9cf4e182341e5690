import duckdb
import pytest

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"


@pytest.fixture()
def same_as_sql(spark):
    """Compares a query's rows with its SQL's, in any order."""

    def check(query, sql, folder):
        with duckdb.connect() as c:
            for t in TABLES.split():
                c.execute(f"create view {t} as select * from read_parquet('{folder}/{t}.parquet')")
            want = c.sql(sql)
            names = sorted(want.columns)
            expected = sorted(map(repr, want.project(", ".join(f'"{n}"' for n in names)).fetchall()))
        got = query(spark, folder)
        assert sorted(got.columns) == names
        assert sorted(repr(tuple(r)) for r in got.select(*names).collect()) == expected
        assert expected

    return check
