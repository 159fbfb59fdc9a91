
import duckdb
import pandas as pd
import pytest

from votemine import queries as core

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Slow twins are left to the driver's own comparison.
SLOW = {"vote_itemsets_types_levelwise", "vote_itemsets_types_growth", "vote_sql_types"}


def plain(x):
    if x is None or x is pd.NaT or x is pd.NA or (isinstance(x, float) and pd.isna(x)):
        return None
    if type(x).__name__ in ("bool", "bool_"):
        return bool(x)
    if isinstance(x, str):
        return x
    try:
        return round(float(x), 6)
    except (TypeError, ValueError):
        return str(x)


def canonical(frame):
    frame = frame[sorted(frame.columns)].astype(object)
    return sorted(repr(tuple(plain(x) for x in row)) for row in frame.itertuples(index=False))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(core.ORACLE_SQL) - SLOW))
def test_query_equals_its_sql(spark, duck, name):
    got = core.QUERIES[name](spark, SF).toPandas()
    want = duck.execute(core.ORACLE_SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert canonical(got) == canonical(want)


