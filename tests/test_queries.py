"""Every registered query of the library against its SQL twin in DuckDB."""

import os

import pytest

from symrank.plans import experiments
from symrank.workloads import ORACLE_SQL, QUERIES

from .conftest import SF, rows_of, shown

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        p = f"{SF}/{t}.parquet"
        con.execute(f"create view {t} as select * from '{p + '/*.parquet' if os.path.isdir(p) else p}'")
    return con


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, sf, duck, name, monkeypatch):
    if name.startswith("q_experiment"):  # the whole batch of 50,000 is for the tables at hand; see test_experiments
        monkeypatch.setattr(experiments, "BATCH", 500)
    df = QUERIES[name](spark, sf)
    cols, rows = rows_of(df)
    if name not in ORACLE_SQL:
        assert rows
        return
    r = duck.execute(ORACLE_SQL[name])
    names = [d[0] for d in r.description]
    assert sorted(names) == cols
    order = [names.index(c) for c in cols]
    assert sorted(shown(tuple(x[k] for k in order)) for x in r.fetchall()) == rows


def test_entry(spark):
    import __spark_entry__

    df = __spark_entry__.entry(spark)
    assert set(df.columns) == {"pattern", "n"} and df.count() > 0
