"""Every registered query outside the training-data operators: against its SQL twin, or that it runs."""

import math
import os

import duckdb
import pytest

from gausplit.operators import clustered, functions_udf, relational
from gausplit.plans import methods

QUERIES = {**methods.QUERIES, **relational.QUERIES, **clustered.QUERIES, **functions_udf.QUERIES}
SQL = {**methods.SQL, **relational.SQL, **clustered.SQL, **functions_udf.SQL}


@pytest.fixture(scope="module")
def con(tiny):
    c = duckdb.connect()
    for f in os.listdir(tiny):
        c.sql(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{tiny}/{f}'")
    return c


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 9)
    if hasattr(v, "isoformat"):
        return v.replace(tzinfo=None).isoformat() if hasattr(v, "tzinfo") else v.isoformat()
    return v


@pytest.mark.parametrize("name", sorted(SQL))
def test_twin(spark, tiny, con, name):
    df = QUERIES[name](spark, tiny)
    want = con.sql(SQL[name])
    assert sorted(df.columns) == sorted(want.columns)
    rows = want.select(*[f'"{c}"' for c in df.columns]).fetchall()
    a = sorted((tuple(map(plain, r)) for r in rows), key=repr)
    assert sorted((tuple(map(plain, tuple(r))) for r in df.collect()), key=repr) == a


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_runs(spark, tiny, name):
    assert QUERIES[name](spark, tiny).count() > 0


def test_entry_imports_without_training_operators():
    import __spark_entry__ as e

    assert set(QUERIES) <= set(e.queries()) and set(SQL) <= set(e.oracle_sql())


@pytest.mark.parametrize("name", ["cost_model_table", "memory_model_table", "published_fits", "strategy_table"])
def test_models_read_a_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()
