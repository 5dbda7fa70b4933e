"""Every query of the temporal engine with SQL gives DuckDB's rows; the entry works without the training-data operators."""

import glob
import os
import subprocess
import sys

import duckdb
import pytest

from tidelake import catalog

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return c


@pytest.mark.parametrize("name", list(catalog.SQL))
def test_rows_equal_sql(spark, con, name):
    df = catalog.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    cur = con.execute(catalog.SQL[name])
    names = [x[0] for x in cur.description]
    assert sorted(names) == cols
    assert sorted(repr(tuple(r[c] for c in cols)) for r in df.collect()) == sorted(repr(tuple(r[names.index(c)] for c in cols)) for r in cur.fetchall())


def test_queries_without_sql_run(spark):
    for name in set(catalog.QUERIES) - set(catalog.SQL):
        assert catalog.QUERIES[name](spark, SF).count() >= 0


def test_entry_without_training_data_operators(tmp_path):
    code = "import sys; sys.modules['tidelake.llm'] = None; import __spark_entry__ as e; q = e.queries(); assert 'tt_batch_bounds_tree' in q and not any(k.startswith('op1_') for k in q); assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=os.path.dirname(os.path.dirname(os.path.abspath(__file__))), timeout=120)
