"""Every query with SQL gives the SQL's rows; every other query runs."""

import glob
import importlib.util
import os
import sys

import duckdb
import pytest

import __spark_entry__

SMALL = "/root/testdata/sf0.001"
CORPUS = {n for n in __spark_entry__.queries() if n == "pipeline" or n[:2] == "op" and n[2].isdigit()}
OWN = sorted(set(__spark_entry__.queries()) - CORPUS)
SQL = __spark_entry__.oracle_sql()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for p in glob.glob(f"{SMALL}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def rows(con, source):
    frame = con.execute(source).df()
    frame = frame[sorted(frame.columns)]
    return list(frame.columns), sorted(map(str, frame.astype(object).where(frame.notna(), None).itertuples(index=False, name=None)))


@pytest.mark.parametrize("name", [n for n in OWN if not n.startswith("x_sweep")])
def test_query(name, spark, duck):
    got = __spark_entry__.queries()[name](spark, SMALL)
    if name not in SQL:
        assert got.columns and got.count() >= 0
        return
    duck.register("got", got.toArrow())
    assert rows(duck, "SELECT * FROM got") == rows(duck, SQL[name])


def test_entry(spark):
    assert __spark_entry__.entry(spark).columns == ["itemset", "size", "support"]


def test_without_the_corpus_part(monkeypatch):
    monkeypatch.setitem(sys.modules, "flowdiag.llm.queries", None)
    spec = importlib.util.spec_from_file_location("entry_alone", __spark_entry__.__file__)
    module = importlib.util.module_from_spec(spec)
    spec.loader.exec_module(module)
    assert set(module.queries()) == set(OWN)
