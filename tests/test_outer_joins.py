"""The outer joins over the whole tables leave no row out."""

import pytest

import __spark_entry__
from tests.test_queries import SMALL


@pytest.mark.parametrize("how", ["left", "right", "full"])
def test_no_row_is_left_out(how, spark):
    customers = [r[0] for r in spark.read.parquet(f"{SMALL}/customer.parquet").select("c_custkey").collect()]
    orders = [r[0] for r in spark.read.parquet(f"{SMALL}/orders.parquet").select("o_custkey").collect()]
    got = {r["c_custkey"]: r["n"] for r in __spark_entry__.queries()[f"join_{how}_whole"](spark, SMALL).collect()}
    want = {k: orders.count(k) for k in customers if how != "right" or k in orders}
    stray = sum(k not in set(customers) for k in orders)
    if stray and how != "left":
        want[None] = stray
    assert got == want
