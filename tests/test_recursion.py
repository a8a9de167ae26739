"""The recursive query starts from a given table."""

from flowdiag import relational
from flowdiag.registry import Tables


def test_recursion_starts_from_the_lines(spark, sf):
    t = Tables(spark, sf)
    rows = relational.relational.bodies["cte_recursive"](t).collect()
    years = {r["y"] for r in rows}
    assert len(rows) == 12 * len(years) and sum(r["f"] for r in rows if r["n"] == 1) == t.lineitem.count()
    assert all(r["f"] == 2 ** (r["n"] - 1) * min(x["f"] for x in rows if x["y"] == r["y"]) for r in rows)
