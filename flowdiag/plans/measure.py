"""Sizes of operator inputs and outputs before a shuffle is planned, as one aggregation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _sum(df: DataFrame, expr) -> int:
    return int(df.agg(F.coalesce(F.sum(expr), F.lit(0))).first()[0])


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    return _sum(docs, F.octet_length(column))


def list_bytes(lists: DataFrame) -> int:
    """Of tid lists: 8 bytes a tid or the bitmap's own, 4 an item."""
    payload = F.octet_length("bits") if "bits" in lists.columns else 8 * F.size("tids")
    return _sum(lists, (payload + 4 * F.size("itemset")).cast("long"))


def count_bytes(counts: DataFrame) -> int:
    """Of (itemset, count) rows as they are written to a shuffle."""
    return _sum(counts, (8 + 4 * F.size("itemset")).cast("long"))
