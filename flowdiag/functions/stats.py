"""Distribution measures that stay defined on constant columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def skewness(x: str) -> Column:
    """Population skewness; 0 without variance."""
    return F.coalesce(F.skewness(x), F.lit(0.0))


def correlation(x: str, y: str) -> Column:
    """Null if either side is constant, instead of a division error."""
    return F.try_divide(F.covar_pop(x, y), F.stddev_pop(x) * F.stddev_pop(y))
