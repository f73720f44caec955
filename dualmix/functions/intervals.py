"""Integer time intervals from timestamps, without time zones."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def by_days(ts: Column | str, days: int, origin: str) -> Column:
    """Number of the ``days``-day interval since ``origin`` (a date)."""
    c = F.col(ts) if isinstance(ts, str) else ts
    return F.floor(F.datediff(F.to_date(c), F.to_date(F.lit(origin))) / days).cast("int")


def by_month(ts: Column | str, origin: str) -> Column:
    """Number of the calendar month since that of ``origin``."""
    c = F.col(ts) if isinstance(ts, str) else ts
    year, month = map(int, origin.split("-")[:2])
    return (F.year(c) * 12 + F.month(c) - (year * 12 + month)).cast("int")
