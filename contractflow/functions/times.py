"""Times that do not depend on the session's time zone."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def micros(column: str) -> Column:
    """Microseconds of a timestamp without zone since 1970."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {column})")


def instant(column: str) -> Column:
    """A timestamp without zone, read as UTC."""
    return F.timestamp_micros(micros(column))
