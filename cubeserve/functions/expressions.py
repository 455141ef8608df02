"""Expressions used all over the engine; all stay inside whole-stage codegen."""

from pyspark.sql import Column, functions as F

GRAINS = ("hour", "day", "month", "quarter", "year")


def cents(amount: Column) -> Column:
    """Money as whole cents, so that sums do not depend on their order."""
    return F.round(amount * 100).cast("long")


def cut(ts: Column, grain: str) -> Column:
    """Start of the hour, day, month, quarter or year."""
    if grain not in GRAINS:
        raise ValueError(f"grain {grain!r}; one of {GRAINS}")
    start = F.date_trunc(grain, ts.cast("timestamp_ntz"))
    return start.cast("timestamp_ntz") if grain == "hour" else start.cast("date")



def micros(ts: Column) -> Column:
    """Microseconds of a zone-free timestamp."""
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), ts)


def orders_of_magnitude(slow: Column, fast: Column) -> Column:
    return F.floor(F.log10(slow / fast)).cast("long")


def rate(part: Column, whole: Column, digits: int = 6) -> Column:
    """part / whole; null when whole is 0."""
    return F.round(F.try_divide(part.cast("double"), whole.cast("double")), digits)
