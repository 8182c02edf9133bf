"""From timestamps to ticks.  Expressions use calendar fields only, so that they give the same
ticks in every session time zone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from eventrules.graph import Horizon


def tick(ts: Column, grain: str, origin: str) -> Column:
    """The 1-based tick of ``ts`` for a calendar grain, ``origin`` (yyyy-MM-dd) being in tick 1."""
    year, month = int(origin[:4]), int(origin[5:7])
    days = F.datediff(F.to_date(ts), F.lit(origin).cast("date"))
    months = (F.year(ts) - year) * 12 + F.month(ts) - month
    made = {
        "minute": days * 1440 + F.hour(ts) * 60 + F.minute(ts),
        "hour": days * 24 + F.hour(ts),
        "day": days,
        "month": months,
        "quarter": (F.year(ts) - year) * 4 + F.quarter(ts) - ((month - 1) // 3 + 1),
        "year": F.year(ts) - year,
    }
    if grain not in made:
        raise ValueError(f"unknown grain {grain!r}")
    return (made[grain] + 1).cast("int")


def delta_ticks(interval_days: float, grain: str) -> int:
    """A span in days as whole ticks of a fixed-length grain."""
    per_day = {"minute": 1440, "hour": 24, "day": 1}
    if grain not in per_day:
        raise ValueError(f"{grain} has no fixed length")
    return int(interval_days * per_day[grain])


def to_active(edges: DataFrame, horizon: Horizon) -> tuple[DataFrame, Horizon]:
    """Renumbers ticks so that only those carrying edges count.  The distinct ticks are few (at most
    the window), whatever the number of edges."""
    from pyspark.sql import Window

    ticks = edges.select("t").distinct()
    ranked = ticks.select("t", F.dense_rank().over(Window.orderBy("t")).cast("int").alias("active"))
    out = edges.join(F.broadcast(ranked), "t").withColumn("t", F.col("active")).drop("active")
    return out.select(*edges.columns), Horizon(ticks.count(), horizon.grain, horizon.origin, "active")
