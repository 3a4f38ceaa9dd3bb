"""Column expressions shared by the operators; all stay inside code generation."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

US_PER_SECOND = 1_000_000
DAY_US = 86_400 * US_PER_SECOND


def _col(c) -> Column:
    return F.col(c) if isinstance(c, str) else c


def micros(ts) -> Column:
    """Microseconds since 1970 of a timestamp as written, whatever the session's time zone."""
    ts = _col(ts)
    days = F.unix_date(F.to_date(ts)).cast("bigint")
    seconds = F.hour(ts) * 3600 + F.minute(ts) * 60
    fraction = (F.date_part(F.lit("SECOND"), ts) * US_PER_SECOND).cast("bigint")
    return days * DAY_US + seconds.cast("bigint") * US_PER_SECOND + fraction


def at_micros(us) -> Column:
    """The timestamp without time zone that micros() maps to us."""
    us = _col(us)
    return F.to_timestamp_ntz(F.lit("1970-01-01 00:00:00")) + F.make_dt_interval(
        F.lit(0), F.lit(0), F.lit(0), (us.cast("decimal(20,0)") / F.lit(US_PER_SECOND)).cast("decimal(18,6)")
    )


def floor_div(a, b: int) -> Column:
    """Floor division of integers, right for negative values too."""
    a = _col(a)
    return F.call_function("div", a - F.pmod(a, F.lit(b)), F.lit(b).cast("bigint"))


def age_points(ts_us, at_us, points: int = 10, period_us: int = DAY_US) -> Column:
    """What a contribution of ts is still worth at a later time: one point less for every full period."""
    age = _col(at_us) - _col(ts_us)
    return F.greatest(F.lit(0).cast("bigint"), F.lit(points).cast("bigint") - floor_div(age, period_us))


def time_of_day(us) -> Column:
    return F.pmod(_col(us), F.lit(DAY_US))


def register_functions(spark: SparkSession) -> None:
    """SQL faces of the expressions, as temporary SQL functions (no Python in the hot path)."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION age_points(ts_us BIGINT, at_us BIGINT) RETURNS BIGINT "
        f"RETURN greatest(0L, 10L - (at_us - ts_us - pmod(at_us - ts_us, {DAY_US})) div {DAY_US})"
    )
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION time_of_day_us(us BIGINT) RETURNS BIGINT RETURN pmod(us, {DAY_US})")
