"""Strings, dates and catalog clean-up: sexagesimal forms, names, Julian dates, nights, proper motion."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def normalise_catalog(df: DataFrame, mode: str = "drop", ra: str = "ra", dec: str = "dec") -> DataFrame:
    """Wraps ra into [0, 360) and treats null, NaN, infinite and out-of-range positions by mode: `drop` leaves them out,
    `flag` keeps them with valid = false, `fail` raises when such a row is read."""
    ok = F.coalesce(F.col(ra).isNotNull() & ~F.isnan(ra) & (F.abs(ra) < 1e9) & ~F.isnan(dec) & F.col(dec).between(-90, 90), F.lit(False))
    out = df.withColumn("valid", ok).withColumn(ra, F.when(ok, F.pmod(F.col(ra), F.lit(360.0))).otherwise(F.col(ra)))
    if mode == "flag":
        return out
    if mode == "drop":
        return out.where("valid").drop("valid")
    if mode == "fail":
        checked = F.when(ok, F.col(dec)).otherwise(F.raise_error(F.concat(F.lit("bad position "), F.coalesce(F.col(ra).cast("string"), F.lit("null")), F.lit(" "), F.coalesce(F.col(dec).cast("string"), F.lit("null")))))
        return out.withColumn(dec, checked.cast("double")).drop("valid")
    raise ValueError(f"no mode {mode}")


def _pad(x: Column, width: int) -> Column:
    return F.lpad(x.cast("bigint").cast("string"), width, "0")


def sexagesimal_ra(ra: Column) -> Column:
    """hh:mm:ss.ss, truncated (never rounded up to 60)."""
    hundredths = F.floor(ra / 15 * 360_000 + 1e-6)
    s = hundredths % 6_000
    return F.concat_ws(":", _pad(F.floor(hundredths / 360_000), 2), _pad(F.floor(hundredths / 6_000) % 60, 2), F.concat(_pad(F.floor(s / 100), 2), F.lit("."), _pad(s % 100, 2)))


def sexagesimal_dec(dec: Column) -> Column:
    """+dd:mm:ss.s, truncated."""
    tenths = F.floor(F.abs(dec) * 36_000 + 1e-6)
    s = tenths % 600
    return F.concat(F.when(dec < 0, "-").otherwise("+"), F.concat_ws(":", _pad(F.floor(tenths / 36_000), 2), _pad(F.floor(tenths / 600) % 60, 2), F.concat(_pad(F.floor(s / 10), 2), F.lit("."), _pad(s % 10, 1))))


def parse_sexagesimal(text: Column, hours: bool = False) -> Column:
    """Degrees of `[+-]dd:mm:ss.s`, or of `hh:mm:ss.s` with hours; null if it has another form."""
    good = text.rlike(r"^[+-]?[0-9]{1,3}:[0-9]{1,2}:[0-9]{1,2}(\.[0-9]+)?$")
    part = F.split(F.regexp_replace(text, "^[+-]", ""), ":")
    value = part[0].cast("double") + part[1].cast("double") / 60 + part[2].cast("double") / 3600
    return F.when(good, F.when(text.startswith("-"), -value).otherwise(value) * (15 if hours else 1))


def position_name(ra: Column, dec: Column) -> Column:
    """A name from a position: J hhmmss.ss +ddmmss.s, truncated."""
    return F.concat(F.lit("J"), F.replace(sexagesimal_ra(ra), F.lit(":"), F.lit("")), F.replace(sexagesimal_dec(dec), F.lit(":"), F.lit("")))


def epoch_micros(ts: Column) -> Column:
    """Microseconds since 1970 of a time without a zone; one with a zone counts by the session's clock."""
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), ts.cast("timestamp_ntz"))


def julian_date(ts: Column) -> Column:
    return epoch_micros(ts) / F.lit(86_400e6) + 2_440_587.5


def modified_julian_date(ts: Column) -> Column:
    return epoch_micros(ts) / F.lit(86_400e6) + 40_587.0


def night(ts: Column) -> Column:
    """The date on which an observing night began: days change at noon."""
    return F.to_date(ts.cast("timestamp_ntz") - F.expr("INTERVAL 12 HOURS"))


def proper_motion(ra: Column, dec: Column, ra_mas: Column, dec_mas: Column, years: Column) -> tuple[Column, Column]:
    """A position moved by yearly motions (ra_mas on the sky, that is times cos dec) over some years."""
    return F.pmod(ra + ra_mas * years / 3_600_000 / F.cos(F.radians(dec)), F.lit(360.0)), F.greatest(F.lit(-90.0), F.least(F.lit(90.0), dec + dec_mas * years / 3_600_000))
