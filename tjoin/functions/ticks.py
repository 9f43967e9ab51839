"""Integer ticks from dates, timestamps and interval literals, and back."""

from __future__ import annotations

import re

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Microseconds in a tick.
UNITS = {"micros": 1, "millis": 1_000, "seconds": 1_000_000, "minutes": 60_000_000, "hours": 3_600_000_000, "days": 86_400_000_000}


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x


def to_ticks(x, unit: str = "days") -> Column:
    """Whole ticks since 1970, rounded down; the session's time zone should be UTC."""
    if unit == "days":
        return F.unix_date(_c(x).cast("date")).cast("long")
    if unit == "quarters":
        d = _c(x).cast("date")
        return (F.year(d) * 4 + F.quarter(d) - 1).cast("long")
    if unit == "years":
        return F.year(_c(x).cast("date")).cast("long")
    micros = F.unix_micros(_c(x).cast("timestamp"))
    size = UNITS[unit]
    return ((micros - F.pmod(micros, F.lit(size))) / F.lit(size)).cast("long") if size > 1 else micros


def from_ticks(x, unit: str = "days") -> Column:
    if unit == "days":
        return F.date_from_unix_date(_c(x).cast("int"))
    if unit == "quarters":
        return F.make_date(F.floor(_c(x) / 4).cast("int"), (F.pmod(_c(x), F.lit(4)) * 3 + 1).cast("int"), F.lit(1))
    if unit == "years":
        return F.make_date(_c(x).cast("int"), F.lit(1), F.lit(1))
    return F.timestamp_micros(_c(x).cast("long") * UNITS[unit])


_LITERAL = re.compile(r"\s*(?:interval\s+)?'?\s*(-?\d+)\s*'?\s*(micro|milli|second|minute|hour|day|week)s?(?:econds?)?\s*", re.I)


def threshold(value, unit: str = "days") -> int:
    """A durability threshold in ticks: an integer, or a text such as "INTERVAL '12' HOUR"."""
    if isinstance(value, int):
        return value
    m = _LITERAL.fullmatch(value)
    if not m:
        raise ValueError(f"not an interval: {value!r}")
    word = m[2].lower()
    size = UNITS["days"] * 7 if word == "week" else UNITS[{"micro": "micros", "milli": "millis"}.get(word, word + "s")]
    total = int(m[1]) * size
    if total % UNITS[unit]:
        raise ValueError(f"{value!r} is no whole number of {unit}")
    return total // UNITS[unit]
