"""Interval expressions: columns in, columns out; nothing leaves the JVM."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from tjoin.model import FOREVER_HI, FOREVER_LO


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(x)


def most(columns) -> Column:
    columns = [_c(c) for c in columns]
    return columns[0] if len(columns) == 1 else F.greatest(*columns)


def least(columns) -> Column:
    columns = [_c(c) for c in columns]
    return columns[0] if len(columns) == 1 else F.least(*columns)


def overlaps(lo1, hi1, lo2, hi2) -> Column:
    return (_c(lo1) <= _c(hi2)) & (_c(lo2) <= _c(hi1))


def intersect(los, his) -> tuple[Column, Column]:
    return most(los), least(his)


def common_instant(los, his) -> Column:
    """On a line, intervals that meet pairwise meet at one point."""
    return most(los) <= least(his)


def is_open(x) -> Column:
    return (_c(x) == FOREVER_LO) | (_c(x) == FOREVER_HI)


def sat_add(x, d) -> Column:
    """x + d, but an open end stays open."""
    return F.when(is_open(x), _c(x)).otherwise(_c(x) + _c(d))


def durability(lo, hi) -> Column:
    """Length of an interval; open on either side counts as endless."""
    return F.when(is_open(lo) | is_open(hi), F.lit(FOREVER_HI)).otherwise(_c(hi) - _c(lo))


def contains(lo1, hi1, lo2, hi2) -> Column:
    return (_c(lo1) <= _c(lo2)) & (_c(hi2) <= _c(hi1))


def contains_instant(lo, hi, t) -> Column:
    return _c(t).between(_c(lo), _c(hi))


def before(lo1, hi1, lo2, hi2) -> Column:
    return _c(hi1) < _c(lo2)


def meets(lo1, hi1, lo2, hi2) -> Column:
    return _c(hi1) == _c(lo2)


def starts(lo1, hi1, lo2, hi2) -> Column:
    return (_c(lo1) == _c(lo2)) & (_c(hi1) < _c(hi2))


def finishes(lo1, hi1, lo2, hi2) -> Column:
    return (_c(hi1) == _c(hi2)) & (_c(lo1) > _c(lo2))


def during(lo1, hi1, lo2, hi2) -> Column:
    return (_c(lo1) > _c(lo2)) & (_c(hi1) < _c(hi2))


def gap(lo1, hi1, lo2, hi2) -> Column:
    """Ticks between the end of the first and the start of the second; negative if they overlap."""
    return _c(lo2) - _c(hi1)



def slab_of(t, width: int, origin: int = 0) -> Column:
    shifted = _c(t) - F.lit(origin)
    return ((shifted - F.pmod(shifted, F.lit(width))) / F.lit(width)).cast("long")


def slabs(lo, hi, width: int, origin: int = 0) -> Column:
    """Array of the slabs that an interval touches."""
    return F.sequence(slab_of(lo, width, origin), slab_of(hi, width, origin))


def shift_left(x, k) -> Column:
    return F.call_function("shiftleft", _c(x), _c(k))


def shift_right(x, k) -> Column:
    return F.call_function("shiftright", _c(x), _c(k))


def dyadic_cells(lo, hi, levels: int, origin: int = 0) -> Column:
    """Array of (level, cell): the canonical cover of an interval by dyadic cells.

    Level k has cells of 2**k ticks.  At most two cells a level are needed; all their
    unions are exactly the interval.
    """
    a, b = _c(lo) - F.lit(origin), _c(hi) - F.lit(origin) + 1  # half-open

    def at(k: Column) -> Column:
        size = shift_left(F.lit(1).cast("long"), k)
        up = shift_left(F.lit(1).cast("long"), k + 1)
        low = a + F.pmod(-a, size)  # first multiple of size from a on
        high = b - F.pmod(b, size)
        left = (F.pmod(low, up) != 0) & (low + size <= high)
        right = (F.pmod(high, up) != 0) & (high - size >= low) & ~(left & (high - size < low + size))
        cell = lambda x: F.struct(k.alias("level"), (x / size).cast("long").alias("cell"))
        return F.filter(F.array(F.when(left, cell(low)), F.when(right, cell(high - size))), lambda c: c.isNotNull())

    return F.flatten(F.transform(F.sequence(F.lit(0), F.lit(levels)), at))


# -- sets of intervals: arrays of struct(lo, hi), disjoint and in order --------------------


def _span(a: Column, b: Column) -> Column:
    return F.struct(a.alias("lo"), b.alias("hi"))


def set_normal(s) -> Column:
    """Sorted, touching intervals merged."""

    def add(done: Column, x: Column) -> Column:
        last = F.element_at(done, -1)
        joined = F.concat(F.slice(done, 1, F.size(done) - 1), F.array(_span(last["lo"], F.greatest(last["hi"], x["hi"]))))
        return F.when((F.size(done) > 0) & (x["lo"] <= F.get(done, F.size(done) - 1)["hi"]), joined).otherwise(F.concat(done, F.array(x)))

    ordered = F.array_sort(F.transform(_c(s), lambda x: _span(x["lo"].cast("long"), x["hi"].cast("long"))))
    return F.aggregate(ordered, F.array().cast("array<struct<lo:bigint,hi:bigint>>"), add)


def set_intersect(a, b) -> Column:
    pairs = F.flatten(F.transform(_c(a), lambda x: F.transform(_c(b), lambda y: _span(F.greatest(x["lo"], y["lo"]), F.least(x["hi"], y["hi"])))))
    return F.array_sort(F.filter(pairs, lambda p: p["lo"] <= p["hi"]))


def set_union(a, b) -> Column:
    return set_normal(F.concat(_c(a), _c(b)))


def set_length(s) -> Column:
    return F.aggregate(_c(s), F.lit(0).cast("long"), lambda n, x: n + x["hi"] - x["lo"])


def all_of(conditions) -> Column:
    return reduce(lambda a, b: a & b, conditions, F.lit(True))
