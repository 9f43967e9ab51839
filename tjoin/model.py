"""Relations whose rows carry one closed interval of integer ticks."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

LO, HI = "t_lo", "t_hi"
#: Ticks that stand for "always was" and "always will be".
FOREVER_LO, FOREVER_HI = -(1 << 61), 1 << 61

_ORDERLESS = (T.MapType, T.FloatType, T.DoubleType, T.ArrayType, T.VariantType) if hasattr(T, "VariantType") else (T.MapType, T.FloatType, T.DoubleType, T.ArrayType)


class RelationError(ValueError):
    """A relation that cannot take part in a temporal join."""


@dataclass(frozen=True)
class TemporalRelation:
    """``df`` with the columns ``attrs``, t_lo and t_hi; rows are (tuple, interval) pairs.

    ``timeless`` marks a relation whose rows are always valid: it is joined without
    any time condition.  ``unique`` declares sets of attributes of which a value is in one
    row at most, whatever its interval; a join on such a key multiplies nothing.
    """

    df: DataFrame
    attrs: tuple[str, ...]
    timeless: bool = False
    unique: tuple[frozenset[str], ...] = ()

    def with_df(self, df: DataFrame) -> TemporalRelation:
        return replace(self, df=df.select(*self.attrs, LO, HI))

    def rename(self, attrs: tuple[str, ...] | list[str]) -> TemporalRelation:
        """The same rows under other attribute names (a copy for a self-join)."""
        if len(attrs) != len(self.attrs):
            raise RelationError(f"{len(attrs)} names for {len(self.attrs)} attributes")
        df = self.df.select(*[F.col(a).alias(b) for a, b in zip(self.attrs, attrs, strict=True)], LO, HI)
        new = dict(zip(self.attrs, attrs, strict=True))
        return TemporalRelation(df, tuple(attrs), self.timeless, tuple(frozenset(new[a] for a in u) for u in self.unique))

    def keyed(self, *keys) -> TemporalRelation:
        """Declare keys, each a sequence of attributes."""
        found = tuple(frozenset(k) for k in keys)
        if any(not k <= set(self.attrs) for k in found):
            raise RelationError(f"keys {keys} are not of {self.attrs}")
        return replace(self, unique=(*self.unique, *found))

    def one_row_for(self, attrs) -> bool:
        """Whether a declared key lies within ``attrs``."""
        return any(u <= set(attrs) for u in self.unique)


def relation(df: DataFrame, attrs, lo: str | Column = LO, hi: str | Column = HI, null_as: str | None = None) -> TemporalRelation:
    """Declare a relation: attribute columns and its interval's bounds.

    Rows with a null attribute can never join and are dropped, as are rows whose
    bounds are in the wrong order.  A null bound is an error for the row (it is dropped)
    unless ``null_as='unbounded'`` makes it the open end.
    """
    attrs = tuple(attrs)
    if len(set(attrs)) != len(attrs):
        raise RelationError(f"attributes repeat: {attrs}")
    missing = [a for a in attrs if a not in df.columns]
    if missing:
        raise RelationError(f"no columns {missing}")
    for a in attrs:
        if isinstance(df.schema[a].dataType, _ORDERLESS):
            raise RelationError(f"{a} has type {df.schema[a].dataType.simpleString()}, which has no reliable equality")
    a, b = (F.col(x) if isinstance(x, str) else x for x in (lo, hi))
    a, b = a.cast("long"), b.cast("long")
    if null_as == "unbounded":
        a, b = F.coalesce(a, F.lit(FOREVER_LO)), F.coalesce(b, F.lit(FOREVER_HI))
    elif null_as is not None:
        raise RelationError(f"null_as={null_as!r}")
    rows = df.select(*attrs, a.alias(LO), b.alias(HI)).filter(F.col(LO) <= F.col(HI))
    for c in attrs:
        rows = rows.filter(F.col(c).isNotNull())
    return TemporalRelation(rows, attrs)


def timeless(df: DataFrame, attrs) -> TemporalRelation:
    """A relation of distinct tuples that are always valid."""
    attrs = tuple(attrs)
    rows = df.select(*attrs).distinct().withColumn(LO, F.lit(FOREVER_LO)).withColumn(HI, F.lit(FOREVER_HI))
    return replace(relation(rows, attrs), timeless=True)


def validate(rels: dict[str, TemporalRelation]) -> None:
    """Attributes that relations share must have one type; no job is run."""
    seen: dict[str, tuple[str, str]] = {}
    for name, rel in rels.items():
        for a in rel.attrs:
            kind = rel.df.schema[a].dataType.simpleString()
            other = seen.setdefault(a, (name, kind))
            if other[1] != kind:
                raise RelationError(f"{a} is {kind} in {name} and {other[1]} in {other[0]}")
