"""Rewrites of relations: durability, reformulated predicates, interval sets, copies."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tjoin.functions.intervals import least, most, sat_add
from tjoin.model import FOREVER_HI, FOREVER_LO, HI, LO, TemporalRelation, timeless

# -- durability: a result is long enough iff the shrunk intervals still meet ---------------


def shrink(rel: TemporalRelation, tau: int, mode: str = "right") -> TemporalRelation:
    """Shorten every interval by ``tau``; rows that vanish can be in no durable result.

    right: the right end moves by tau (exact on integer ticks).  both: each end moves by
    half of it, on doubled ticks so that halves are whole.
    """
    if tau < 0:
        raise ValueError("a threshold is not negative")
    if rel.timeless or (tau == 0 and mode == "right"):
        return rel
    if mode == "right":
        df = rel.df.withColumn(HI, sat_add(HI, -tau))
    elif mode == "both":
        double = lambda c: F.when((F.col(c) == FOREVER_LO) | (F.col(c) == FOREVER_HI), F.col(c)).otherwise(F.col(c) * 2)
        df = rel.df.withColumn(LO, sat_add(double(LO), tau)).withColumn(HI, sat_add(double(HI), -tau))
    else:
        raise ValueError(f"mode={mode!r}")
    return rel.with_df(df.filter(F.col(LO) <= F.col(HI)))


def shrink_all(rels: dict[str, TemporalRelation], tau: int, mode: str = "right") -> dict[str, TemporalRelation]:
    return {n: shrink(r, tau, mode) for n, r in rels.items()}


def unshrink(df: DataFrame, tau: int, mode: str = "right") -> DataFrame:
    """The results' own intervals again."""
    if mode == "right":
        return df.withColumn(HI, sat_add(HI, tau)) if tau else df
    half = lambda c, d: F.when((F.col(c) == FOREVER_LO) | (F.col(c) == FOREVER_HI), F.col(c)).otherwise(((F.col(c) + d) / 2).cast("long"))
    return df.withColumn(LO, half(LO, -tau)).withColumn(HI, half(HI, tau))


# -- predicates that become overlap ------------------------------------------------------


def widen_instants(df: DataFrame, attrs, instant: str, tau: int) -> TemporalRelation:
    """Rows with one instant t become [t, t + tau]: all meet iff all lie within tau of each other."""
    t = F.col(instant).cast("long")
    rows = df.filter(t.isNotNull()).select(*attrs, t.alias(LO), (t + F.lit(tau)).alias(HI))
    return TemporalRelation(rows, tuple(attrs))


def lead_gap(first: TemporalRelation, second: TemporalRelation) -> tuple[TemporalRelation, TemporalRelation]:
    """Relations whose durable join with tau keeps pairs where the first ends tau before the second starts.

    The result's interval is the gap between them.
    """
    a = first.df.select(*first.attrs, F.col(HI).alias(LO), F.lit(FOREVER_HI).alias(HI))
    b = second.df.select(*second.attrs, F.lit(FOREVER_LO).alias("_lo"), F.col(LO).alias(HI)).withColumnRenamed("_lo", LO)
    return TemporalRelation(a, first.attrs), TemporalRelation(b.select(*second.attrs, LO, HI), second.attrs)


def fit_pattern(rel: TemporalRelation, pattern: tuple[int, int], fit: str = "inside") -> TemporalRelation:
    """Intervals become the shifts at which they fit a pattern: one shift fits all iff these meet.

    inside: the row's interval lies within the pattern; covers: the pattern lies within it.
    """
    lo, hi = pattern
    left, right = F.col(LO) - F.lit(lo), F.col(HI) - F.lit(hi)
    if fit == "inside":
        left, right = right, left
    elif fit != "covers":
        raise ValueError(f"fit={fit!r}")
    df = rel.df.select(*rel.attrs, left.alias("_lo"), right.alias("_hi")).filter("_lo <= _hi")
    return TemporalRelation(df.select(*rel.attrs, F.col("_lo").alias(LO), F.col("_hi").alias(HI)), rel.attrs)


# -- interval sets -------------------------------------------------------------------------


#: Stretches of time into which a merge without a key is split.
STRETCHES = 1024


def merge_intervals(df: DataFrame, keys, mode: str = "overlap") -> DataFrame:
    """Per key, the union of intervals as disjoint rows.

    overlap: intervals with a common instant merge; adjacent: those that follow without a
    missing tick merge as well.  One shuffle and one sort; equal rows are dropped first, so a
    key that holds many copies of few intervals stays small.
    """
    keys = list(keys)
    step = {"overlap": 0, "adjacent": 1}[mode]
    rows = df.select(*keys, LO, HI).distinct()
    if not keys:  # merge within stretches of time first, so that one task gets what is left of each
        ends = rows.agg(F.min(LO).alias("a"), F.max(LO).alias("b")).first()
        width = max(((ends["b"] or 0) - (ends["a"] or 0)) // STRETCHES, 1)
        rows = merge_intervals(rows.withColumn("_stretch", F.floor((F.col(LO) - F.lit(ends["a"] or 0)) / width)), ["_stretch"], mode).select(LO, HI)
    order = Window.partitionBy(*keys) if keys else Window.partitionBy(F.lit(0))
    order = order.orderBy(LO, HI)
    seen = F.max(HI).over(order.rowsBetween(Window.unboundedPreceding, -1))
    rows = rows.withColumn("_new", F.when(seen.isNull() | (F.col(LO) > seen + step), 1).otherwise(0))
    rows = rows.withColumn("_island", F.sum("_new").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    return rows.groupBy(*keys, "_island").agg(F.min(LO).alias(LO), F.max(HI).alias(HI)).drop("_island")


def coalesce(rel: TemporalRelation, mode: str = "overlap") -> TemporalRelation:
    return rel if rel.timeless else rel.with_df(merge_intervals(rel.df, rel.attrs, mode))


def islands(df: DataFrame, keys, period: str) -> DataFrame:
    """Runs of consecutive integer periods per key."""
    keys = list(keys)
    rows = df.select(*keys, F.col(period).cast("long").alias("_p")).distinct()
    run = F.col("_p") - F.row_number().over(Window.partitionBy(*keys).orderBy("_p"))
    return rows.withColumn("_run", run).groupBy(*keys, "_run").agg(F.min("_p").alias(LO), F.max("_p").alias(HI)).drop("_run")


def project(rel: TemporalRelation, attrs) -> TemporalRelation:
    """Keep ``attrs``; a projected tuple is valid while any of its rows is."""
    attrs = tuple(attrs)
    if rel.timeless:
        return timeless(rel.df, attrs)
    return TemporalRelation(merge_intervals(rel.df, attrs).select(*attrs, LO, HI), attrs)


def project_timeless(rel: TemporalRelation, attrs) -> TemporalRelation:
    """Keep ``attrs`` and forget validity."""
    return timeless(rel.df, attrs)


# -- absorbing, copies, windows of time -------------------------------------------------------


def absorb(big: TemporalRelation, small: TemporalRelation) -> TemporalRelation:
    """Join a relation into one that has all its attributes; rows meet in time and keep what they share."""
    on = list(small.attrs)
    if not set(on) <= set(big.attrs):
        raise ValueError("the absorbed relation has attributes of its own")
    s = small.df.select(*[F.col(a).alias(f"_{a}") for a in on], F.col(LO).alias("_lo"), F.col(HI).alias("_hi"))
    same = F.lit(True)
    for a in on:
        same = same & (F.col(a) == F.col(f"_{a}"))
    if small.timeless:
        return big.with_df(big.df.join(s, same, "left_semi"))
    met = big.df.join(s, same & (F.col(LO) <= F.col("_hi")) & (F.col("_lo") <= F.col(HI)))
    return TemporalRelation(met.select(*big.attrs, F.greatest(LO, "_lo").alias("_a"), F.least(HI, "_hi").alias("_b")).select(*big.attrs, F.col("_a").alias(LO), F.col("_b").alias(HI)), big.attrs)


def copies(rel: TemporalRelation, names: list) -> list[TemporalRelation]:
    """One renamed copy per attribute list, for self-joins; the rows are shared."""
    return [rel.rename(tuple(n)) for n in names]


def clip(rel: TemporalRelation, a: int, b: int) -> TemporalRelation:
    """What lies within [a, b]."""
    if rel.timeless:
        return rel
    df = rel.df.filter((F.col(LO) <= b) & (F.col(HI) >= a))
    return rel.with_df(df.withColumn(LO, most([LO, F.lit(a)])).withColumn(HI, least([HI, F.lit(b)])))


def timeslice(rel: TemporalRelation, t: int) -> DataFrame:
    """Tuples that are valid at ``t``."""
    return rel.df.filter((F.col(LO) <= t) & (F.col(HI) >= t)).select(*rel.attrs).distinct()


def both_directions(rel: TemporalRelation) -> TemporalRelation:
    """An edge relation with every edge also turned round."""
    a, b = rel.attrs
    turned = rel.df.select(F.col(b).alias(a), F.col(a).alias(b), LO, HI)
    return rel.with_df(rel.df.unionByName(turned).distinct())


def ordered_edges(rel: TemporalRelation) -> TemporalRelation:
    """Every edge from its smaller to its larger end."""
    a, b = rel.attrs
    return rel.with_df(rel.df.select(F.least(a, b).alias(a), F.greatest(a, b).alias(b), LO, HI).distinct())


def distinct_attrs(df: DataFrame, attrs) -> DataFrame:
    """Results whose named attributes all differ (no walk that turns back)."""
    attrs = list(attrs)
    for i, a in enumerate(attrs):
        for b in attrs[:i]:
            df = df.filter(F.col(a) != F.col(b))
    return df
