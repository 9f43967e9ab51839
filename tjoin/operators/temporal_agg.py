"""Aggregates over time and over durations."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tjoin.functions.intervals import durability
from tjoin.model import HI, LO
from tjoin.operators.transforms import STRETCHES
from tjoin.storage import cut


def active_count(df: DataFrame, keys=()) -> DataFrame:
    """(keys, t_lo, t_hi, n_active): how many rows are valid, in maximal stretches of one count."""
    keys = list(keys)
    events = df.select(*keys, F.explode(F.array(F.struct(F.col(LO).alias("t"), F.lit(1).alias("d")), F.struct((F.col(HI) + 1).alias("t"), F.lit(-1).alias("d")))).alias("e"))
    sums = events.groupBy(*keys, "e.t").agg(F.sum("e.d").alias("d")).filter("d <> 0")
    upto = lambda w: w.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    if keys:
        w = Window.partitionBy(*keys).orderBy("t")
        out = sums.withColumn("n_active", F.sum("d").over(upto(w))).withColumn("_next", F.lead("t").over(w))
    else:  # stretches of time are summed first; each takes up the count and hands on to the next
        sums = cut(sums, "events")
        ends = sums.agg(F.min("t").alias("a"), F.max("t").alias("b")).first()
        width = max(((ends["b"] or 0) - (ends["a"] or 0)) // STRETCHES, 1)
        sums = sums.withColumn("_part", F.floor((F.col("t") - F.lit(ends["a"] or 0)) / width))
        parts = Window.orderBy("_part")  # a row a stretch
        totals = sums.groupBy("_part").agg(F.sum("d").alias("_d"), F.min("t").alias("_first"))
        totals = totals.select("_part", (F.sum("_d").over(upto(parts)) - F.col("_d")).alias("_before"), F.lead("_first").over(parts).alias("_then"))
        w = Window.partitionBy("_part").orderBy("t")
        out = sums.join(totals, "_part").withColumn("n_active", F.sum("d").over(upto(w)) + F.col("_before"))
        out = out.withColumn("_next", F.coalesce(F.lead("t").over(w), "_then"))
    return out.filter("n_active > 0").select(*keys, F.col("t").alias(LO), (F.col("_next") - 1).alias(HI), F.col("n_active").cast("long").alias("n_active"))


def max_depth(df: DataFrame, keys=()) -> DataFrame:
    """(keys, max_depth, first_at): the most rows that are valid at once, and when first."""
    best = F.max_by(F.struct("n_active", LO), F.struct(F.col("n_active"), -F.col(LO)))
    grouped = active_count(df, keys).groupBy(*keys).agg(best.alias("b"))
    return grouped.select(*keys, F.col("b.n_active").alias("max_depth"), F.col(f"b.{LO}").alias("first_at"))


def time_weighted_average(df: DataFrame, keys=()) -> DataFrame:
    """(keys, row_ticks, ticks): the mean count over covered time is their quotient; integers, so exact."""
    size = F.col(HI) - F.col(LO) + 1
    return active_count(df, keys).groupBy(*keys).agg(F.sum(F.col("n_active") * size).cast("long").alias("row_ticks"), F.sum(size).cast("long").alias("ticks"))


def durability_curve(df: DataFrame, taus, keys=()) -> DataFrame:
    """(keys, tau, n_results): results at least that durable, all thresholds in one pass."""
    taus = list(taus)
    d = durability(LO, HI)
    one = df.groupBy(*keys) if keys else df
    sums = one.agg(*[F.sum(F.when(d >= t, 1).otherwise(0)).alias(f"_{i}") for i, t in enumerate(taus)])
    rows = F.explode(F.array(*[F.struct(F.lit(t).cast("long").alias("tau"), F.coalesce(f"_{i}", F.lit(0)).cast("long").alias("n_results")) for i, t in enumerate(taus)]))
    return sums.select(*keys, rows.alias("r")).select(*keys, "r.tau", "r.n_results")


def top_durable(df: DataFrame, k: int, by=(), ties=()) -> DataFrame:
    """The k most durable results, overall or per ``by``; ``ties`` orders results of one durability."""
    d = df.withColumn("durability", durability(LO, HI))
    order = [F.desc("durability"), *[F.asc(c) for c in (ties or [c for c in df.columns if c not in (LO, HI)])], F.asc(LO), F.asc(HI)]
    if not by:
        return d.orderBy(*order).limit(k)
    w = Window.partitionBy(*by).orderBy(*order)
    return d.withColumn("_n", F.row_number().over(w)).filter(F.col("_n") <= k).drop("_n")


def durability_rollup(df: DataFrame, by) -> DataFrame:
    """Counts and durations by every prefix of ``by``."""
    return df.rollup(*by).agg(F.count("*").alias("n_results"), F.sum(durability(LO, HI)).cast("long").alias("sum_durability"), F.grouping_id().cast("long").alias("level"))


def summary(df: DataFrame, by=()) -> DataFrame:
    """Counts and bounds, for results too many to list."""
    aggs = [F.count("*").alias("n_results"), F.coalesce(F.sum(durability(LO, HI)), F.lit(0)).cast("long").alias("sum_durability"), F.min(LO).alias("min_lo"), F.max(HI).alias("max_hi")]
    return df.groupBy(*by).agg(*aggs) if by else df.agg(*aggs)
