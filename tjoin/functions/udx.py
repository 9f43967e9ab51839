"""Aggregate, table and SQL functions on intervals."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from tjoin.functions.intervals import set_normal

INTERVALS = "array<struct<lo:bigint,hi:bigint>>"


def interval_union_agg(lo, hi) -> Column:
    """Aggregate: the union of a group's intervals as a sorted array of disjoint ones.

    Equal intervals of a group are collected once; for groups of many distinct intervals use
    ``transforms.merge_intervals``, which sorts instead of collecting.
    """
    c = lambda x: (F.col(x) if isinstance(x, str) else x).cast("long")
    return set_normal(F.collect_set(F.struct(c(lo).alias("lo"), c(hi).alias("hi"))))


def max_overlap(lo, hi) -> Column:
    """Aggregate: how many of a group's intervals share an instant at most (all rows count)."""
    c = lambda x: (F.col(x) if isinstance(x, str) else x).cast("long")
    spans = F.collect_list(F.struct(c(lo).alias("lo"), c(hi).alias("hi")))
    events = F.array_sort(F.concat(F.transform(spans, lambda s: F.struct(s["lo"].alias("t"), F.lit(0).alias("side"))), F.transform(spans, lambda s: F.struct(s["hi"].alias("t"), F.lit(1).alias("side")))))
    start = F.struct(F.lit(0).alias("now"), F.lit(0).alias("best"))

    def step(state: Column, e: Column) -> Column:
        now = state["now"] + F.when(e["side"] == 0, 1).otherwise(-1)
        return F.struct(now.alias("now"), F.greatest(state["best"], now).alias("best"))

    return F.aggregate(events, start, step, lambda s: s["best"])


SQL_FUNCTIONS = {
    "t_overlaps": ("a BIGINT, b BIGINT, c BIGINT, d BIGINT", "BOOLEAN", "a <= d AND c <= b"),
    "t_contains": ("a BIGINT, b BIGINT, c BIGINT, d BIGINT", "BOOLEAN", "a <= c AND d <= b"),
    "t_before": ("a BIGINT, b BIGINT, c BIGINT, d BIGINT", "BOOLEAN", "b < c"),
    "t_gap": ("a BIGINT, b BIGINT, c BIGINT, d BIGINT", "BIGINT", "c - b"),
    "t_durability": ("a BIGINT, b BIGINT", "BIGINT", "b - a"),
    "t_slab": ("t BIGINT, w BIGINT", "BIGINT", "(t - pmod(t, w)) DIV w"),
}


def register_sql(spark: SparkSession) -> list[str]:
    """SQL functions that the optimiser inlines, and the table functions ``t_slabs`` and ``t_segments``."""
    for name, (args, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("t_slabs", slabs_udtf())
    spark.udtf.register("t_segments", segments_udtf())
    return [*SQL_FUNCTIONS, "t_slabs", "t_segments"]


def slabs_udtf():
    """Table function: the slabs that [lo, hi] touches; for SQL LATERAL joins.  The native twin is
    ``explode(intervals.slabs(...))``."""

    class Slabs:
        def eval(self, lo: int, hi: int, width: int):
            for s in range(lo // width, hi // width + 1):
                yield (s,)

    return F.udtf(Slabs, returnType="slab: bigint")


def segments_udtf():
    """Table function: the disjoint intervals, in order, that an array of intervals covers; for SQL LATERAL
    joins.  The native twin is ``explode(intervals.set_normal(...))``."""

    class Segments:
        def eval(self, spans: list):
            end = None
            for lo, hi in sorted((s["lo"], s["hi"]) for s in spans or [] if s is not None and s["lo"] <= s["hi"]):
                if end is None or lo > end:
                    if end is not None:
                        yield start, end
                    start, end = lo, hi
                end = max(end, hi)
            if end is not None:
                yield start, end

    return F.udtf(Segments, returnType="lo: bigint, hi: bigint")
