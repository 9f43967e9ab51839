"""Live segments: when a tuple takes part in some result of the query below it.

A plan is a tree of nodes.  A node's timeline holds, for every value of its key, the times
at which all its children (and its own relation) are alive.  Timelines are made bottom-up;
results are then joined from the root down along live segments only, so every
intermediate row extends to a result.  Each result lies in exactly one segment of each
of its tuples, so none appears twice.
"""

from __future__ import annotations

import warnings
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tjoin.functions.intervals import all_of
from tjoin.model import HI, LO, TemporalRelation
from tjoin.operators.overlap import interval_join
from tjoin.operators.transforms import merge_intervals
from tjoin.storage import cut


@dataclass
class Node:
    """attrs: columns; rows: attrs, t_lo, t_hi, alive below this node; children in join order; declared keys."""

    attrs: tuple[str, ...]
    rows: DataFrame
    children: list[Node]
    timeless: bool = False
    unique: tuple[frozenset[str], ...] = ()


def product(left: DataFrame, right: DataFrame) -> DataFrame:
    """Every pair of rows; what a query without shared attributes asks for, and seldom what is meant."""
    warnings.warn("relations without a shared attribute or time: the result is their product", stacklevel=3)
    return left.crossJoin(right)


def meet(left: DataFrame, right: DataFrame, on, own, timeless: bool = False) -> DataFrame:
    """Join on equal ``on`` and a common instant; keeps left's columns, right's ``own``, the intersection."""
    keys = [F.col(a).alias(f"_r_{a}") for a in on]
    r = right.select(*keys, *own, F.col(LO).alias("_r_lo"), F.col(HI).alias("_r_hi"))
    same = [F.col(a) == F.col(f"_r_{a}") for a in on]
    kept = [c for c in left.columns if c not in (LO, HI)]
    if timeless:
        out = left.join(r, all_of(same)) if same else product(left, r)
        return out.select(*kept, *own, LO, HI)
    if not same:  # no key: the slabs of time stand in for one
        a, b = TemporalRelation(left, tuple(kept)), TemporalRelation(right.select(*own, LO, HI), tuple(own))
        return interval_join(a, b).df
    out = left.join(r, all_of([*same, F.col(LO) <= F.col("_r_hi"), F.col("_r_lo") <= F.col(HI)]))
    out = out.select(*kept, *own, F.greatest(LO, "_r_lo").alias("_lo"), F.least(HI, "_r_hi").alias("_hi"))
    return out.withColumnsRenamed({"_lo": LO, "_hi": HI})


def timeline(rows: DataFrame, on) -> DataFrame:
    """Merged validity per value of ``on``."""
    return merge_intervals(rows, on).select(*on, LO, HI)


def relation_node(rel: TemporalRelation, children: list[tuple[Node, tuple[str, ...]]], store: bool = True, top: bool = False) -> Node:
    """A node with rows of its own, cut to the times at which each child has a live partner.

    A leaf with a declared key within ``on`` is joined at once: that multiplies nothing, and needs no
    timeline.  At the top, the first child left is joined next, which drops what has no
    partner there, so its timeline is not made either.
    """
    rows, attrs, rest = rel.df.select(*rel.attrs, LO, HI), list(rel.attrs), []
    still = rel.timeless
    for child, on in children:
        if not child.children and any(u <= set(on) for u in child.unique) and (child.timeless or not still):
            own = [a for a in child.attrs if a not in attrs]
            rows = meet(rows, child.rows, on, own, child.timeless)
            attrs += own
        else:
            rest.append((child, on))
    live = rest[1:] if top else rest
    for child, on in live:
        if child.timeless and not rel.timeless:
            keys = child.rows.select(*[F.col(a).alias(f"_r_{a}") for a in on]).distinct()
            rows = rows.join(keys, all_of([F.col(a) == F.col(f"_r_{a}") for a in on]), "left_semi") if on else rows
        else:
            rows = meet(rows, timeline(child.rows, on), on, [])
    still = still and all(c.timeless for c, _ in rest)
    return Node(tuple(attrs), cut(rows, "live") if store and live and not top else rows, [c for c, _ in rest], still, rel.unique)


def meeting_node(attrs: tuple[str, ...], children: list[Node], store: bool = True) -> Node:
    """A node without rows: the keys and times at which all children are alive at once.

    The children's merged timelines become +1 and -1 events; a running sum per key finds
    the times at which as many are open as there are children.  One shuffle, no join.
    """
    events = None
    for child in children:
        line = timeline(child.rows, attrs)
        e = line.select(*attrs, F.explode(F.array(F.struct(F.col(LO).alias("_t"), F.lit(1).alias("_d")), F.struct((F.col(HI) + 1).alias("_t"), F.lit(-1).alias("_d")))).alias("_e"))
        e = e.select(*attrs, "_e._t", "_e._d")
        events = e if events is None else events.unionByName(e)
    sums = events.groupBy(*attrs, "_t").agg(F.sum("_d").alias("_d"))
    order = (Window.partitionBy(*attrs) if attrs else Window.partitionBy(F.lit(0))).orderBy("_t")
    depth = F.sum("_d").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    sums = sums.withColumn("_depth", depth).withColumn("_next", F.lead("_t").over(order))
    rows = sums.filter(F.col("_depth") == len(children)).select(*attrs, F.col("_t").alias(LO), (F.col("_next") - 1).alias(HI))
    # stretches that touch at a tick belong together only if a child spans both
    rows = timeline_adjacent(rows, attrs)
    return Node(attrs, cut(rows, "live") if store else rows, children)


def timeline_adjacent(rows: DataFrame, attrs) -> DataFrame:
    return merge_intervals(rows, attrs, "adjacent").select(*attrs, LO, HI)


def enumerate_results(root: Node) -> DataFrame:
    """Join from the root down; every intermediate row is part of a result."""
    rows, have = root.rows, list(root.attrs)
    todo = list(root.children)
    while todo:
        node = todo.pop(0)
        on = [a for a in node.attrs if a in have]
        own = [a for a in node.attrs if a not in have]
        rows = meet(rows, node.rows, on, own, node.timeless)
        have += own
        todo = list(node.children) + todo
    return rows
