"""Interval producers, two-way joins and a streaming star join.

A result is final when the first of its rows ends, which is what a watermark tells: once it
has passed a row's right end, all partners that could meet the row have been seen.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tjoin.model import HI, LO


def tumbling(stream: DataFrame, keys, time: str, size: str, late: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """(keys, start, end, n): windows with events, as intervals."""
    w = F.window(time, size, slide) if slide else F.window(time, size)
    g = stream.withWatermark(time, late).groupBy(*keys, w.alias("w")).agg(F.count("*").alias("n"))
    return g.select(*keys, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def sessions(stream: DataFrame, keys, time: str, gap: str, late: str = "10 minutes") -> DataFrame:
    """(keys, start, end, n): events of a key merged while no gap is longer than ``gap``."""
    g = stream.withWatermark(time, late).groupBy(*keys, F.session_window(time, gap).alias("w")).agg(F.count("*").alias("n"))
    return g.select(*keys, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def stream_overlap(left: DataFrame, right: DataFrame, on: str, longest: str, late: str = "10 minutes", how: str = "inner") -> DataFrame:
    """Two streams (on, start, end, value...) joined where intervals share an instant.

    longest: an upper bound of an interval's length, which bounds the state.  Columns of
    the right get the prefix ``r_``.
    """
    a = left.withWatermark("start", late)
    b = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withWatermark("r_start", late)
    bound = F.expr(f"interval {longest}")
    meets = (F.col(on) == F.col(f"r_{on}")) & (F.col("start") <= F.col("r_end")) & (F.col("r_start") <= F.col("end"))
    meets = meets & (F.col("r_start") <= F.col("start") + bound) & (F.col("start") <= F.col("r_start") + bound)
    return a.join(b, meets, how)


def late_rows(query, name: str = "late") -> int:
    """Rows that a running or ended ``streaming_star`` query has dropped as late, as far as its progress is kept."""
    return sum(int(p["observedMetrics"][name]["late_rows"] or 0) for p in query.recentProgress if name in (p["observedMetrics"] or {}))


STATE = T.StructType([T.StructField("rows", T.ArrayType(T.StructType([T.StructField("leg", T.IntegerType()), T.StructField("x", T.LongType()), T.StructField(LO, T.LongType()), T.StructField(HI, T.LongType())])))])


def _results(rows: list[tuple[int, int, int, int]], legs: int, closing: tuple[int, int, int, int], done: set) -> Iterator[tuple]:
    """Results in which ``closing`` ends first; of rows that end together, the one handled first reports."""
    leg, _, _, hi = closing
    meets = [[r for r in rows if r[0] == k and r not in done and r[2] <= hi and r[3] >= closing[2]] for k in range(legs)]
    meets[leg] = [closing]

    def grow(k: int, chosen: tuple, lo: int):
        if k == legs:
            yield (*(r[1] for r in chosen), lo, hi)
            return
        for r in meets[k]:
            if max(lo, r[2]) <= min([hi, r[3]]):
                yield from grow(k + 1, (*chosen, r), max(lo, r[2]))

    yield from grow(0, (), closing[2])


def streaming_star(stream: DataFrame, legs: int, root: str = "y", tick_seconds: int = 60, late: str = "10 minutes", observed: str = "late") -> DataFrame:
    """Star join of a stream (root long, leg int, x long, t_lo, t_hi ticks, at timestamp of arrival order).

    State per root value: its open rows.  When the watermark passes a row's right end, the results
    that end with it are emitted and the row goes.  Rows whose right end lies behind the
    watermark when they come are dropped, their results were due already, and counted in the
    observation ``observed`` of the query's progress (see ``late_rows``).
    """
    names = [root, *(f"x{k + 1}" for k in range(legs)), LO, HI]
    out = T.StructType([T.StructField(n, T.LongType()) for n in (*names, "_late")])

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = [tuple(r) for r in state.get[0]] if state.exists else []
        now = state.getCurrentWatermarkMs() // (1000 * tick_seconds)
        behind = 0
        for f in frames:
            came = list(zip(f["leg"].astype(int), f["x"].astype(int), f[LO].astype(int), f[HI].astype(int), strict=True))
            rows += [r for r in came if r[3] >= now]
            behind += sum(r[3] < now for r in came)
        rows = sorted(set(rows), key=lambda r: (r[3], r))
        done: set = set()
        found = []
        for r in rows:
            if r[3] >= now:
                break
            found += [(key[0], *x, 0) for x in _results(rows, legs, r, done)]
            done.add(r)
        rest = [r for r in rows if r not in done]
        if rest:
            state.update((rest,))
            state.setTimeoutTimestamp(max((rest[0][3] + 1) * 1000 * tick_seconds, state.getCurrentWatermarkMs() + 1))
        elif state.exists:
            state.remove()
        if behind:
            found.append((*[None] * len(names), behind))
        yield pd.DataFrame(found, columns=[*names, "_late"], dtype="Int64")

    keyed = stream.withWatermark("at", late).groupBy(root)
    made = keyed.applyInPandasWithState(step, out, STATE, "append", GroupStateTimeout.EventTimeTimeout)
    return made.observe(observed, F.sum("_late").alias("late_rows")).filter("_late = 0").drop("_late")


def run_to_memory(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over what its source holds and return the rows that it emitted."""
    query = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return df.sparkSession.table(name)
