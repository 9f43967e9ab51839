"""What the experiments measure: time, sizes, throughput, spill and shuffle."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from tjoin.operators.baselines import overlap_join
from tjoin.operators.hierarchical import Rels, finish
from tjoin.operators.transforms import shrink_all
from tjoin.plans.hypergraph import JoinQuery
from tjoin.sources.readers import noop
from tjoin.storage import cut


def input_size(rels: Rels) -> int:
    """Rows over all relations, copies counted each."""
    return sum(r.df.count() for r in rels.values())


def timed(build: Callable[[], DataFrame], repeats: int = 3, warm: bool = True) -> dict[str, float]:
    """Seconds end to end, the plan's eager cuts included, and rows; the median of the repeats."""
    if warm:
        noop(build())
    seconds, rows = [], 0
    for _ in range(repeats):
        seen = Observation()
        began = time.perf_counter()
        noop(build().observe(seen, F.count(F.lit(1)).alias("n")))
        seconds.append(time.perf_counter() - began)
        rows = seen.get["n"]
    s = median(seconds)
    return {"seconds": s, "rows": rows, "throughput": rows / s if s else 0.0}


def step_sizes(q: JoinQuery, rels: Rels, order: list[str], tau: int = 0) -> list[tuple[str, int]]:
    """Rows after each step of a chain of binary joins."""
    short = shrink_all(rels, tau)
    have, out = short[order[0]], []
    for n in order[1:]:
        joined = overlap_join(have, short[n])
        have = type(joined)(cut(joined.df, "step"), joined.attrs, joined.timeless)
        out.append((n, have.df.count()))
    return out


def dangling(q: JoinQuery, rels: Rels, order: list[str], tau: int = 0) -> dict[str, float]:
    """Share of the first step's rows that are in no result."""
    short = shrink_all(rels, tau)
    first = overlap_join(short[order[0]], short[order[1]])
    rows = cut(first.df.select(*first.attrs).distinct(), "step")
    have = first
    for n in order[2:]:
        have = overlap_join(have, short[n])
    used = finish(q, have.df, rels, tau).select(*first.attrs).distinct()
    total, live = rows.count(), rows.join(used, list(first.attrs), "left_semi").count()
    return {"rows": total, "live": live, "dangling": 1 - live / total if total else 0.0}


def key_statistics(df: DataFrame, keys) -> DataFrame:
    """One row: rows, distinct keys (about), the most rows of a key, quartiles of lengths."""
    per = df.groupBy(*keys).agg(F.count("*").alias("n"))
    a = df.agg(F.count("*").alias("rows"), F.approx_count_distinct(F.struct(*keys)).alias("keys"), F.percentile_approx(F.col("t_hi") - F.col("t_lo"), [0.25, 0.5, 0.75]).alias("lengths"))
    return a.crossJoin(per.agg(F.max("n").alias("most")))


def slab_histogram(df: DataFrame, width: int) -> DataFrame:
    """Rows that touch each slab of time."""
    from tjoin.functions.intervals import slabs

    return df.select(F.explode(slabs("t_lo", "t_hi", width)).alias("slab")).groupBy("slab").count()


def _stages(spark: SparkSession) -> list:
    store = spark.sparkContext._jsc.sc().statusStore()
    gateway, jvm = spark.sparkContext._gateway, spark.sparkContext._jvm
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    found = store.stageList(None, False, False, gateway.new_array(jvm.double, 0), None)
    return [found.apply(i) for i in range(found.size())]


def next_stage(spark: SparkSession) -> int:
    """The number that the next stage of the session gets at least."""
    return max((s.stageId() for s in _stages(spark)), default=-1) + 1


def stage_totals(spark: SparkSession, since: int = 0) -> dict[str, float]:
    """Shuffle, spill and the peak execution memory of the stage that has most (its tasks' peaks added), over the stages run from ``since`` on."""
    out = {"shuffle_write": 0.0, "shuffle_read": 0.0, "spill": 0.0, "peak_memory": 0.0, "stages": 0.0}
    for s in _stages(spark):
        if s.stageId() < since:
            continue
        out["stages"] += 1
        out["shuffle_write"] += s.shuffleWriteBytes()
        out["shuffle_read"] += s.shuffleReadBytes()
        out["spill"] += s.diskBytesSpilled()
        out["peak_memory"] = max(out["peak_memory"], s.peakExecutionMemory())
    return out


def order_free_hash(df: DataFrame) -> DataFrame:
    """One row: the number of rows and a digest that does not depend on their order."""
    return df.agg(F.count("*").alias("n"), F.sum(F.xxhash64(*sorted(df.columns)).cast("decimal(38,0)")).cast("string").alias("digest"))
