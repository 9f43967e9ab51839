"""Headline queries against the chain of binary joins: one JSON line.

BENCH_SF_DIR: tables (default sf0.1); BENCH_CPUS: cores; BENCH_ONLY: comma-separated names;
BENCH_RUNS: timed runs after one warm run (default 2).
Each query's seconds are the median of its warm runs, with the peak execution memory of its largest stage
(summed over tasks) and the shuffle of its last run.  ``ratio_to_pairwise`` and ``memory_to_pairwise`` compare with the
baseline of the same workload and threshold, whose join order was searched beforehand.
``results_per_second`` grows the inputs of a star and a line, with the baseline beside.
"""

from __future__ import annotations

import json
import os
import sys
import time
from statistics import median

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "2"))

#: Queries by workload and threshold; the last of each is the baseline.
HEADLINE = {
    ("tpc3", 90): ("auto", "core_interval", "pairwise"),
    ("tpc5", 90): ("auto", "pairwise"),
    ("tpc9_full", 90): ("auto", "tree", "pairwise"),
    ("tpc9_part", 180): ("auto", "core_interval", "acyclic", "pairwise"),
    ("tpc10_part", 180): ("auto", "core_interval", "pairwise"),
    ("handoff_line3", 2880): ("auto", "pairwise"),
    ("handoff_star3", 2880): ("star", "pairwise"),
    ("handoff_cycle3", 600): ("bag_join", "match_then_check", "pairwise"),
    ("purchase_cycle4", 1440): ("bag_join", "match_then_check", "pairwise"),
    ("synthetic_line4", 100): ("core_interval", "pairwise"),
    ("synthetic_star4", 20): ("star", "pairwise"),
    ("synthetic_cycle4", 20): ("bag_join", "pairwise"),
}
ALONE = ["holding_star3__star__180", "star_count_closed_form"]
#: Scalability: hash fractions of the star's and the line's relation.
FRACTIONS = (1 / 16, 1 / 4, 1.0)


def measured(spark, build) -> dict[str, float]:
    """Median seconds over warm runs, the plan's eager cuts included; memory and shuffle of the last run."""
    from tjoin import metrics
    from tjoin.sources.readers import noop
    from tjoin.storage import free_cuts

    noop(build())
    seconds = []
    for _ in range(RUNS):
        free_cuts()
        since = metrics.next_stage(spark)
        began = time.perf_counter()
        noop(build())
        seconds.append(time.perf_counter() - began)
    used = metrics.stage_totals(spark, since)
    free_cuts()
    return {"sec": round(median(seconds), 3), "peak_mb": round(used["peak_memory"] / 1e6, 2), "shuffle_mb": round(used["shuffle_write"] / 1e6, 2), "spill_mb": round(used["spill"] / 1e6, 2)}


def scalability(spark) -> dict[str, float]:
    """Results per second of a star (tau 170 days) and a line (tau 11 minutes) over growing inputs, and of the baseline."""
    from pyspark.sql import functions as F

    from tjoin import metrics
    from tjoin.operators.baselines import pairwise
    from tjoin.plans.hypergraph import line, star
    from tjoin.plans.planner import temporal_join
    from tjoin.sources import fixtures
    from tjoin.storage import cut, free_cuts

    out = {}
    s3, l3 = star(3), line(3)
    h, e = fixtures.holding_v(spark, SF_DIR), fixtures.handoff_v(spark, SF_DIR)
    holding, edges = cut(h.df, "holding"), cut(e.df, "edges")
    for f in FRACTIONS:
        kept = lambda c, f=f: F.pmod(F.xxhash64(c), F.lit(1 << 16)) < int(f * (1 << 16))
        # whole parts of the star; of the line, users whose hand-offs are kept at both ends
        part = h.with_df(holding.filter(kept("part")))
        some = e.with_df(edges.filter(kept("src") & kept("dst")))
        for label, q, rel, tau, best in (("star", s3, part, 170, "star"), ("line", l3, some, 11, "core_interval")):
            for strategy in (best, "pairwise"):
                rels = {n: rel.rename(q.attrs_of(n)) for n in q.names}
                if strategy == "pairwise":
                    build = lambda q=q, rels=rels, tau=tau: pairwise(q, rels, tau, order=list(q.names))
                else:
                    build = lambda q=q, rels=rels, tau=tau, s=strategy: temporal_join(q, rels, tau, s)
                got = metrics.timed(build, repeats=1, warm=f == FRACTIONS[0])
                out[f"{label}_{f:g}_{strategy}"] = round(got["throughput"], 1)
    free_cuts()
    return out


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(2 * int(CPUS)))
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from tjoin import workloads

    only = [n for n in os.environ.get("BENCH_ONLY", "").split(",") if n]
    names = only or [f"{w}__{s}__{tau}" for (w, tau), strategies in HEADLINE.items() for s in strategies] + ALONE
    found = {}
    for name in names:
        found[name] = measured(spark, lambda name=name: workloads.QUERIES[name](spark, SF_DIR))
        print(f"{name}: {found[name]}", file=sys.stderr, flush=True)
    ratios, memory = {}, {}
    for name in found:
        parts = name.split("__")
        base = "__".join([parts[0], "pairwise", *parts[2:]])
        if base in found and base != name:
            ratios[name] = round(found[name]["sec"] / found[base]["sec"], 3)
            memory[name] = round(found[name]["peak_mb"] / max(found[base]["peak_mb"], 0.01), 3)
    seconds = {n: f["sec"] for n, f in found.items()}
    line = {"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rsplit("sf", 1)[-1], "ratio_to_pairwise": ratios, "memory_to_pairwise": memory}
    line |= {k: {n: f[k] for n, f in found.items()} for k in ("peak_mb", "shuffle_mb")}
    if not only:
        line["results_per_second"] = scalability(spark)
    print(json.dumps(line))


if __name__ == "__main__":
    main()
