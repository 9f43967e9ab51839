"""Random instances and a brute-force join in plain Python."""

from __future__ import annotations

import random
from itertools import product

from tjoin.model import TemporalRelation
from tjoin.plans.hypergraph import JoinQuery


def random_rows(q: JoinQuery, seed: int, n: int = 14, values: int = 3, ticks: int = 12) -> dict[str, list[tuple]]:
    """Rows (attributes, lo, hi) in normal form: a tuple's intervals are disjoint."""
    rng = random.Random(seed)
    out = {}
    for name, attrs in q.edges:
        spans: dict[tuple, list[tuple[int, int]]] = {}
        for _ in range(n):
            key = tuple(rng.randrange(values) for _ in attrs)
            lo = rng.randrange(ticks)
            hi = lo + rng.choice([0, 0, 1, 2, 3, 5])
            if all(hi < a or b < lo for a, b in spans.get(key, [])):
                spans.setdefault(key, []).append((lo, hi))
        out[name] = [(*k, a, b) for k, s in spans.items() for a, b in s]
    return out


def brute_join(q: JoinQuery, rows: dict[str, list[tuple]], tau: int = 0) -> list[tuple]:
    out = []
    for combo in product(*(rows[n] for n in q.names)):
        known: dict = {}
        ok = True
        for (_, attrs), row in zip(q.edges, combo, strict=True):
            for a, v in zip(attrs, row, strict=False):
                if known.setdefault(a, v) != v:
                    ok = False
                    break
            if not ok:
                break
        if ok:
            lo, hi = max(r[-2] for r in combo), min(r[-1] for r in combo)
            if lo + tau <= hi:
                out.append((*(known[a] for a in q.attributes), lo, hi))
    return sorted(out)


def relations(spark, q: JoinQuery, rows: dict[str, list[tuple]]) -> dict[str, TemporalRelation]:
    out = {}
    for name, attrs in q.edges:
        schema = ", ".join([*(f"{a} long" for a in attrs), "t_lo long", "t_hi long"])
        out[name] = TemporalRelation(spark.createDataFrame(rows[name], schema), attrs)
    return out


def listed(df) -> list[tuple]:
    return sorted(map(tuple, df.collect()))
