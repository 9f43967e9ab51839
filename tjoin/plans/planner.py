"""Which strategy for which query, and the single entry point."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tjoin.functions.ticks import threshold
from tjoin.model import HI, LO, TemporalRelation, validate
from tjoin.operators.attrwise import attrwise_temporal
from tjoin.operators.baselines import brute, match_then_check, pairwise
from tjoin.operators.hierarchical import Rels, acyclic_join, star_join, star_root, tree_join
from tjoin.operators.hybrid import bag_join, core_interval, core_residual
from tjoin.operators.live import meet
from tjoin.operators.sweep import decomp_sweep, line_sweep, naive_sweep, tree_sweep
from tjoin.operators.transforms import absorb, shrink_all, unshrink
from tjoin.plans.hypergraph import JoinQuery, bag_width, cover_number, find_guarded, hard_path, hier_width, is_acyclic, is_hierarchical, is_r_hierarchical, join_tree, reduce_query

STRATEGIES = {
    "star": star_join,
    "tree": tree_join,
    "tree_sweep": tree_sweep,
    "acyclic": acyclic_join,
    "decomp_sweep": decomp_sweep,
    "line_sweep": line_sweep,
    "naive_sweep": naive_sweep,
    "bag_join": bag_join,
    "core_residual": core_residual,
    "core_interval": core_interval,
    "attrwise": attrwise_temporal,
    "pairwise": pairwise,
    "match_then_check": match_then_check,
    "brute": brute,
}


@dataclass(frozen=True)
class Classification:
    acyclic: bool
    hierarchical: bool
    r_hierarchical: bool
    star: bool
    rho: Fraction
    bag_width: Fraction
    hier_width: Fraction
    guarded: tuple[frozenset[str], frozenset[str]] | None


def is_star(q: JoinQuery) -> bool:
    try:
        star_root(q)
    except ValueError:
        return False
    return True


def classify(q: JoinQuery) -> Classification:
    return Classification(is_acyclic(q), is_hierarchical(q), is_r_hierarchical(q), is_star(q), cover_number(q), bag_width(q)[0], hier_width(q)[0], find_guarded(q))


def legs_apart(q: JoinQuery, guarded) -> bool:
    outer, _ = guarded
    touching = [q.set_of(n) & outer for n in q.names if q.set_of(n) & outer]
    return sum(map(len, touching)) == len(frozenset().union(*touching))


def recommend(q: JoinQuery) -> list[str]:
    """Candidates by the query's structure alone, the one expected to be best first."""
    c = classify(q)
    if c.r_hierarchical:
        return (["star"] if c.star else []) + ["tree", "tree_sweep"]
    out = []
    if c.acyclic:
        if c.guarded and legs_apart(q, c.guarded):
            out.append("core_interval")
        out.append("acyclic")
        out.append("decomp_sweep")
        if c.hier_width == 2:
            out.append("bag_join")
    else:
        out.append("bag_join")
        if c.bag_width + 1 <= c.hier_width:
            out.append("decomp_sweep")
    if c.guarded:
        out.append("core_residual")
    return out


def exponent(q: JoinQuery, strategy: str) -> Fraction | None:
    """Power of the input in the worst case, beside the output; None where there is no such bound."""
    c = classify(q)
    if strategy in ("star", "tree", "tree_sweep"):
        return Fraction(1)
    if strategy in ("acyclic", "decomp_sweep"):
        return c.bag_width + 1
    if strategy == "core_interval" and [len(q.attrs_of(n)) for n in q.names] == [2, 2, 2] and len(q.attributes) == 4:
        return Fraction(3, 2)
    if strategy in ("bag_join", "core_residual", "core_interval"):
        return min(c.bag_width + 1, c.hier_width)
    if strategy in ("attrwise", "match_then_check", "brute"):
        return c.rho
    return None


def key_aware(q: JoinQuery, rels: Rels, keys: dict[str, tuple[str, ...]]) -> tuple[JoinQuery, Rels, list[tuple[str, tuple[str, ...]]]]:
    """Use declared unique keys: a relation's other attributes that no other relation has are payload.

    What is left of the relation may then be absorbed, which turns many fact and dimension
    chains into hierarchical queries.  Gives the smaller query, its relations, and what to
    join back afterwards: (relation, key).
    """
    edges, back, kept = [], [], dict(rels)
    for n, attrs in q.edges:
        key = keys.get(n)
        payload = tuple(a for a in attrs if key and a not in key and q.incident(a) == {n})
        if payload:
            attrs = tuple(a for a in attrs if a not in payload)
            back.append((n, tuple(key)))
            kept[n] = type(rels[n])(rels[n].df.select(*attrs, LO, HI), attrs, rels[n].timeless)
        edges.append((n, attrs))
    small = JoinQuery(tuple(edges))
    small, steps = reduce_query(small)
    for name, host in steps:
        kept[host] = absorb(kept[host], kept.pop(name))
    return small, kept, back


def restore_payload(df: DataFrame, q: JoinQuery, rels: Rels, back) -> DataFrame:
    for n, key in back:
        have = set(df.columns)
        r = rels[n].df.select(*[F.col(a).alias(f"_b_{a}") for a in key], *[a for a in q.attrs_of(n) if a not in have]).distinct()
        df = df.join(r, [F.col(a) == F.col(f"_b_{a}") for a in key]).drop(*[f"_b_{a}" for a in key])
    return df.select(*q.attributes, LO, HI)


def estimate_pairs(rels: Rels, q: JoinQuery, tau: int = 0, fraction: float = 0.05) -> dict[str, float]:
    """Rows of input, and of the cheapest first binary step, from a hash sample of join keys.

    The sample keeps whole keys, so matches within it are not lost.
    """
    short = shrink_all(rels, tau)
    out = {"input": 0.0, "first_step": float("inf")}
    for n in q.names:
        out["input"] += short[n].df.count()
    for i, a in enumerate(q.names):
        for b in q.names[:i]:
            on = [x for x in q.attrs_of(a) if x in q.set_of(b)]
            if not on:
                continue
            keep = F.pmod(F.xxhash64(*on), F.lit(1 << 20)) < int(fraction * (1 << 20))
            left = short[a].df.filter(keep).groupBy(*on).agg(F.count("*").alias("_n"))
            right = short[b].df.filter(keep).groupBy(*on).agg(F.count("*").alias("_m"))
            pairs = left.join(right, on).agg(F.sum(F.col("_n") * F.col("_m"))).first()[0] or 0
            out["first_step"] = min(out["first_step"], pairs / fraction)
    return out


def fold_keys(q: JoinQuery, rels: Rels) -> tuple[JoinQuery, Rels]:
    """Join every relation into another whose rows it cannot multiply, until none is left.

    That is so where all that it shares with the rest lies in one other relation and holds a
    declared key of its own.  Nothing is read to find out.
    """
    rels = dict(rels)

    def one(q: JoinQuery) -> tuple[str, str, list[str]] | None:
        for n in q.names:
            shared = q.set_of(n) & frozenset().union(*(q.set_of(m) for m in q.names if m != n))
            if shared and rels[n].one_row_for(shared):
                for m in q.names:
                    if m != n and shared <= q.set_of(m) and (rels[n].timeless or not rels[m].timeless):
                        return n, m, [a for a in q.attrs_of(n) if a in shared]
        return None

    while len(q.names) > 1 and (found := one(q)):
        n, host, on = found
        own = [a for a in q.attrs_of(n) if a not in on]
        h, r = rels[host], rels.pop(n)
        rows = meet(h.df, r.df, on, own, r.timeless)
        attrs = (*h.attrs, *own)
        rels[host] = TemporalRelation(rows.select(*attrs, LO, HI), attrs, h.timeless, h.unique)
        q = JoinQuery(tuple((m, attrs if m == host else a) for m, a in q.edges if m != n))
    return q, rels


def strategy_costs(q: JoinQuery, rels: Rels, tau: int = 0, fraction: float = 0.05) -> dict[str, float]:
    """Rows that each candidate is expected to handle beside the output, from a hash sample of join keys.

    A chain of binary joins reads the input and makes its cheapest first step; the recommended
    strategies read the input and their timelines, about three times the input in all.
    """
    found = estimate_pairs(rels, q, tau, fraction)
    return {recommend(q)[0]: 3 * found["input"], "pairwise": found["input"] + found["first_step"]}


def choose(q: JoinQuery, rels: Rels, tau: int = 0, by: str = "structure") -> str:
    """structure: the first recommendation, and one binary join for two relations.  cost: of that and a chain
    of binary joins, the one with the fewer rows by ``strategy_costs``."""
    if len(q.names) < 3:
        return "pairwise"
    if by == "structure":
        return recommend(q)[0]
    costs = strategy_costs(q, rels, tau)
    return min(costs, key=lambda s: (costs[s], s))


def automatic(q: JoinQuery, rels: Rels, tau: int, by: str, **options) -> DataFrame:
    """Fold what declared keys allow, then join what is left by the strategy chosen for it."""
    short = shrink_all(rels, tau)
    small, kept = fold_keys(q, short)
    if len(small.names) == 1:
        rows = kept[small.names[0]].df
    else:
        strategy = choose(small, kept, 0, by)
        if strategy == "pairwise":
            options = {"order": list(small.names) if len(small.names) < 3 else "best", **options}
        rows = STRATEGIES[strategy](small, kept, 0, **options)
    out = rows.select(*q.attributes, LO, HI)
    return out if all(r.timeless for r in rels.values()) else unshrink(out, tau)


def temporal_join(q: JoinQuery, rels: Rels, tau=0, strategy: str = "auto", unit: str = "days", **options) -> DataFrame:
    """All results of ``q`` that are valid for at least ``tau``: attributes, t_lo, t_hi.

    tau: ticks, or an interval text read in ``unit``.  strategy: a name, "auto" (by the
    query's structure and declared keys) or "cost" (by a sample as well).
    """
    missing = [n for n in q.names if n not in rels]
    if missing:
        raise ValueError(f"no relations {missing}")
    for n in q.names:
        if set(rels[n].attrs) != q.set_of(n):
            raise ValueError(f"{n} has attributes {rels[n].attrs}, the query wants {q.attrs_of(n)}")
    rels = {n: rels[n] for n in q.names}
    validate(rels)
    ticks = threshold(tau, unit)
    if strategy in ("auto", "cost"):
        return automatic(q, rels, ticks, "structure" if strategy == "auto" else "cost", **options)
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy {strategy!r} is none of {sorted(STRATEGIES)}")
    return STRATEGIES[strategy](q, rels, ticks, **options)


def explain(q: JoinQuery) -> str:
    """The query's class, widths, trees and the strategies with their exponents, as text."""
    c = classify(q)
    lines = [f"relations  {', '.join(f'{n}({chr(44).join(a)})' for n, a in q.edges)}"]
    kind = "star" if c.star else "hierarchical" if c.hierarchical else "r-hierarchical" if c.r_hierarchical else "acyclic" if c.acyclic else "cyclic"
    lines.append(f"class      {kind}")
    lines.append(f"widths     cover {c.rho}, bag {c.bag_width}, hierarchical {c.hier_width}")
    if (t := join_tree(q)) is not None:
        lines.append("join tree  " + ", ".join(f"{n}<-{p}" for n, p in t.parent.items() if p))
    else:
        lines.append("bags       " + " | ".join(" ".join(sorted(b)) for b in bag_width(q)[1].bags))
    if c.guarded:
        lines.append(f"core       {' '.join(sorted(c.guarded[1]))}; legs reach {' '.join(sorted(c.guarded[0]))}")
    if not c.r_hierarchical and (path := hard_path(q)):
        lines.append(f"hard path  {' - '.join(path[0])} over {', '.join(path[1])}: no near-linear method is to be expected")
    lines.append("lower      N + K")
    for s in recommend(q):
        e = exponent(q, s)
        lines.append(f"candidate  {s}: " + (f"N^{e} + K" if e and e != 1 else "N log N + K"))
    return "\n".join(lines)
