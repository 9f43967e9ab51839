"""What the strategies are measured against: pairwise joins, match then check, brute force."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tjoin.functions.intervals import durability
from tjoin.model import HI, LO, TemporalRelation
from tjoin.operators.attrwise import attrwise_join, semijoin_program
from tjoin.operators.chains import chain_of, match_chain
from tjoin.operators.hierarchical import NotApplicable, Rels, finish
from tjoin.operators.live import product
from tjoin.operators.overlap import overlap_join
from tjoin.operators.transforms import shrink_all
from tjoin.plans.hypergraph import JoinQuery, components
from tjoin.storage import cut


def connected_orders(q: JoinQuery) -> list[list[str]]:
    """Orders in which every relation shares an attribute with those before it, where the query allows."""
    out = []
    for order in permutations(q.names):
        have, ok = set(q.set_of(order[0])), True
        for n in order[1:]:
            ok = ok and bool(have & q.set_of(n))
            have |= q.set_of(n)
        if ok:
            out.append(list(order))
    return out or [q.names]


def pairwise(q: JoinQuery, rels: Rels, tau: int = 0, order: list[str] | str = "best", kernel: str = "plain", sizes: dict[str, int] | None = None, fraction: float = 0.05) -> DataFrame:
    """A chain of binary temporal joins, each step materialised.

    order="best" searches the connected orders first (see ``best_order``); give the order found before to
    leave the search out.  ``sizes`` gets the rows of each step.
    """
    short = shrink_all(rels, tau)
    if order == "best":
        order = best_order(q, short, fraction)
    have = short[order[0]]
    for step, n in enumerate(order[1:]):
        have = overlap_join(have, short[n], method=kernel)
        if step < len(order) - 2:
            have = TemporalRelation(cut(have.df, "step"), have.attrs, have.timeless)
            if sizes is not None:
                sizes[n] = have.df.count()
    return finish(q, have.df, rels, tau)


def best_order(q: JoinQuery, rels: Rels, fraction: float = 1.0) -> list[str]:
    """The connected order with the smallest sum of intermediate sizes.

    A set's join is counted once, without keeping it.  Below a fraction of 1 the inputs are cut
    beforehand to a hash fraction of the values of the attribute that most relations share, so whole
    keys are kept; relations without it stay whole.
    """
    shared = max(q.attributes, key=lambda a: (len(q.incident(a)), a))
    scale = {n: 1.0 for n in q.names}
    if fraction < 1 and len(q.incident(shared)) > 1:
        keep = F.pmod(F.xxhash64(F.col(shared)), F.lit(1 << 20)) < int(fraction * (1 << 20))
        rels = {n: r.with_df(r.df.filter(keep)) if shared in r.attrs else r for n, r in rels.items()}
        scale = {n: fraction if shared in rels[n].attrs else 1.0 for n in q.names}
    known: dict[frozenset[str], float] = {}

    def size(names: list[str]) -> float:
        key = frozenset(names)
        if key not in known:
            have = rels[names[0]]
            for n in names[1:]:
                have = overlap_join(have, rels[n])
            known[key] = have.df.count() / min(scale[n] for n in names)
        return known[key]

    best, least = None, None
    for order in connected_orders(q):
        if order[0] > order[1] and len(order) > 1:  # the first two may be swapped
            continue
        total = 0.0
        for k in range(2, len(order)):
            total += size(order[:k])
            if least is not None and total >= least:
                break
        else:
            if least is None or total < least:
                best, least = order, total
    return best or q.names


def _matched(q: JoinQuery, frames: dict[str, DataFrame], names: list[str]) -> tuple[DataFrame, set[str]]:
    """The named relations joined without time; the bounds of a match are carried along untested.

    The first relation is dealt to all tasks before rows multiply, as its few bytes would make one task else.
    """
    out, have, todo = frames[names[0]], set(q.attrs_of(names[0])), list(names[1:])
    parts = int(out.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    while todo:
        n = next((m for m in todo if q.set_of(m) & have), todo[0])
        on = [a for a in q.attrs_of(n) if a in have]
        if len(todo) == len(names) - 1:
            out = out.repartition(parts, *on) if on else out.repartition(parts)
        right = frames[n].withColumnsRenamed({LO: "_r_lo", HI: "_r_hi"})
        out = out.join(right, on) if on else product(out, right)
        have |= q.set_of(n)
        out = out.withColumns({LO: F.greatest(LO, "_r_lo"), HI: F.least(HI, "_r_hi")}).drop("_r_lo", "_r_hi")
        todo.remove(n)
    return out, have


def _halves(q: JoinQuery) -> tuple[list[str], list[str]] | None:
    """Two parts of a ring of relations that meet at two or more attributes; none where relations close no ring."""
    k = -(-len(q.names) // 2)
    parts = q.names[:k], q.names[k:]
    sets = [set().union(*map(q.set_of, p)) for p in parts]
    whole = len(q.names) >= 4 and all(len(components(q.sub(p))) == 1 for p in parts)
    return parts if whole and len(sets[0] & sets[1]) > 1 else None


def match_then_check(q: JoinQuery, rels: Rels, tau: int = 0, matcher: str = "sql") -> DataFrame:
    """The whole join without time, and only then the test of the intervals.

    Every match is made and tested; none is written.  The test needs all relations' bounds at once, so the
    optimiser cannot move it below the last join.  A ring is matched from two halves, which makes fewer walks
    that do not close.  A chain of four and more relations over whole numbers is matched within blocks of its first
    values, as partial matches are far more bytes than the relations.
    """
    frames = {n: rels[n].df.select(*q.attrs_of(n), LO, HI) for n in q.names}
    timed = [n for n in q.names if not rels[n].timeless]
    if timed:  # always valid: the bounds of the others are the match's
        for n in q.names:
            if n not in timed:
                frames[n] = frames[n].withColumns({c: F.lit(None).cast("long") for c in (LO, HI)})
    if matcher == "sql":
        parts = _halves(q)
        chain = chain_of(q, frames) if len(q.names) >= 4 and len(timed) == len(q.names) else None
        if chain:
            names, attrs = chain
            out = match_chain([frames[n].select(a, b, LO, HI) for n, a, b in zip(names, attrs, attrs[1:], strict=False)], attrs, tau)
        elif parts:
            (out, a), (right, b) = (_matched(q, frames, p) for p in parts)
            right = right.withColumnsRenamed({LO: "_r_lo", HI: "_r_hi"})
            out = out.join(right, sorted(a & b)).withColumns({LO: F.greatest(LO, "_r_lo"), HI: F.least(HI, "_r_hi")})
        else:
            out, _ = _matched(q, frames, q.names)
    elif matcher in ("attrwise", "semijoin"):
        plain = {n: rels[n].df.select(*q.attrs_of(n)).distinct() for n in q.names}
        out = attrwise_join(q, plain) if matcher == "attrwise" else semijoin_program(q, plain)
        out = out.withColumns({c: F.lit(None).cast("long") for c in (LO, HI)})
        for n in q.names:
            right = frames[n].withColumnsRenamed({LO: "_r_lo", HI: "_r_hi"})
            out = out.join(right, list(q.attrs_of(n))).withColumns({LO: F.greatest(LO, "_r_lo"), HI: F.least(HI, "_r_hi")}).drop("_r_lo", "_r_hi")
    else:
        raise ValueError(f"matcher={matcher!r}")
    return out.select(*q.attributes, LO, HI).filter(F.col(LO) + F.lit(tau) <= F.col(HI))


def durable_after(q: JoinQuery, rels: Rels, tau: int, strategy) -> DataFrame:
    """The full temporal join first, short results dropped after."""
    return strategy(q, rels, 0).filter(durability(LO, HI) >= tau)


def brute_sql(q: JoinQuery, views: dict[str, str], tau: int = 0, columns: str | None = None) -> str:
    """The definition as SQL over views with the relations' columns; runs in Spark and elsewhere."""
    alias = {n: f"q{i}" for i, n in enumerate(q.names)}
    first: dict[str, str] = {}
    where = []
    for n in q.names:
        for a in q.attrs_of(n):
            if a in first:
                where.append(f"{first[a]} = {alias[n]}.{a}")
            else:
                first[a] = f"{alias[n]}.{a}"
    los, his = ([f"{alias[n]}.{c}" for n in q.names] for c in (LO, HI))
    lo, hi = (f"greatest({', '.join(los)})", f"least({', '.join(his)})") if len(los) > 1 else (los[0], his[0])
    where.append(f"{lo} + {tau} <= {hi}")
    # intervals on a line have a common part of that length iff every two have: said pair by pair as well, an
    # engine can test early
    where += [f"{alias[a]}.{LO} + {tau} <= {alias[b]}.{HI}" for a in q.names for b in q.names if a != b]
    chosen = columns or ", ".join([*(f"{first[a]} AS {a}" for a in q.attributes), f"{lo} AS {LO}", f"{hi} AS {HI}"])
    return f"SELECT {chosen} FROM {', '.join(f'{views[n]} AS {alias[n]}' for n in q.names)} WHERE {' AND '.join(where)}"


def brute(q: JoinQuery, rels: Rels, tau: int = 0) -> DataFrame:
    views = {}
    for n in q.names:
        views[n] = f"brute_{n}"
        rels[n].df.createOrReplaceTempView(views[n])
    return next(iter(rels.values())).df.sparkSession.sql(brute_sql(q, views, tau))


__all__ = ["NotApplicable", "best_order", "brute", "brute_sql", "connected_orders", "durable_after", "match_then_check", "pairwise"]
