"""Joins one attribute at a time, and semijoin programs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tjoin.functions.intervals import all_of
from tjoin.model import TemporalRelation, timeless
from tjoin.operators.chains import chain_of, count_walks
from tjoin.operators.hierarchical import NotApplicable, Rels, finish
from tjoin.operators.live import meet, product
from tjoin.operators.transforms import project_timeless, shrink_all
from tjoin.plans.hypergraph import JoinQuery, join_tree
from tjoin.storage import cut


def _piece(rel: TemporalRelation, bound: set[str], attr: str) -> TemporalRelation:
    """What a relation says about the next attribute: all of it once its attributes are bound."""
    known = [a for a in rel.attrs if a in bound or a == attr]
    return rel if len(known) == len(rel.attrs) else project_timeless(rel, known)


def _extend(rows: DataFrame, bound: list[str], attr: str, pieces: list[TemporalRelation]) -> DataFrame:
    """Bind ``attr``: per row, the piece with the fewest values proposes, the others verify."""
    keys = [[a for a in p.attrs if a != attr] for p in pieces]
    if len(pieces) == 1:
        return meet(rows, pieces[0].df, keys[0], [attr], pieces[0].timeless)
    proposing = [i for i, k in enumerate(keys) if k] or [0]
    if len(proposing) > 1:
        for i in proposing:
            degree = pieces[i].df.groupBy(*[F.col(a).alias(f"_d{i}_{a}") for a in keys[i]]).agg(F.count("*").alias(f"_n{i}"))
            rows = rows.join(degree, all_of([F.col(a) == F.col(f"_d{i}_{a}") for a in keys[i]])).drop(*[f"_d{i}_{a}" for a in keys[i]])
        least = F.least(*[F.col(f"_n{i}") for i in proposing])
        chosen = F.lit(None).cast("int")
        for i in reversed(proposing):
            chosen = F.when(F.col(f"_n{i}") == least, F.lit(i)).otherwise(chosen)
        rows = cut(rows.withColumn("_by", chosen).drop(*[f"_n{i}" for i in proposing]), "degree")
    out = []
    for i in proposing:
        part = rows.filter(F.col("_by") == i).drop("_by") if len(proposing) > 1 else rows
        part = meet(part, pieces[i].df, keys[i], [attr], pieces[i].timeless)
        for j, p in enumerate(pieces):
            if j != i:
                if p.timeless:
                    r = p.df.select(*[F.col(a).alias(f"_r_{a}") for a in p.attrs])
                    part = part.join(r, all_of([F.col(a) == F.col(f"_r_{a}") for a in p.attrs]), "left_semi")
                else:
                    part = meet(part, p.df, list(p.attrs), [])
        out.append(part)
    return reduce(DataFrame.unionByName, out)


def attrwise_rows(q: JoinQuery, rels: Rels, order: list[str] | None = None) -> DataFrame:
    """Results with running intersections; a prefix whose interval is empty goes at once."""
    start = next((n for n in q.names if order and set(q.attrs_of(n)) <= set(order[: len(q.attrs_of(n))])), None) or q.names[0]
    rows, bound, used = rels[start].df, list(q.attrs_of(start)), {start}
    for n in q.names:
        if n not in used and q.set_of(n) <= set(bound):
            rows = meet(rows, rels[n].df, list(q.attrs_of(n)), [], rels[n].timeless) if not rels[n].timeless else _semi(rows, rels[n])
            used.add(n)
    while len(bound) < len(q.attributes):
        free = [a for a in (order or q.attributes) if a not in bound]
        touching = {a: [n for n in q.names if a in q.set_of(n) and n not in used and (q.set_of(n) & set(bound) or q.set_of(n) == {a})] for a in free}
        attr = free[0] if order else max(free, key=lambda a: (len(touching[a]), -free.index(a)))
        names = touching[attr]
        if not names:  # another component
            n = next(n for n in q.names if attr in q.set_of(n))
            rows = meet(rows, rels[n].df, [], list(q.attrs_of(n)), rels[n].timeless)
            bound += q.attrs_of(n)
            used.add(n)
            continue
        rows = _extend(rows, bound, attr, [_piece(rels[n], set(bound), attr) for n in names])
        bound.append(attr)
        used |= {n for n in names if q.set_of(n) <= set(bound)}
    return rows


def _semi(rows: DataFrame, rel: TemporalRelation) -> DataFrame:
    r = rel.df.select(*[F.col(a).alias(f"_r_{a}") for a in rel.attrs])
    return rows.join(r, all_of([F.col(a) == F.col(f"_r_{a}") for a in rel.attrs]), "left_semi")


def attrwise_temporal(q: JoinQuery, rels: Rels, tau: int = 0, order: list[str] | None = None) -> DataFrame:
    """The temporal join, one attribute at a time; any query."""
    return finish(q, attrwise_rows(q, shrink_all(rels, tau), order), rels, tau)


def attrwise_join(q: JoinQuery, frames: dict[str, DataFrame], order: list[str] | None = None) -> DataFrame:
    """The natural join without time."""
    rels = {n: timeless(frames[n], q.attrs_of(n)) for n in q.names}
    return attrwise_rows(q, rels, order).select(*q.attributes)


def semijoin_program(q: JoinQuery, frames: dict[str, DataFrame], root: str | None = None, counted: tuple[str, ...] | None = None) -> DataFrame:
    """The natural join of an acyclic query: semijoins up, semijoins down, then joins in tree order.

    ``counted`` names attributes by which results are counted as ``n``: after a join, rows that agree in these
    and in what later joins need are added up, so results are not listed.  Along a chain of whole numbers that is
    counted by its ends, this is done within blocks of first values, and no sum is shuffled.
    """
    tree = join_tree(q)
    if tree is None:
        raise NotApplicable("the query is cyclic")
    tree = tree.rerooted(root or tree.order[0])
    rows = {n: frames[n].select(*q.attrs_of(n)).distinct() for n in q.names}

    def keep(n: str, other: str) -> None:
        on = [a for a in q.attrs_of(n) if a in q.set_of(other)]
        if on:
            r = rows[other].select(*[F.col(a).alias(f"_r_{a}") for a in on])
            rows[n] = rows[n].join(r, all_of([F.col(a) == F.col(f"_r_{a}") for a in on]), "left_semi")

    for n in reversed(tree.order):
        if tree.parent[n]:
            keep(tree.parent[n], n)
    rows = {n: cut(r, "reduced") for n, r in rows.items()}
    for n in tree.order:
        if tree.parent[n]:
            keep(n, tree.parent[n])
    chain = chain_of(q, rows) if counted is not None and len(q.names) > 1 else None
    if chain and set(counted) == {chain[1][0], chain[1][-1]}:
        names, attrs = chain
        return count_walks([rows[n].select(a, b) for n, a, b in zip(names, attrs, attrs[1:], strict=False)], attrs[0], attrs[-1]).select(*counted, "n")
    out, have = rows[tree.order[0]], set(q.attrs_of(tree.order[0]))
    if counted is not None:
        out = out.withColumn("n", F.lit(1).cast("long"))
    # few bytes would make one task; dealt by what is counted, sums need no shuffle where the others are broadcast
    by = [a for a in counted or () if a in have]
    out = out.repartition(int(out.sparkSession.conf.get("spark.sql.shuffle.partitions")), *by)
    for i, n in enumerate(tree.order[1:], 2):
        on = [a for a in q.attrs_of(n) if a in have]
        out = out.join(rows[n], on) if on else product(out, rows[n])
        have |= q.set_of(n)
        if counted is not None:
            need = set(counted).union(*map(q.set_of, tree.order[i:]))
            have &= need
            out = out.groupBy(*[a for a in q.attributes if a in have]).agg(F.sum("n").alias("n"))
    if counted is not None:
        return out.groupBy(*counted).agg(F.sum("n").alias("n"))
    return out.select(*q.attributes)
