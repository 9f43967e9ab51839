"""Stars, hierarchical and acyclic queries on live segments."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tjoin.functions.intervals import all_of
from tjoin.model import HI, LO, TemporalRelation
from tjoin.operators.live import Node, enumerate_results, meeting_node, relation_node
from tjoin.operators.transforms import absorb, shrink_all, unshrink
from tjoin.plans.hypergraph import JoinQuery, TreeNode, attribute_tree, components, is_hierarchical, join_tree, reduce_query
from tjoin.storage import cut

Rels = dict[str, TemporalRelation]


class NotApplicable(ValueError):
    """The strategy does not cover the query's class."""


def finish(q: JoinQuery, rows: DataFrame, rels: Rels, tau: int) -> DataFrame:
    """Attributes in the query's order, the result's own interval."""
    out = rows.select(*q.attributes, LO, HI)
    return out if all(r.timeless for r in rels.values()) else unshrink(out, tau)


def absorb_all(q: JoinQuery, rels: Rels) -> tuple[JoinQuery, Rels]:
    """The reduced query and its relations, contained relations joined into their hosts."""
    small, steps = reduce_query(q)
    rels = dict(rels)
    for name, host in steps:
        rels[host] = absorb(rels[host], rels.pop(name))
    return small, rels


# -- stars: one sorted pass finds what is alive ------------------------------------------------


def star_root(q: JoinQuery) -> tuple[str, ...]:
    """The shared attributes of a star, all shared by all relations."""
    shared = [a for a in q.attributes if len(q.incident(a)) > 1]
    if len(q.names) < 2 or not shared or any(len(q.incident(a)) != len(q.names) for a in shared):
        raise NotApplicable("not a star: shared attributes must be in every relation")
    return tuple(shared)


def star_events(q: JoinQuery, rels: Rels, root: tuple[str, ...]) -> DataFrame:
    """(root, _t, _a{k} active then, _c{k} closing then) for every instant at which an interval opens or closes.

    Openings and closings are counted per root and instant first, so the sorted pass is over
    distinct instants and a root with many rows stays small.
    """
    parts = []
    for k, n in enumerate(q.names):
        e = rels[n].df.select(*root, F.explode(F.array(F.struct(F.col(LO).alias("_t"), F.lit(1).alias("_o"), F.lit(0).alias("_c")), F.struct(F.col(HI).alias("_t"), F.lit(0).alias("_o"), F.lit(1).alias("_c")))).alias("_e"))
        parts.append(e.select(*root, "_e._t", *[F.col("_e._o").alias(f"_o{k}") if i == k else F.lit(0).alias(f"_o{i}") for i in range(len(q.names))], *[F.col("_e._c").alias(f"_c{k}") if i == k else F.lit(0).alias(f"_c{i}") for i in range(len(q.names))]))
    legs = range(len(q.names))
    sums = reduce(DataFrame.unionByName, parts).groupBy(*root, "_t").agg(*[F.sum(f"_o{k}").alias(f"_o{k}") for k in legs], *[F.sum(f"_c{k}").alias(f"_c{k}") for k in legs])
    w = Window.partitionBy(*root).orderBy("_t").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    active = [(F.sum(F.col(f"_o{k}") - F.col(f"_c{k}")).over(w) + F.col(f"_c{k}")).alias(f"_a{k}") for k in legs]
    return sums.select(*root, "_t", *active, *[f"_c{k}" for k in legs])


def star_join(q: JoinQuery, rels: Rels, tau: int = 0, ascending: bool = False) -> DataFrame:
    """A row is alive iff some instant of it has every leg open.

    For each row the last such instant up to its end is found in one sorted pass; a set of rows
    can be completed iff their starts are no later than all their last full instants, a
    plain condition on the joins.  ``ascending`` keeps results whose legs' first own attributes
    rise from leg to leg (sets of members instead of all their orders), at every join.
    """
    root = star_root(q)
    if any(r.timeless for r in rels.values()):
        if ascending:
            raise NotApplicable("ascending legs need intervals")
        return tree_join(q, rels, tau)
    short = shrink_all(rels, tau)
    # the legs are read by the sorted pass and by the joins; copies of one relation are written once
    legs: dict[str, DataFrame] = {}
    written: list[tuple[DataFrame, DataFrame]] = []
    for n, r in short.items():
        plain = r.df.toDF(*(f"_{i}" for i in range(len(r.df.columns))))
        same = next((w for p, w in written if p.dtypes == plain.dtypes and p.sameSemantics(plain)), None)
        if same is None:
            same = cut(plain, "leg")
            written.append((plain, same))
        legs[n] = same.toDF(*r.df.columns)
    events = star_events(q, {n: TemporalRelation(d, short[n].attrs) for n, d in legs.items()}, root)
    full = all_of([F.col(f"_a{k}") > 0 for k in range(len(q.names))])
    w = Window.partitionBy(*root).orderBy("_t").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    closing = reduce(lambda a, b: a + b, [F.col(f"_c{k}") for k in range(len(q.names))]) > 0
    last = cut(events.withColumn("_last", F.max(F.when(full & closing, F.col("_t"))).over(w)).filter(closing & F.col("_last").isNotNull()).select(*root, "_t", "_last"), "full")
    rows, have = None, []
    for n in q.names:
        own = [a for a in q.attrs_of(n) if a not in root]
        lasts = last.select(*[F.col(a).alias(f"_k_{a}") for a in root], "_t", "_last")
        leg = legs[n].join(lasts, all_of([F.col(a) == F.col(f"_k_{a}") for a in root] + [F.col(HI) == F.col("_t"), F.col("_last") >= F.col(LO)]))
        if rows is None:
            rows = leg.select(*root, *own, LO, HI, "_last")
        else:
            r = leg.select(*[F.col(a).alias(f"_r_{a}") for a in root], *own, F.col(LO).alias("_r_lo"), F.col(HI).alias("_r_hi"), F.col("_last").alias("_r_last"))
            same = [F.col(a) == F.col(f"_r_{a}") for a in root]
            rising = [F.col(before) < F.col(own[0])] if ascending else []
            rows = rows.join(r, all_of([*same, F.greatest(LO, "_r_lo") <= F.least("_last", "_r_last"), *rising]))
            rows = rows.select(*root, *have, *own, F.greatest(LO, "_r_lo").alias("_lo"), F.least(HI, "_r_hi").alias("_hi"), F.least("_last", "_r_last").alias("_l"))
            rows = rows.withColumnsRenamed({"_lo": LO, "_hi": HI, "_l": "_last"})
        have += own
        before = own[0] if own else None
    return finish(q, rows, rels, tau)


def tree_count(q: JoinQuery, rels: Rels, tau: int = 0) -> DataFrame:
    """One row, the number of results, of a query that is hierarchical once contained relations are absorbed.

    Nothing is listed.  Every combination of rows below a node of the attribute tree opens and closes
    once.  At an instant, those that open at a value are the product of its children's active numbers
    less the product of those that were there before and stay; a node's changes are grouped and go up
    a level, with one sorted pass over distinct instants each.  Other queries are listed and counted.
    """
    small, kept = absorb_all(q, shrink_all(rels, tau))
    if not is_hierarchical(small):
        raise NotApplicable("the query is not hierarchical, even after absorbing contained relations")
    if len(small.names) == 1:
        return kept[small.names[0]].df.agg(F.count("*").alias("n_results"))
    if any(r.timeless for r in kept.values()):
        return tree_join(q, rels, tau).agg(F.count("*").alias("n_results"))
    product = lambda cs: reduce(lambda a, b: a * b, cs)

    def changes(node: TreeNode) -> DataFrame:
        """(attrs, _t, _opens, _closes): combinations below each value that are there from then on, or no longer."""
        if node.relation is not None:
            one = lambda t, o, c: F.struct(t.alias("_t"), F.lit(o).cast("long").alias("_opens"), F.lit(c).cast("long").alias("_closes"))
            rel = kept[node.relation]
            ends = rel.df.select(*rel.attrs, F.explode(F.array(one(F.col(LO), 1, 0), one(F.col(HI) + 1, 0, 1))).alias("_e"))
            return ends.select(*rel.attrs, "_e.*")
        kids = range(len(node.children))
        parts = []
        for k, child in enumerate(node.children):
            mine = [F.col(c) if i == k else F.lit(0).cast("long") for i in kids for c in ("_opens", "_closes")]
            names = [f"{c}{i}" for i in kids for c in ("_opens", "_closes")]
            parts.append(changes(child).select(*node.attrs, "_t", *[m.alias(n) for m, n in zip(mine, names, strict=True)]))
        sums = reduce(DataFrame.unionByName, parts).groupBy(*node.attrs, "_t").agg(*[F.sum(n).alias(n) for n in names])
        w = (Window.partitionBy(*node.attrs) if node.attrs else Window.partitionBy(F.lit(0))).orderBy("_t").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        run = sums.select(*node.attrs, "_t", *names, *[F.sum(F.col(f"_opens{i}") - F.col(f"_closes{i}")).over(w).alias(f"_now{i}") for i in kids])
        now = product([F.col(f"_now{i}") for i in kids])
        stay = product([F.col(f"_now{i}") - F.col(f"_opens{i}") for i in kids])
        before = product([F.col(f"_now{i}") - F.col(f"_opens{i}") + F.col(f"_closes{i}") for i in kids])
        out = run.select(*node.attrs, "_t", (now - stay).alias("_opens"), (before - stay).alias("_closes"))
        return out.filter((F.col("_opens") > 0) | (F.col("_closes") > 0))

    return changes(attribute_tree(small)).agg(F.coalesce(F.sum("_opens"), F.lit(0)).cast("long").alias("n_results"))


# -- hierarchical queries ----------------------------------------------------------------------


def node_timelines(q: JoinQuery, rels: Rels) -> Node:
    """The attribute tree with every node's live times, bottom-up."""
    if not is_hierarchical(q):
        raise NotApplicable("the query is not hierarchical")

    def build(t: TreeNode) -> Node:
        if t.relation is not None:
            return Node(rels[t.relation].attrs, rels[t.relation].df, [], rels[t.relation].timeless)
        children = [build(c) for c in t.children]
        return meeting_node(t.attrs, children)

    return build(attribute_tree(q))


def tree_join(q: JoinQuery, rels: Rels, tau: int = 0) -> DataFrame:
    """Any query that is hierarchical once contained relations are absorbed."""
    short = shrink_all(rels, tau)
    small, kept = absorb_all(q, short)
    if not is_hierarchical(small):
        raise NotApplicable("the query is not hierarchical, even after absorbing contained relations")
    if len(small.names) == 1:
        return finish(q, kept[small.names[0]].df, rels, tau)
    kept = {n: r.with_df(cut(r.df, "leaf")) for n, r in kept.items()}
    return finish(q, enumerate_results(node_timelines(small, kept)), rels, tau)


def participating(q: JoinQuery, rels: Rels, name: str, tau: int = 0) -> DataFrame:
    """Tuples of one relation that are in some result."""
    tree = join_tree(q)
    if tree is None:
        raise NotApplicable("the query is cyclic")
    node = acyclic_nodes(q, shrink_all(rels, tau), name)
    return node.rows.select(*q.attrs_of(name)).distinct()


# -- acyclic queries ---------------------------------------------------------------------------


def acyclic_nodes(q: JoinQuery, rels: Rels, root: str | None = None, joined: bool = False) -> Node:
    """Live segments of every relation over a join tree, bottom-up from the leaves.

    ``joined``: the root's rows are only joined onwards, so its first child need not be tested beforehand.
    """
    tree = join_tree(q)
    if tree is None:
        raise NotApplicable("the query is cyclic")
    tree = tree.rerooted(root or tree.order[0])

    def build(name: str, top: bool = False) -> Node:
        below = [(build(c), tuple(a for a in q.attrs_of(c) if a in q.set_of(name))) for c in tree.children(name)]
        return relation_node(rels[name], below, top=top)

    return build(tree.order[0], joined)


def central(q: JoinQuery) -> str:
    """The relation whose tree, hung up at it, is the least deep."""
    tree = join_tree(q)

    def depth(name: str, t) -> int:
        return 1 + max((depth(c, t) for c in t.children(name)), default=0)

    return min(q.names, key=lambda n: depth(n, tree.rerooted(n)))


def acyclic_join(q: JoinQuery, rels: Rels, tau: int = 0, root: str | None = None) -> DataFrame:
    """Reduce the root's relation to its live segments, then join outwards; no dead rows."""
    if join_tree(q) is None:
        raise NotApplicable("the query is cyclic")
    root = root or central(q)
    return finish(q, enumerate_results(acyclic_nodes(q, shrink_all(rels, tau), root, True)), rels, tau)


def connected(q: JoinQuery) -> bool:
    return len(components(q)) == 1
