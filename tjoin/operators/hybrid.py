"""Bags materialised first, and a core with its residual legs."""

from __future__ import annotations

from pyspark.sql import DataFrame

from tjoin.model import HI, LO, TemporalRelation, timeless
from tjoin.operators.attrwise import attrwise_rows
from tjoin.operators.hierarchical import NotApplicable, Rels, acyclic_join, finish, tree_join
from tjoin.operators.live import meet, relation_node, enumerate_results, Node
from tjoin.operators.transforms import project_timeless, shrink_all
from tjoin.plans.hypergraph import Decomposition, JoinQuery, components, decompositions, find_guarded, hier_width, induced, is_hierarchical
from tjoin.storage import cut


def bag_instance(q: JoinQuery, rels: Rels, bag) -> TemporalRelation:
    """The temporal join within a bag.

    Relations inside the bag keep their intervals; those that it cuts are projected and count
    as always valid, for a projected tuple's validity says nothing about whole tuples.
    """
    inner = induced(q, bag)
    kept = {n: rels[n] if len(inner.attrs_of(n)) == len(q.attrs_of(n)) else project_timeless(rels[n], inner.attrs_of(n)) for n in inner.names}
    # start with a relation that carries intervals, largest first, so that cuts only verify
    names = sorted(inner.names, key=lambda n: (kept[n].timeless, -len(inner.attrs_of(n)), inner.names.index(n)))
    inner = JoinQuery(tuple((n, inner.attrs_of(n)) for n in names))
    attrs = tuple(a for a in q.attributes if a in bag)
    rows = attrwise_rows(inner, kept).select(*attrs, LO, HI)
    return TemporalRelation(rows, attrs, all(r.timeless for r in kept.values()))


def best_bags(q: JoinQuery) -> Decomposition:
    """The decomposition to materialise.

    Hierarchical and as narrow as those can be, unless a general one is narrower by more than
    one; among equals, bags that whole relations cover and hold together, then smaller bags.
    """
    hier, narrow = hier_width(q)[0], next(decompositions(q)).width(q)
    use_hier = hier <= narrow + 1

    def loose(d: Decomposition) -> int:
        """Bags that would need a cut relation, or a product, to be filled."""
        n = 0
        for bag in d.bags:
            whole = q.sub([m for m in q.names if q.set_of(m) <= bag])
            n += not whole.edges or frozenset(whole.attributes) != bag or len(components(whole)) > 1
        return n

    fitting = [d for d in decompositions(q) if d.width(q) <= (hier if use_hier else narrow) and (not use_hier or is_hierarchical(d.query()))]
    return min(fitting, key=lambda d: (loose(d), max(map(len, d.bags)), sum(map(len, d.bags)), [sorted(b) for b in d.bags]))


def bag_join(q: JoinQuery, rels: Rels, tau: int = 0, decomposition: Decomposition | None = None) -> DataFrame:
    """Materialise every bag, then join the bags, which form an acyclic query.

    By default the decomposition of ``best_bags``.
    """
    decomposition = decomposition or best_bags(q)
    short = shrink_all(rels, tau)
    bq = decomposition.query()
    bags: Rels = {}
    for name, bag in zip(bq.names, decomposition.bags, strict=True):
        b = bag_instance(q, short, bag)
        bags[name] = TemporalRelation(cut(b.df, "bag"), b.attrs, b.timeless)
    bq = JoinQuery(tuple((n, bags[n].attrs) for n in bq.names))
    if len(bq.names) == 1:
        rows = bags[bq.names[0]].df
    elif is_hierarchical(bq):
        rows = tree_join(bq, bags)
    else:
        rows = acyclic_join(bq, bags)
    return finish(q, rows, rels, tau)


def _partition(q: JoinQuery, outer, core):
    if outer is None or core is None:
        found = find_guarded(q)
        if found is None:
            raise NotApplicable("no guarded decomposition with a core that hangs together")
        return found
    return frozenset(outer), frozenset(core)


def core_rows(q: JoinQuery, rels: Rels, outer, core) -> TemporalRelation:
    """The core's tuples: relations inside it with their intervals, the others projected onto it."""
    return bag_instance(q, rels, core)


def _met_core(q: JoinQuery, rels: Rels, outer, core) -> TemporalRelation:
    """The core's tuples for which the relations of every outer part have rows that meet.

    Projections of single relations alone would let a core that no relation holds together become a product.
    """
    attrs = tuple(a for a in q.attributes if a in core)
    reach = [n for n in q.names if q.set_of(n) & outer]
    kept: Rels = {n: rels[n] for n in q.names if n not in reach}
    edges = [(n, q.attrs_of(n)) for n in kept]
    for i, part in enumerate(components(JoinQuery(tuple((n, tuple(a for a in q.attrs_of(n) if a in outer)) for n in reach)))):
        on = tuple(a for a in attrs if any(a in q.set_of(n) for n in part))
        if on:
            met = attrwise_rows(q.sub(part), {n: rels[n] for n in part}).select(*on).distinct()
            kept[f"_part{i}"] = timeless(cut(met, "met"), on)
            edges.append((f"_part{i}", on))
    inner = JoinQuery(tuple(sorted(edges, key=lambda e: (kept[e[0]].timeless, -len(e[1])))))
    return TemporalRelation(attrwise_rows(inner, kept).select(*attrs, LO, HI), attrs, all(r.timeless for r in kept.values()))


def core_residual(q: JoinQuery, rels: Rels, tau: int = 0, outer=None, core=None) -> DataFrame:
    """Core tuples first; every relation that reaches outside is matched to them and the
    residual is swept as one hierarchical query with the core as its root, for all core
    tuples in one pass."""
    outer, core = _partition(q, outer, core)
    short = shrink_all(rels, tau)
    base = _met_core(q, short, outer, core)
    base = TemporalRelation(cut(base.df, "core"), base.attrs, base.timeless)
    legs: Rels = {}
    for n in q.names:
        if q.set_of(n) & outer:
            on = [a for a in q.attrs_of(n) if a in core]
            own = [a for a in q.attrs_of(n) if a in outer]
            rows = meet(base.df, short[n].df, on, own, short[n].timeless)
            legs[n] = TemporalRelation(rows, (*base.attrs, *own), base.timeless and short[n].timeless)
    residual = JoinQuery(tuple((n, r.attrs) for n, r in legs.items()))
    if len(legs) == 1:
        return finish(q, legs[residual.names[0]].df, rels, tau)
    if not is_hierarchical(residual):
        raise NotApplicable("the residual is not hierarchical")
    return finish(q, tree_join(residual, legs), rels, tau)


def core_interval(q: JoinQuery, rels: Rels, tau: int = 0, outer=None, core=None) -> DataFrame:
    """A residual that is a product of legs becomes interval joins.

    Core tuples are first cut to the times at which every leg has a live partner; legs are
    then attached one by one, and no row that is made dies.
    """
    chosen = outer is not None and core is not None
    outer, core = _partition(q, outer, core)
    host = next((n for n in q.names if core <= q.set_of(n)), None)
    if host and not chosen:  # a relation around the core serves as the core, as it is
        core = q.set_of(host)
        outer = frozenset(q.attributes) - core
    touching = [n for n in q.names if q.set_of(n) & outer]
    for i, a in enumerate(touching):
        for b in touching[:i]:
            if q.set_of(a) & q.set_of(b) & outer:
                raise NotApplicable(f"{b} and {a} share an attribute outside the core")
    short = shrink_all(rels, tau)
    whole = [n for n in q.names if q.set_of(n) <= core]
    if len(whole) == 1 and q.set_of(whole[0]) == core:
        base = short[whole[0]]  # the projections of other relations would only test what their legs test again
    else:
        base = core_rows(q, short, outer, core)
    legs = []
    for n in touching:
        on = tuple(a for a in q.attrs_of(n) if a in core)
        legs.append((Node(short[n].attrs, short[n].df, [], short[n].timeless, short[n].unique), on))
    return finish(q, enumerate_results(relation_node(base, legs, top=True)), rels, tau)


#: The published plans of the graph patterns: bags and links of the sweep and of the bag join, core
#: of the core with interval legs (fixed values).  Attributes are numbers; a star's tree has its hub as the root.
PUBLISHED = {
    "line3": {"sweep": ("12", "23", "34"), "bags": ("123", "34"), "core": "23"},
    "line4": {"sweep": ("12", "23", "34", "45"), "bags": ("123", "345"), "core": "234"},
    "line5": {"sweep": ("12", "23", "34", "45", "56"), "bags": ("1234", "456"), "core": "2345"},
    "cycle3": {"bags": ("123",)},
    "cycle4": {"bags": ("123", "143")},
    "cycle5": {"bags": ("1234", "145")},
    "bowtie": {"bags": ("123", "145")},
}


def published_plan(q: JoinQuery, pattern: str, method: str) -> dict:
    """Options that make a strategy follow the published plan of a pattern.

    method: decomp_sweep, bag_join, core_interval or core_residual; for stars (star3 to star5)
    tree and tree_sweep need none, as the attribute tree with the hub as its root is theirs.
    """
    if pattern.startswith("star") and method in ("star", "tree", "tree_sweep"):
        return {}
    plan = PUBLISHED.get(pattern, {})
    name = lambda digits: frozenset(f"x{d}" for d in digits)
    if method in ("core_interval", "core_residual") and "core" in plan:
        core = name(plan["core"])
        return {"core": core, "outer": frozenset(q.attributes) - core}
    bags = plan.get({"decomp_sweep": "sweep", "bag_join": "bags"}.get(method, ""))
    if not bags:
        raise NotApplicable(f"no published plan of {pattern} for {method}")
    return {"decomposition": Decomposition(tuple(map(name, bags)), tuple((i, i + 1) for i in range(len(bags) - 1)))}
