"""Join queries as hypergraphs: classes, trees, covers, widths, partitions.

Everything here is of the size of the query and runs on the driver without a job.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from fractions import Fraction
from functools import lru_cache
from itertools import combinations, permutations

Attrs = frozenset[str]


@dataclass(frozen=True)
class JoinQuery:
    """Named relations, each with its attributes in order."""

    edges: tuple[tuple[str, tuple[str, ...]], ...]

    @staticmethod
    def of(edges: dict[str, tuple[str, ...] | list[str] | str]) -> JoinQuery:
        fixed = tuple((n, tuple(a.split() if isinstance(a, str) else a)) for n, a in edges.items())
        if not fixed:
            raise ValueError("a query needs a relation")
        for n, a in fixed:
            if not a or len(set(a)) != len(a):
                raise ValueError(f"{n} has attributes {a}")
        return JoinQuery(fixed)

    @property
    def names(self) -> list[str]:
        return [n for n, _ in self.edges]

    def attrs_of(self, name: str) -> tuple[str, ...]:
        return dict(self.edges)[name]

    def set_of(self, name: str) -> Attrs:
        return frozenset(self.attrs_of(name))

    @property
    def attributes(self) -> list[str]:
        """In the order in which relations name them."""
        return list(dict.fromkeys(a for _, attrs in self.edges for a in attrs))

    def incident(self, attr: str) -> frozenset[str]:
        return frozenset(n for n, a in self.edges if attr in a)

    def sub(self, names) -> JoinQuery:
        return JoinQuery(tuple((n, a) for n, a in self.edges if n in set(names)))


def line(n: int) -> JoinQuery:
    return JoinQuery.of({f"r{i}": (f"x{i}", f"x{i + 1}") for i in range(1, n + 1)})


def star(n: int) -> JoinQuery:
    return JoinQuery.of({f"r{i}": (f"x{i}", "y") for i in range(1, n + 1)})


def cycle(n: int) -> JoinQuery:
    return JoinQuery.of({f"r{i}": (f"x{i}", f"x{i % n + 1}") for i in range(1, n + 1)})


def triangle() -> JoinQuery:
    return cycle(3)


def bowtie() -> JoinQuery:
    return JoinQuery.of({"r1": "x1 x2", "r2": "x2 x3", "r3": "x3 x1", "r4": "x1 x4", "r5": "x4 x5", "r6": "x5 x1"})


def five_edge() -> JoinQuery:
    return JoinQuery.of({"r1": "a b", "r2": "a b d", "r3": "a b e", "r4": "a c f", "r5": "a c g"})


def linked_triangles() -> JoinQuery:
    pairs = ("12", "23", "13", "45", "56", "46", "16", "14")
    return JoinQuery.of({f"r{p}": (f"x{p[0]}", f"x{p[1]}") for p in pairs})


# -- structure -------------------------------------------------------------------------


def components(q: JoinQuery) -> list[list[str]]:
    """Relation names, grouped by shared attributes."""
    left, out = list(q.names), []
    while left:
        group = [left.pop(0)]
        reach = set(q.attrs_of(group[0]))
        grown = True
        while grown:
            grown = False
            for n in list(left):
                if reach & q.set_of(n):
                    group.append(n)
                    reach |= q.set_of(n)
                    left.remove(n)
                    grown = True
        out.append(group)
    return out


@dataclass(frozen=True)
class JoinTree:
    """Relations with the parent of each; children come after parents in ``order``."""

    parent: dict[str, str | None]
    order: tuple[str, ...]

    def children(self, name: str) -> list[str]:
        return [n for n in self.order if self.parent[n] == name]

    def rerooted(self, root: str) -> JoinTree:
        """The same tree hung up at another relation."""
        near: dict[str, list[str]] = {n: [] for n in self.order}
        for n, p in self.parent.items():
            if p is not None:
                near[n].append(p)
                near[p].append(n)
        parent: dict[str, str | None] = {root: None}
        order = [root]
        for n in order:
            for m in near[n]:
                if m not in parent:
                    parent[m] = n
                    order.append(m)
        return JoinTree(parent, tuple(order))


def join_tree(q: JoinQuery) -> JoinTree | None:
    """By removing ears: a relation whose shared attributes all lie in one other. None if cyclic.

    Relations of separate components hang on each other without a shared attribute.
    """
    left = {n: q.set_of(n) for n in q.names}
    parent: dict[str, str | None] = {}
    removed: list[str] = []
    while len(left) > 1:
        for n in reversed(list(left)):
            shared = left[n] & frozenset().union(*(a for m, a in left.items() if m != n))
            hosts = [m for m in left if m != n and shared <= left[m]]
            if hosts:
                parent[n] = max(hosts, key=lambda m: (len(left[m] & left[n]), -list(left).index(m)))
                removed.append(n)
                del left[n]
                break
        else:
            return None
    root = next(iter(left))
    parent[root] = None
    return JoinTree(parent, (root, *reversed(removed)))


def is_acyclic(q: JoinQuery) -> bool:
    return join_tree(q) is not None


def is_hierarchical(q: JoinQuery) -> bool:
    """The relations of any two attributes are nested or apart."""
    for x, y in combinations(q.attributes, 2):
        a, b = q.incident(x), q.incident(y)
        if a & b and not a <= b and not b <= a:
            return False
    return True


def reduce_query(q: JoinQuery) -> tuple[JoinQuery, list[tuple[str, str]]]:
    """(query, absorbed): relations within another one's attributes are absorbed into it, in order."""
    left, absorbed = list(q.names), []
    changed = True
    while changed:
        changed = False
        for n in left:
            host = next((m for m in left if m != n and q.set_of(n) <= q.set_of(m)), None)
            if host:
                absorbed.append((n, host))
                left.remove(n)
                changed = True
                break
    return q.sub(left), absorbed


def is_r_hierarchical(q: JoinQuery) -> bool:
    return is_hierarchical(reduce_query(q)[0])


@dataclass(frozen=True)
class TreeNode:
    """Node of an attribute tree: the attributes from the root to it, a relation at the leaves."""

    attrs: tuple[str, ...]
    relation: str | None = None
    children: tuple[TreeNode, ...] = field(default=())

    def walk(self) -> Iterator[TreeNode]:
        yield self
        for c in self.children:
            yield from c.walk()


def attribute_tree(q: JoinQuery) -> TreeNode:
    """Tree whose leaves are the relations; a relation that ends inside gets a leaf of its own.

    Several components hang below a root without attributes.
    """
    if not is_hierarchical(q):
        raise ValueError("the query is not hierarchical")

    def build(path: tuple[str, ...], names: frozenset[str]) -> list[TreeNode]:
        leaves = [TreeNode(path, n) for n in q.names if n in names and q.set_of(n) == frozenset(path)]
        rest = names - {leaf.relation for leaf in leaves}
        out = list(leaves)
        for group in _parts(rest, path):
            common = tuple(a for a in q.attributes if a not in path and q.incident(a) >= group)
            longer = path + common
            below = build(longer, frozenset(group))
            out.append(below[0] if len(below) == 1 else TreeNode(longer, None, tuple(below)))
        return out

    def _parts(names: frozenset[str], path: tuple[str, ...]) -> list[frozenset[str]]:
        if not names:
            return []
        sub = q.sub(names)
        trimmed = JoinQuery(tuple((n, tuple(a for a in attrs if a not in path) or (f"\0{n}",)) for n, attrs in sub.edges))
        return [frozenset(g) for g in components(trimmed)]

    top = build((), frozenset(q.names))
    return top[0] if len(top) == 1 else TreeNode((), None, tuple(top))


def induced(q: JoinQuery, attrs) -> JoinQuery | None:
    """Relations cut down to ``attrs``; those without any of them go. None if none is left."""
    keep = frozenset(attrs)
    edges = tuple((n, tuple(x for x in a if x in keep)) for n, a in q.edges)
    edges = tuple((n, a) for n, a in edges if a)
    return JoinQuery(edges) if edges else None


# -- covers and widths -----------------------------------------------------------------


def _maximise(rows: list[list[Fraction]], bound: list[Fraction], gain: list[Fraction]) -> tuple[Fraction, list[Fraction], list[Fraction]]:
    """Value, solution and prices of: maximise gain.y with rows.y <= bound, y >= 0, bound >= 0.

    The tableau starts feasible; always taking the first column and row that qualify cannot loop.
    """
    m, n = len(rows), len(gain)
    t = [[*rows[i], *(Fraction(i == j) for j in range(m)), bound[i]] for i in range(m)]
    z = [-g for g in gain] + [Fraction(0)] * (m + 1)
    basis = list(range(n, n + m))
    while True:
        column = next((j for j in range(n + m) if z[j] < 0), None)
        if column is None:
            break
        rated = [(t[i][-1] / t[i][column], basis[i], i) for i in range(m) if t[i][column] > 0]
        if not rated:
            raise ValueError("unbounded")
        pivot = min(rated)[2]
        by = t[pivot][column]
        t[pivot] = [x / by for x in t[pivot]]
        for i in range(m):
            if i != pivot and t[i][column]:
                f = t[i][column]
                t[i] = [a - f * b for a, b in zip(t[i], t[pivot], strict=True)]
        f = z[column]
        z = [a - f * b for a, b in zip(z, t[pivot], strict=True)]
        basis[pivot] = column
    y = [Fraction(0)] * n
    for i, b in enumerate(basis):
        if b < n:
            y[b] = t[i][-1]
    return z[-1], y, z[n : n + m]


def cover(q: JoinQuery) -> tuple[Fraction, dict[str, Fraction]]:
    """The least fractional edge cover: its value and a weight for each relation.

    Solved as the dual packing of attributes; the packing's prices are the weights.
    """
    attrs = q.attributes
    rows = [[Fraction(x in a) for x in attrs] for _, a in q.edges]
    value, _, prices = _maximise(rows, [Fraction(1)] * len(rows), [Fraction(1)] * len(attrs))
    return value, dict(zip(q.names, prices, strict=True))


def cover_number(q: JoinQuery) -> Fraction:
    return cover(q)[0]


@lru_cache(maxsize=100_000)
def _bag_cover(edges: frozenset[Attrs], bag: Attrs) -> Fraction:
    cut = {e & bag for e in edges} - {frozenset()}
    cut = {e for e in cut if not any(e < f for f in cut)}
    return cover_number(JoinQuery(tuple((f"e{i}", tuple(sorted(e))) for i, e in enumerate(sorted(cut, key=sorted)))))


@dataclass(frozen=True)
class Decomposition:
    """Bags, and the tree over them as pairs of indexes."""

    bags: tuple[Attrs, ...]
    links: tuple[tuple[int, int], ...]

    def query(self) -> JoinQuery:
        """The query whose relations are the bags."""
        return JoinQuery(tuple((f"b{i + 1}", tuple(sorted(b))) for i, b in enumerate(self.bags)))

    def width(self, q: JoinQuery) -> Fraction:
        edges = frozenset(q.set_of(n) for n in q.names)
        return max(_bag_cover(edges, b) for b in self.bags)


def is_decomposition(q: JoinQuery, d: Decomposition) -> bool:
    """A tree; every relation lies in a bag; each attribute's bags hang together."""
    n = len(d.bags)
    if len(d.links) != n - 1:
        return False
    near: dict[int, set[int]] = {i: set() for i in range(n)}
    for a, b in d.links:
        near[a].add(b)
        near[b].add(a)

    def reach(start: int, within: set[int]) -> set[int]:
        seen, todo = {start}, [start]
        while todo:
            for j in near[todo.pop()] & within - seen:
                seen.add(j)
                todo.append(j)
        return seen

    if reach(0, set(range(n))) != set(range(n)):
        return False
    if not all(any(q.set_of(m) <= b for b in d.bags) for m in q.names):
        return False
    for x in q.attributes:
        holds = {i for i, b in enumerate(d.bags) if x in b}
        if not holds or reach(min(holds), holds) != holds:
            return False
    return True


def _link(bags: list[Attrs]) -> Decomposition | None:
    """The bags as a decomposition, if they form an acyclic query."""
    bags = [b for i, b in enumerate(bags) if not any(b < c or (b == c and j < i) for j, c in enumerate(bags))]
    bq = JoinQuery(tuple((f"b{i}", tuple(sorted(b))) for i, b in enumerate(bags)))
    tree = join_tree(bq)
    if tree is None:
        return None
    links = tuple((int(n[1:]), int(p[1:])) for n, p in tree.parent.items() if p is not None)
    return Decomposition(tuple(bags), links)


def _orders(q: JoinQuery, limit: int) -> Iterator[tuple[str, ...]]:
    """Elimination orders: all of them for few attributes, else smallest-neighbourhood-first."""
    attrs = q.attributes
    if len(attrs) <= limit:
        yield from permutations(attrs)
        return
    near = {x: set().union(*(q.set_of(n) for n in q.incident(x))) - {x} for x in attrs}
    for first in attrs:
        graph = {x: set(ns) for x, ns in near.items()}
        order, nxt = [], first
        while graph:
            order.append(nxt)
            ns = graph.pop(nxt)
            for x in ns:
                graph[x] |= ns - {x}
                graph[x].discard(nxt)
            nxt = min(graph, key=lambda x: (len(graph[x]), attrs.index(x)), default=None)
        yield tuple(order)


@lru_cache(maxsize=256)
def _decompositions(q: JoinQuery, limit: int) -> tuple[Decomposition, ...]:
    found: dict[frozenset[Attrs], Decomposition] = {}

    def keep(bags) -> Decomposition | None:
        d = _link(sorted(set(bags), key=lambda b: (-len(b), sorted(b))))
        if d is not None and frozenset(d.bags) not in found:
            found[frozenset(d.bags)] = d
            return d
        return None

    near = {x: frozenset().union(*(q.set_of(n) for n in q.incident(x))) - {x} for x in q.attributes}
    seeds: set[frozenset[Attrs]] = set()

    def eliminate(graph: dict[str, frozenset[str]], bags: frozenset[Attrs], order: tuple[str, ...]):
        for x in order:
            ns = graph[x]
            bags = bags | {ns | {x}}
            graph = {y: ((a | ns) - {x, y} if y in ns else a) for y, a in graph.items() if y != x}
        seeds.add(frozenset(b for b in bags if not any(b < c for c in bags)))

    tree = join_tree(q)
    if tree is not None:
        seeds.add(frozenset(q.set_of(n) for n in reduce_query(q)[0].names))
    for order in _orders(q, limit):
        eliminate(near, frozenset(), order)
    todo = [d for s in seeds if (d := keep(s))]
    while todo:  # and those with neighbouring bags merged
        d = todo.pop()
        for a, b in d.links:
            merged = [x for i, x in enumerate(d.bags) if i not in (a, b)] + [d.bags[a] | d.bags[b]]
            if (new := keep(merged)) is not None:
                todo.append(new)
    return tuple(sorted(found.values(), key=lambda d: (d.width(q), -len(d.bags), [sorted(b) for b in d.bags])))


def decompositions(q: JoinQuery, max_bags: int | None = None, limit: int = 8) -> Iterator[Decomposition]:
    """Decompositions from elimination orders and merges of neighbouring bags, narrowest first."""
    for d in _decompositions(q, limit):
        if max_bags is None or len(d.bags) <= max_bags:
            yield d


def bag_width(q: JoinQuery) -> tuple[Fraction, Decomposition]:
    """The least width and a decomposition that has it."""
    d = next(decompositions(q))
    return d.width(q), d


def hier_width(q: JoinQuery) -> tuple[Fraction, Decomposition]:
    """The same over decompositions whose bags form a hierarchical query."""
    d = next(d for d in decompositions(q) if is_hierarchical(d.query()))
    return d.width(q), d


def guarded_partition(q: JoinQuery, d: Decomposition) -> tuple[Attrs, Attrs] | None:
    """(outer, core) if the bags are the relations that touch ``outer``, each widened by the core.

    core is what all bags share.  The core must not be empty and its query must hang together.
    """
    core = frozenset.intersection(*d.bags)
    outer = frozenset(q.attributes) - core
    touching = [q.set_of(n) for n in q.names if q.set_of(n) & outer]
    if not core or not touching:
        return None
    widened = {e | core for e in touching}
    if widened != set(d.bags):
        return None
    inner = induced(q, core)
    return (outer, core) if inner is not None and len(components(inner)) == 1 else None


def find_guarded(q: JoinQuery) -> tuple[Attrs, Attrs] | None:
    """The best guarded partition: independent legs first, then the least width, then the smallest core."""
    best, edges = None, frozenset(q.set_of(n) for n in q.names)
    for k in range(1, len(q.attributes)):
        for chosen in combinations(q.attributes, k):
            core = frozenset(chosen)
            outer = frozenset(q.attributes) - core
            touching = [q.set_of(n) for n in q.names if q.set_of(n) & outer]
            bags = {e | core for e in touching}
            d = _link(sorted(bags, key=lambda x: (-len(x), sorted(x))))
            if d is None or set(d.bags) != bags or not is_decomposition(q, d) or guarded_partition(q, d) is None:
                continue
            apart = all(not (a & b & outer) for a, b in combinations(touching, 2))
            rank = (not apart, max(_bag_cover(edges, b) for b in bags), k, chosen)
            if best is None or rank < best[0]:
                best = (rank, outer, core)
    return best[1:] if best else None


def line_partition(n: int) -> tuple[Attrs, Attrs]:
    """The two ends of a line against its inner attributes."""
    return frozenset({"x1", f"x{n + 1}"}), frozenset(f"x{i}" for i in range(2, n + 1))


# -- theory ----------------------------------------------------------------------------


def counterpart(q: JoinQuery, timed, time: str = "t") -> JoinQuery:
    """The non-temporal query in which the relations ``timed`` share one more attribute."""
    return JoinQuery(tuple((n, (*a, time) if n in set(timed) else a) for n, a in q.edges))


def counterparts(q: JoinQuery) -> Iterator[JoinQuery]:
    for k in range(len(q.names) + 1):
        for chosen in combinations(q.names, k):
            yield counterpart(q, chosen)


def hard_path(q: JoinQuery) -> tuple[tuple[str, str, str], tuple[str, str]] | None:
    """Why a query is not r-hierarchical: three relations in a row and the two attributes between them.

    The middle relation shares one attribute with each neighbour that the other neighbour lacks.
    """
    reduced = reduce_query(q)[0]
    for mid in reduced.names:
        for a, b in combinations([n for n in reduced.names if n != mid], 2):
            left = reduced.set_of(mid) & reduced.set_of(a) - reduced.set_of(b)
            right = reduced.set_of(mid) & reduced.set_of(b) - reduced.set_of(a)
            if left and right:
                return (a, mid, b), (min(left), min(right))
    return None
