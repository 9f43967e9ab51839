"""Literal time sweeps in Arrow kernels, for dense keys and as a check on the relational forms.

The relational strategies are the default; these visit every endpoint in order, keep what
is active in hash maps, and report a result when the first of its rows ends.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from functools import reduce
from itertools import islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from tjoin.functions.intervals import slab_of, slabs
from tjoin.model import HI, LO, TemporalRelation
from tjoin.operators.hierarchical import NotApplicable, Rels, absorb_all, finish
from tjoin.operators.overlap import slab_width
from tjoin.operators.transforms import shrink_all
from tjoin.plans.hypergraph import Decomposition, JoinQuery, TreeNode, attribute_tree, decompositions, is_acyclic, is_hierarchical, join_tree, reduce_query


class TreeState:
    """Active rows of a hierarchical query over its attribute tree.

    A node holds, per value of its attributes, how many of its children are present there; the
    value itself is present when all are, and then counts at the parent.
    """

    def __init__(self, q: JoinQuery):
        self.q = q
        self.top = attribute_tree(q)
        self.nodes = list(self.top.walk())
        number = {id(t): i for i, t in enumerate(self.nodes)}
        self.parent = {number[id(c)]: number[id(t)] for t in self.nodes for c in t.children}
        self.kids = [[number[id(c)] for c in t.children] for t in self.nodes]
        self.leaf = {t.relation: i for i, t in enumerate(self.nodes) if t.relation is not None}
        # rows of a leaf by the value of the parent's attributes; values of an inner node likewise
        self.members: list[dict[tuple, dict]] = [defaultdict(dict) for _ in self.nodes]
        self.present: list[dict[tuple, int]] = [defaultdict(int) for _ in self.nodes]
        self.cut = {}
        for i, t in enumerate(self.nodes):
            up = self.nodes[self.parent[i]].attrs if i in self.parent else ()
            own = q.attrs_of(t.relation) if t.relation is not None else t.attrs
            self.cut[i] = [own.index(a) for a in up]

    def _up(self, i: int, value: tuple) -> tuple:
        return tuple(value[k] for k in self.cut[i])

    def insert(self, name: str, row: tuple, span: tuple[int, int]) -> None:
        i = self.leaf[name]
        value: tuple = row
        group = self.members[i][self._up(i, value)]
        fresh = not group
        group[(row, span)] = True
        while fresh and i in self.parent:
            j, key = self.parent[i], self._up(i, value)
            self.present[j][key] += 1
            if self.present[j][key] < len(self.kids[j]):
                return
            i, value = j, key
            group = self.members[i][self._up(i, value)]
            fresh = not group
            group[value] = True

    def delete(self, name: str, row: tuple, span: tuple[int, int]) -> None:
        i = self.leaf[name]
        value: tuple = row
        group = self.members[i][self._up(i, value)]
        del group[(row, span)]
        while not group and i in self.parent:
            j, key = self.parent[i], self._up(i, value)
            was = self.present[j][key]
            self.present[j][key] = was - 1
            if was < len(self.kids[j]):
                return
            i, value = j, key
            group = self.members[i][self._up(i, value)]
            group.pop(value, None)

    def takes_part(self, name: str, row: tuple) -> bool:
        """Whether every node above has the row's value complete."""
        i, value = self.leaf[name], row
        while i in self.parent:
            j, value = self.parent[i], self._up(i, value)
            if self.present[j].get(value, 0) < len(self.kids[j]):
                return False
            i = j
        return True

    def report(self, name: str, row: tuple, span: tuple[int, int]) -> Iterator[tuple[dict, int, int]]:
        """All results with the row: product over children on its path, union over extensions beside it."""
        if self.takes_part(name, row):
            fixed = dict(zip(self.q.attrs_of(name), row, strict=True))
            yield from self._below(0, fixed, self.leaf[name], (row, span))

    def _path(self, i: int, leaf: int) -> bool:
        while leaf != i and leaf in self.parent:
            leaf = self.parent[leaf]
        return leaf == i

    def _below(self, i: int, known: dict, leaf: int, trigger) -> Iterator[tuple[dict, int, int]]:
        t = self.nodes[i]
        if t.relation is not None:
            attrs = self.q.attrs_of(t.relation)
            if i == leaf:
                yield dict(zip(attrs, trigger[0], strict=True)), *trigger[1]
                return
            up = self.nodes[self.parent[i]].attrs if i in self.parent else ()
            for row, (lo, hi) in list(self.members[i].get(tuple(known[a] for a in up), ())):
                yield dict(zip(attrs, row, strict=True)), lo, hi
            return
        if self._path(i, leaf):
            values = [known]
        else:
            up = self.nodes[self.parent[i]].attrs if i in self.parent else ()
            values = [known | dict(zip(t.attrs, v, strict=True)) for v in list(self.members[i].get(tuple(known[a] for a in up), ()))]
        for v in values:
            yield from self._product(self.kids[i], v, leaf, trigger)

    def _product(self, kids: list[int], known: dict, leaf: int, trigger) -> Iterator[tuple[dict, int, int]]:
        if not kids:
            yield dict(known), -(1 << 62), 1 << 62
            return
        rest = list(self._product(kids[1:], known, leaf, trigger))
        for row, lo, hi in self._below(kids[0], known, leaf, trigger):
            for other, a, b in rest:
                yield row | other, max(lo, a), min(hi, b)


def _in_order(rows: list[tuple[str, tuple, int, int]]):
    """(is_close, relation, row, span) by time; at one tick all openings come before closings."""
    events = [(lo, 0, k) for k, (_, _, lo, _) in enumerate(rows)] + [(hi, 1, k) for k, (_, _, _, hi) in enumerate(rows)]
    for t, close, k in sorted(events):
        name, row, lo, hi = rows[k]
        yield t, bool(close), name, row, (lo, hi)


def sweep_hierarchical(q: JoinQuery, rows: list[tuple[str, tuple, int, int]]) -> Iterator[tuple]:
    """Results (attributes in order, lo, hi) of rows (relation, tuple, lo, hi), each once."""
    state = TreeState(q)
    attrs = q.attributes
    for _, close, name, row, span in _in_order(list(dict.fromkeys(rows))):
        if close:
            for found, lo, hi in state.report(name, row, span):
                yield (*(found[a] for a in attrs), lo, hi)
            state.delete(name, row, span)
        else:
            state.insert(name, row, span)


class ActiveStore:
    """Active rows of any query, indexed by every set of attributes that a lookup binds."""

    def __init__(self, q: JoinQuery):
        self.q = q
        self.rows: dict[str, dict[tuple, dict]] = {n: {} for n in q.names}
        self.index: dict[tuple[str, tuple[int, ...]], dict[tuple, dict[tuple, int]]] = {}

    def lookup(self, name: str, positions: tuple[int, ...], key: tuple):
        got = self.index.get((name, positions))
        if got is None:
            got = self.index[name, positions] = defaultdict(dict)
            for row in self.rows[name]:
                got[tuple(row[p] for p in positions)][row] = 1
        return got.get(key, ())

    def insert(self, name: str, row: tuple, span: tuple[int, int]) -> None:
        spans = self.rows[name].setdefault(row, {})
        spans[span] = True
        if len(spans) == 1:
            for (n, positions), got in self.index.items():
                if n == name:
                    got[tuple(row[p] for p in positions)][row] = 1

    def delete(self, name: str, row: tuple, span: tuple[int, int]) -> None:
        spans = self.rows[name][row]
        del spans[span]
        if not spans:
            del self.rows[name][row]
            for (n, positions), got in self.index.items():
                if n == name:
                    del got[tuple(row[p] for p in positions)][row]


def bag_rows(q: JoinQuery, store: ActiveStore, bag: frozenset[str], fixed: dict) -> list[dict]:
    """The bag's tuples among active rows that agree with ``fixed``, one attribute at a time.

    For each attribute the relation with the fewest matching rows proposes values, the others verify.
    """
    names = [n for n in q.names if q.set_of(n) & bag]
    out = [{a: v for a, v in fixed.items() if a in bag}]

    def matching(n: str, known: dict, attrs):
        positions = tuple(p for p, a in enumerate(q.attrs_of(n)) if a in known and a in attrs)
        return store.lookup(n, positions, tuple(known[q.attrs_of(n)[p]] for p in positions))

    out = [k for k in out if all(matching(n, k, bag) for n in names if q.set_of(n) & k.keys())]
    left = [a for a in q.attributes if a in bag and a not in fixed]
    while left:
        attr = max(left, key=lambda a: sum(1 for n in names if a in q.set_of(n) and out and q.set_of(n) & out[0].keys()))
        left.remove(attr)
        grown = []
        for known in out:
            with_attr = [n for n in names if attr in q.set_of(n)]
            rows = {n: matching(n, known, bag) for n in with_attr}
            first = min(with_attr, key=lambda n: len(rows[n]))
            at = q.attrs_of(first).index(attr)
            for v in {r[at] for r in rows[first]}:
                longer = known | {attr: v}
                if all(matching(n, longer, bag) for n in with_attr if n != first):
                    grown.append(longer)
        out = grown
    return out


def _outward(near: list[list[int]], start: int) -> list[int]:
    """Bags in the order in which they are reached from one of them."""
    order = [start]
    for i in order:
        order += [j for j in near[i] if j not in order]
    return order


def _along(q: JoinQuery, store: ActiveStore, bags: list[frozenset[str]], order: list[int], known: dict) -> Iterator[dict]:
    """Extend what the row that ends binds from bag to bag; each bag is asked only for what fits."""
    if not order:
        yield known
        return
    for found in bag_rows(q, store, bags[order[0]], known):
        yield from _along(q, store, bags, order[1:], known | found)


def sweep_general(q: JoinQuery, rows: list[tuple[str, tuple, int, int]], d: Decomposition, within: tuple[int, int] | None = None) -> Iterator[tuple]:
    """Results of any query: at each right end, join the active rows over a decomposition.

    Only results with the row that ends are wanted, so every bag is restricted to it.  ``within``
    limits the right ends that report.
    """
    store = ActiveStore(q)
    near: list[list[int]] = [[] for _ in d.bags]
    for a, b in d.links:
        near[a].append(b)
        near[b].append(a)
    home = {n: next(i for i, b in enumerate(d.bags) if q.set_of(n) <= b) for n in q.names}
    orders = {n: _outward(near, home[n]) for n in q.names}
    attrs = q.attributes
    places = {n: [attrs.index(a) for a in q.attrs_of(n)] for n in q.names}
    for t, close, name, row, span in _in_order(list(dict.fromkeys(rows))):
        if not close:
            store.insert(name, row, span)
            continue
        if within is None or within[0] <= t <= within[1]:
            fixed = dict(zip(q.attrs_of(name), row, strict=True))
            for found in _along(q, store, list(d.bags), orders[name], fixed):
                values = tuple(found[a] for a in attrs)
                spans = [(span[0], span[1])]
                for n in q.names:
                    if n != name:
                        mine = store.rows[n][tuple(values[p] for p in places[n])]
                        spans = [(max(a, lo), min(b, hi)) for a, b in spans for lo, hi in mine]
                yield from ((*values, a, b) for a, b in spans if a <= b)
        store.delete(name, row, span)


def sweep_line(q: JoinQuery, rows: list[tuple[str, tuple, int, int]], within: tuple[int, int] | None = None) -> Iterator[tuple]:
    """Results of a line: from the row that ends, walks along active edges to both sides.

    Edges are kept by their start and by their end; a walk's running interval is cut as it goes on, and
    the sides are combined at last, so no decomposition is evaluated.
    """
    names, attrs = list(q.names), q.attributes
    place = {n: i for i, n in enumerate(names)}
    # line edges in the direction of the line
    turned = {n: q.attrs_of(n)[0] != attrs[i] for i, n in enumerate(names)}
    ahead: list[dict] = [defaultdict(dict) for _ in names]
    behind: list[dict] = [defaultdict(dict) for _ in names]

    def walk(i: int, step: int, at, lo: int, hi: int, seen: tuple) -> Iterator[tuple[tuple, int, int]]:
        if not 0 <= i < len(names):
            yield seen, lo, hi
            return
        for (far, a, b) in list((ahead if step > 0 else behind)[i].get(at, ())):
            if max(lo, a) <= min(hi, b):
                yield from walk(i + step, step, far, max(lo, a), min(hi, b), (*seen, far) if step > 0 else (far, *seen))

    for t, close, name, row, (lo, hi) in _in_order(list(dict.fromkeys(rows))):
        i = place[name]
        u, v = reversed(row) if turned[name] else row
        if not close:
            ahead[i][u][v, lo, hi] = True
            behind[i][v][u, lo, hi] = True
            continue
        if within is None or within[0] <= t <= within[1]:
            right = list(walk(i + 1, 1, v, lo, hi, ()))
            if right:
                for before, a, b in walk(i - 1, -1, u, lo, hi, ()):
                    for after, c, d in right:
                        if max(a, c) <= min(b, d):
                            yield (*before, u, v, *after, max(a, c), min(b, d))
        del ahead[i][u][v, lo, hi], behind[i][v][u, lo, hi]


# -- in Spark ------------------------------------------------------------------------------------


#: Results that a kernel gathers before it passes them on.
BATCH = 16_384


def _tagged(q: JoinQuery, rels: Rels) -> tuple[DataFrame, T.StructType]:
    """All rows with their relation's name and null for the attributes they lack; the result's schema."""
    types = {a: rels[n].df.schema[a].dataType for n in q.names for a in q.attrs_of(n)}
    out = None
    for n in q.names:
        df = rels[n].df.select(F.lit(n).alias("_rel"), *[(F.col(a) if a in q.attrs_of(n) else F.lit(None).cast(types[a])).alias(a) for a in q.attributes], LO, HI)
        out = df if out is None else out.unionByName(df)
    return out, T.StructType([T.StructField(a, types[a]) for a in q.attributes] + [T.StructField(LO, T.LongType()), T.StructField(HI, T.LongType())])


def _rows(q: JoinQuery, batches: Iterator[pa.RecordBatch]) -> list[tuple[str, tuple, int, int]]:
    out = []
    for t in batches:
        columns = {c: t.column(c).to_pylist() for c in ("_rel", LO, HI, *q.attributes)}
        out += [(n, tuple(columns[a][i] for a in q.attrs_of(n)), columns[LO][i], columns[HI][i]) for i, n in enumerate(columns["_rel"])]
    return out


def _in_batches(found, schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """Results as they come; a group's output is never held as a whole."""
    found = iter(found)
    while some := list(islice(found, BATCH)):
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in some], f.type) for k, f in enumerate(schema)], schema=schema)


def _bounds(rels: list[TemporalRelation]) -> tuple[int, int]:
    """Between these every result lies: the span of the first relation."""
    ends = rels[0].df.select(LO, HI).agg(F.min(LO).alias("a"), F.max(HI).alias("b")).first() if rels else None
    return (ends["a"], ends["b"]) if ends and ends["a"] is not None else (0, 0)


def tree_sweep(q: JoinQuery, rels: Rels, tau: int = 0, split_by: str | None = None, width: int | None = None) -> DataFrame:
    """The sweep on the attribute tree, one task per value of the root's attributes.

    A kernel's memory is what one root value holds.  For values with many rows ``split_by="slab"`` makes a
    group of each value and slab of time: rows go to every slab that they touch, and a result is
    reported in the slab where the last of its rows begins.
    """
    short = shrink_all(rels, tau)
    small, kept = absorb_all(q, short)
    if not is_hierarchical(small):
        raise NotApplicable("the query is not hierarchical, even after absorbing contained relations")
    if split_by not in (None, "slab"):
        raise ValueError(f"split_by={split_by!r}")
    root = list(attribute_tree(small).attrs)
    tagged, schema = _tagged(small, kept)
    into = to_arrow_schema(schema)
    by = list(root)
    if split_by:
        timed = [r for r in kept.values() if not r.timeless]
        width = width or (4 * slab_width(*timed) if timed else 1 << 61)
        low, high = _bounds(timed)
        cells = slabs(F.greatest(F.col(LO), F.lit(low)), F.least(F.col(HI), F.lit(high)), width)
        tagged = tagged.filter((F.col(LO) <= high) & (F.col(HI) >= low)).withColumn("_slab", F.explode(cells))
        by.append("_slab")
    elif not root:
        tagged, by = tagged.withColumn("_all", F.lit(0)), ["_all"]

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = sweep_hierarchical(small, _rows(small, batches))
        if split_by:
            s = key[-1].as_py()
            found = (r for r in found if max(r[-2], low) // width == s)
        yield from _in_batches(found, into)

    return finish(q, tagged.groupBy(*by).applyInArrow(run, schema), rels, tau)


def _by_slab(q: JoinQuery, rels: Rels, tau: int, width: int | None, group_rows: int, kernel) -> DataFrame:
    """A kernel (batches, (first, last right end to report), schema) for each slab of time and part of an attribute.

    A row goes to every slab that it touches; a result is reported in the slab where it ends.  Where
    slabs hold more than ``group_rows`` rows, the attribute that most relations have is dealt to
    parts by a hash; relations without it go to all parts.
    """
    short = shrink_all(rels, tau)
    timed = [r for r in short.values() if not r.timeless]
    tagged, schema = _tagged(q, short)
    width = width or (4 * slab_width(*timed) if timed else 1 << 61)
    low, high = _bounds(timed)
    # open ends touch every slab of the first timed relation, beyond which nothing can be valid
    cells = slabs(F.greatest(F.col(LO), F.lit(low)), F.least(F.col(HI), F.lit(high)), width)
    dealt = tagged.filter((F.col(LO) <= high) & (F.col(HI) >= low)).withColumn("_slab", F.explode(cells))
    largest = dealt.groupBy("_slab").count().agg(F.max("count")).first()[0] or 0
    parts = max(1, -(-largest // group_rows))
    shared = max(q.attributes, key=lambda a: (len(q.incident(a)), a))
    part = F.when(F.col("_rel").isin(*sorted(q.incident(shared))), F.array(F.pmod(F.xxhash64(F.col(shared)), F.lit(parts)).cast("int"))).otherwise(F.sequence(F.lit(0), F.lit(parts - 1)))
    dealt = dealt.withColumn("_part", F.explode(part) if parts > 1 else F.lit(0))
    into = to_arrow_schema(schema)

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = key[0].as_py()
        # in the last slab, rows may end behind the slab's edge
        first, last = s * width, (s + 1) * width - 1
        within = (first if first > low else -(1 << 62), last if last < high else 1 << 62)
        yield from kernel(batches, within, into)

    return finish(q, dealt.groupBy("_slab", "_part").applyInArrow(run, schema), rels, tau)


def sweep_decomposition(q: JoinQuery) -> Decomposition:
    """The relations themselves as bags where the query is acyclic, else a narrow decomposition."""
    if not is_acyclic(q):
        return next(decompositions(q))
    small = reduce_query(q)[0]
    tree = join_tree(small)
    place = {n: i for i, n in enumerate(small.names)}
    return Decomposition(tuple(small.set_of(n) for n in small.names), tuple((place[n], place[p]) for n, p in tree.parent.items() if p is not None))


def decomp_sweep(q: JoinQuery, rels: Rels, tau: int = 0, decomposition: Decomposition | None = None, width: int | None = None, group_rows: int = 50_000) -> DataFrame:
    """The sweep for any query: at each right end a join over a decomposition, restricted to the row that ends."""
    d = decomposition or sweep_decomposition(q)
    return _by_slab(q, rels, tau, width, group_rows, lambda batches, within, into: _in_batches(sweep_general(q, _rows(q, batches), d, within), into))


def line_sweep(q: JoinQuery, rels: Rels, tau: int = 0, width: int | None = None, group_rows: int = 50_000) -> DataFrame:
    """The sweep for lines, by walks along active edges from each edge that ends."""
    n = len(q.names)
    if len(q.attributes) != n + 1 or any(q.set_of(m) != {q.attributes[i], q.attributes[i + 1]} for i, m in enumerate(q.names)):
        raise NotApplicable("not a line with its relations in order")
    return _by_slab(q, rels, tau, width, group_rows, lambda batches, within, into: _in_batches(sweep_line(q, _rows(q, batches), within), into))


#: Rows that a snapshot's join holds at a time.
SNAPSHOT_ROWS = 1 << 20


def sweep_snapshots(q: JoinQuery, t: pa.Table, timed: list[str], within: tuple[int, int], schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    """The whole join of the rows active at each right end within the bounds; a result is taken at its own end.

    Values become numbers once, and each relation is sorted by its join key once; every end then joins its
    active rows anew.  Arrow calls are shared by the snapshots of several ends, each row marked by its end, and by
    blocks of at most ``SNAPSHOT_ROWS`` joined rows where one row has no more partners.
    """
    order, todo = [q.names[0]], list(q.names[1:])
    while todo:
        order.append(next((n for n in todo if any(q.set_of(n) & q.set_of(m) for m in order)), todo[0]))
        todo.remove(order[-1])
    number, sizes = {}, {}
    for a in q.attributes:
        codes = t.column(a).combine_chunks().dictionary_encode()
        codes = codes.combine_chunks() if isinstance(codes, pa.ChunkedArray) else codes
        number[a], sizes[a] = codes.indices.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64), max(len(codes.dictionary), 1)
    names, lows, highs = (t.column(c) for c in ("_rel", LO, HI))
    lows, highs = lows.to_numpy(), highs.to_numpy()
    have: set[str] = set()
    keyed, rest, keys, at = {}, {}, {}, {}
    for n in order:
        on, wide = [a for a in q.attrs_of(n) if a in have], 1
        keyed[n], rest[n] = [], []
        for a in on:  # a key of 40 bits; attributes beyond it are compared one by one
            wide *= sizes[a]
            (keyed if wide < 1 << 40 else rest)[n].append(a)
        rows = np.flatnonzero(pc.equal(names, n).to_numpy())
        for a in q.attrs_of(n):
            if len(q.incident(a)) > 1:  # a null meets nothing
                rows = rows[number[a][rows] >= 0]
        key = np.zeros(len(rows), np.int64)
        for a in keyed[n]:
            key = key * sizes[a] + number[a][rows]
        by = np.argsort(key, kind="stable")
        keys[n], at[n] = key[by], rows[by]
        have |= q.set_of(n)

    def extend(k: int, chosen: dict[str, np.ndarray], active: dict[str, tuple[np.ndarray, np.ndarray]]) -> Iterator[dict[str, np.ndarray]]:
        """Joined rows as row numbers by relation; under the empty name, the number of the end."""
        if k == len(order):
            yield chosen
            return
        n, of = order[k], {a: m for m in reversed(order[:k]) for a in q.attrs_of(m)}
        of_end, mine = active[n]
        size = len(chosen[""])
        key = np.zeros(size, np.int64)
        for a in keyed[n]:
            key = key * sizes[a] + number[a][chosen[of[a]]]
        there, key = (of_end << 40) + keys[n][mine], (chosen[""] << 40) + key
        first = np.searchsorted(there, key, "left")
        count = np.searchsorted(there, key, "right") - first
        upto, start = np.cumsum(count), 0
        while start < size and upto[-1]:
            before = int(upto[start - 1]) if start else 0
            end = max(start + 1, int(np.searchsorted(upto, before + SNAPSHOT_ROWS, "right")))
            c = count[start:end]
            rows = np.repeat(np.arange(start, end), c)
            found = at[n][mine[np.arange(len(rows)) - np.repeat(np.cumsum(c) - c, c) + np.repeat(first[start:end], c)]]
            got = {m: x[rows] for m, x in chosen.items()} | {n: found}
            for a in rest[n]:
                same = number[a][got[of[a]]] == number[a][got[n]]
                got = {m: x[same] for m, x in got.items()}
            if len(got[n]):
                yield from extend(k + 1, got, active)
            start = end

    source = {a: next(n for n in order if a in q.set_of(n)) for a in q.attributes}

    def batch(parts: list[dict[str, np.ndarray]]) -> pa.RecordBatch:
        got = {n: np.concatenate([p[n] for p in parts]) for n in order}
        columns = [t.column(a).take(pa.array(got[source[a]])).combine_chunks() for a in q.attributes]
        columns = [c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in columns]
        lo, hi = reduce(np.maximum, [lows[got[n]] for n in timed]), reduce(np.minimum, [highs[got[n]] for n in timed])
        return pa.RecordBatch.from_arrays([*columns, pa.array(lo), pa.array(hi)], schema=schema)

    spans = {n: (lows[at[n]], highs[at[n]]) for n in order}
    ends = np.unique(np.concatenate([spans[n][1] for n in timed]))
    some: list[dict[str, np.ndarray]] = []
    ends = ends[(ends >= within[0]) & (ends <= within[1])]
    step = max(1, SNAPSHOT_ROWS // max(1, sum(map(len, at.values()))))
    for start in range(0, len(ends), step):
        these = ends[start : start + step]
        active = {n: np.nonzero((spans[n][0] <= these[:, None]) & (spans[n][1] >= these[:, None])) if n in timed else tuple(x.ravel() for x in np.indices((len(these), len(at[n])))) for n in order}
        for got in extend(0, {"": np.arange(len(these))}, active):
            its = reduce(np.minimum, [highs[got[n]] for n in timed]) == these[got[""]]
            if its.any():
                some.append({n: x[its] for n, x in got.items()})
                if sum(len(p[""]) for p in some) >= BATCH:
                    yield batch(some)
                    some = []
    if some:
        yield batch(some)


def naive_sweep(q: JoinQuery, rels: Rels, tau: int = 0, width: int | None = None, group_rows: int = 200_000) -> DataFrame:
    """Recompute the whole join of what is active at every right end; a check and a baseline.

    A result is taken from the snapshot at its own end.  Snapshots grow with rows times ends; they are made and
    joined in the tasks that hold a slab's rows, so that none is written or shuffled.
    """
    timed = [n for n in q.names if not rels[n].timeless]
    if not timed:
        raise NotApplicable("no relation has intervals")

    def kernel(batches: Iterator[pa.RecordBatch], within: tuple[int, int], into: pa.Schema) -> Iterator[pa.RecordBatch]:
        return sweep_snapshots(q, pa.Table.from_batches(list(batches)), timed, within, into)

    return _by_slab(q, rels, tau, width, group_rows, kernel)


__all__ = ["ActiveStore", "TreeNode", "TreeState", "decomp_sweep", "line_sweep", "naive_sweep", "slab_of", "sweep_decomposition", "sweep_general", "sweep_hierarchical", "sweep_line", "tree_sweep"]
