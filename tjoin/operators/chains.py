"""Chains of binary relations in Arrow kernels.

The first relation's rows are dealt to blocks by their first value; each block gets packed copies of the later relations.
So walks are made, counted and tested in one task, and none of them is shuffled.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from tjoin.model import HI, LO
from tjoin.plans.hypergraph import JoinQuery

#: Blocks at most; packed relations are shuffled once for each.
BLOCKS = 32
#: Rows of a packed piece; walks made at a time.
PIECE, WALKS = 1 << 18, 1 << 21
#: Stands for a null at a chain's ends.
NULL = -(1 << 63)

Rows = tuple[np.ndarray, ...]


def chain_of(q: JoinQuery, frames: dict[str, DataFrame]) -> tuple[list[str], list[str]] | None:
    """Relations and attributes in order if the query is a chain of binary relations over whole numbers."""
    ends = [a for a in q.attributes if len(q.incident(a)) == 1]
    if len(ends) != 2 or any(len(q.attrs_of(n)) != 2 for n in q.names) or any(len(q.incident(a)) > 2 for a in q.attributes):
        return None
    if any(not isinstance(frames[n].schema[a].dataType, T.IntegralType) for n in q.names for a in q.attrs_of(n)):
        return None
    attrs, names = [ends[0]], []
    while len(names) < len(q.names):
        n = next((n for n in q.names if n not in names and attrs[-1] in q.set_of(n)), None)
        if n is None:
            return None
        names.append(n)
        attrs += [a for a in q.attrs_of(n) if a != attrs[-1]]
    return names, attrs


def _packing(columns: int) -> Callable:
    """Sorted rows as pieces of one block: bytes of equal weight side by side, compressed."""

    def one(block: int, step: int, t: pa.Table) -> pa.RecordBatch:
        c = np.empty((columns, t.num_rows), np.int64)
        for i in range(columns):
            v = t.column(i + 2).combine_chunks()
            if v.null_count < len(v) and (np.asarray(v.drop_null()) == NULL).any():
                raise ValueError(f"the value {NULL} stands for null")
            if v.null_count and i > 1:
                raise ValueError("a bound is null")
            c[i] = v.fill_null(NULL)
        with np.errstate(over="ignore"):
            if columns > 2:
                c[3] -= c[2]
            c[0, 1:] = c[0, 1:] - c[0, :-1]
        data = pa.compress(c.view(np.uint8).reshape(columns, -1, 8).transpose(0, 2, 1).tobytes(), "zstd", asbytes=True)
        return pa.RecordBatch.from_pydict({"_block": pa.array([block], pa.int32()), "_step": pa.array([step], pa.int32()), "_n": pa.array([t.num_rows], pa.int64()), "_rows": pa.array([data], pa.binary())})

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []
        at, n = None, 0
        for batch in batches:
            if not batch.num_rows:
                continue
            blocks = batch.column(0).to_numpy()
            cuts = [0, *(np.flatnonzero(blocks[1:] != blocks[:-1]) + 1), len(blocks)]
            for a, b in zip(cuts, cuts[1:], strict=False):
                if held and (at[0] != blocks[a] or n >= PIECE):
                    yield one(*at, pa.concat_tables(held))
                    held, n = [], 0
                at = int(blocks[a]), batch.column(1)[0].as_py()
                held.append(pa.Table.from_batches([batch.slice(a, b - a)]))
                n += b - a
        if held:
            yield one(*at, pa.concat_tables(held))

    return pack


def _unpacked(n: int, data: bytes, columns: int) -> np.ndarray:
    raw = pa.decompress(data, decompressed_size=n * columns * 8, codec="zstd", asbytes=True)
    c = np.frombuffer(raw, np.uint8).reshape(columns, 8, n).transpose(0, 2, 1).copy("C").view(np.int64).reshape(columns, n)
    with np.errstate(over="ignore"):
        c[0] = np.cumsum(c[0])
        if columns > 2:
            c[3] += c[2]
    return c


def _narrow(x: np.ndarray) -> np.ndarray:
    return x.astype(np.int32) if len(x) and -(1 << 31) <= x.min() and x.max() < 1 << 31 else x


def in_blocks(frames: list[DataFrame], kernel: Callable[[list[Rows]], Iterator[pa.RecordBatch]], schema: T.StructType) -> DataFrame:
    """``kernel`` on each block: the first frame's rows of the block and all rows of the others, as arrays of whole numbers.

    The frames' first two columns are the ends of a relation; what follows are bounds.
    """
    spark, columns = frames[0].sparkSession, len(frames[0].columns)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    blocks = min(parts, BLOCKS)
    packed = []
    for step, f in enumerate(frames):
        a, b = f.columns[:2]
        block = F.pmod(F.xxhash64(a), F.lit(blocks)) if step == 0 else F.lit(-1)
        rows = f.select(block.cast("int").alias("_block"), F.lit(step).alias("_step"), *[F.col(c).cast("long") for c in f.columns])
        rows = rows.filter(reduce(lambda x, y: x & y, [F.col(c).isNotNull() for c, end in ((a, step == 0), (b, step == len(frames) - 1)) if not end], F.lit(True)))
        rows = rows.repartition(parts, "_block") if step == 0 else rows.repartition(blocks, a)
        rows = rows.sortWithinPartitions("_block", a, b).mapInArrow(_packing(columns), "_block int, _step int, _n long, _rows binary")
        if step:
            rows = rows.withColumn("_block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
        packed.append(rows.select("_block", "_step", "_n", "_rows"))
    steps = len(frames)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held = None, [[] for _ in range(steps)]

        def done() -> Iterator[pa.RecordBatch]:
            if all(held):
                rels = []
                for one in held:
                    rels.append(tuple(_narrow(np.concatenate([h[i] for h in one])) if i < 2 else np.concatenate([h[i] for h in one]) for i in range(columns)))
                    one.clear()
                yield from kernel(rels)

        for batch in batches:
            for block, step, n, data in zip(*(batch.column(i) for i in range(4)), strict=True):
                if block.as_py() != at:
                    yield from done()
                    at, held = block.as_py(), [[] for _ in range(steps)]
                held[step.as_py()].append(_unpacked(n.as_py(), data.as_buffer(), columns))
        yield from done()

    dealt = reduce(DataFrame.unionByName, packed).repartitionById(blocks, F.col("_block"))
    return dealt.sortWithinPartitions("_block", "_step").mapInArrow(run, schema)


def _by_source(src: np.ndarray, *more: np.ndarray) -> tuple[np.ndarray, np.ndarray, Rows]:
    """Distinct sources, where the rows of each begin, and the rows in that order."""
    order = np.argsort(src, kind="stable")
    values, first = np.unique(src[order], return_index=True)
    return values, np.append(first, len(src)), tuple(m[order] for m in more)


def _spread(first: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For ranges that begin at ``first``: the range's number and the place, for all their members."""
    i = np.repeat(np.arange(len(n)), n)
    return i, np.arange(len(i)) + np.repeat(first - (np.cumsum(n) - n), n)


def _found(values: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.minimum(np.searchsorted(values, x), len(values) - 1)
    return at, values[at] == x


def _added(cells: np.ndarray, weights: np.ndarray, total: int, exact: bool) -> np.ndarray:
    """Sums of weights by cell; floats hold whole numbers below 2**53."""
    if exact:
        return np.bincount(cells, weights, total)
    out = np.zeros(total, np.int64)
    np.add.at(out, cells, weights.astype(np.int64))
    return out


def _step(row, node, n, ptr, dst, rows: int, width: int, exact: bool) -> Rows:
    """Every walk goes on by every edge; those that end alike are added up."""
    degree = ptr[node + 1] - ptr[node]
    upto = np.cumsum(degree)
    total = int(upto[-1]) if len(upto) else 0
    dense = total > 2 * WALKS or 4 * total >= rows * width
    sums, at = None, 0
    while at < len(node):
        end = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + WALKS, "right")))
        if not dense:
            end = len(node)
        i, e = _spread(ptr[node[at:end]], degree[at:end])
        cells, weights = row[at:end][i] * width + dst[e], n[at:end][i]
        if not dense:
            cells, place = np.unique(cells, return_inverse=True)
            return cells // width, cells % width, _added(place, weights, len(cells), exact)
        got = _added(cells, weights, rows * width, exact)
        sums = got if sums is None else sums + got
        at = end
    cells = np.flatnonzero(sums) if sums is not None else np.zeros(0, np.int64)
    return cells // width, cells % width, sums[cells] if sums is not None else cells


def count_walks(frames: list[DataFrame], first: str, last: str) -> DataFrame:
    """(first, last, n): walks along the relations, each a frame of two columns with distinct rows, by their ends."""
    schema = T.StructType([T.StructField(first, frames[0].schema[0].dataType), T.StructField(last, frames[-1].schema[1].dataType), T.StructField("n", T.LongType())])
    into = to_arrow_schema(schema)

    def ends(x: np.ndarray, kind: pa.DataType) -> pa.Array:
        return pa.array(x, mask=x == NULL).cast(kind)

    def kernel(rels: list[Rows]) -> Iterator[pa.RecordBatch]:
        graph: list[tuple] = []  # of relations, the last first: sources, where edges begin, places of their ends, how many those are
        targets = after = ends_of = None
        while rels:  # a relation's arrays go as soon as its graph is made
            src, dst = rels.pop()
            if targets is None:
                ends_of, place = np.unique(dst, return_inverse=True)
                targets, walks = ends_of, np.ones(len(src))
            else:
                place, ok = _found(targets, dst)
                src, place = src[ok], place[ok]
                walks = after[place]
            if not len(src):
                return
            values, ptr, (place, walks) = _by_source(src, place, walks)
            after = np.add.reduceat(walks, ptr[:-1])
            graph.append((values, ptr, _narrow(place), len(targets)))
            targets = values
        starts, ptr, place, _ = graph.pop()
        graph.reverse()
        exact, at, upto = after.max() < 1 << 53, 0, np.cumsum(after)
        while at < len(starts):
            end = max(at + 1, int(np.searchsorted(upto, (upto[at - 1] if at else 0) + 2 * WALKS, "right")))
            row = np.repeat(np.arange(end - at), np.diff(ptr[at : end + 1]))
            node, n = place[ptr[at] : ptr[end]], np.ones(len(row), np.float64 if exact else np.int64)
            for _, begins, to, width in graph:
                row, node, n = _step(row, node, n, begins, to, end - at, width, exact)
            yield pa.RecordBatch.from_arrays([ends(starts[at:end][row], into[0].type), ends(ends_of[node], into[1].type), pa.array(n.astype(np.int64))], schema=into)
            at = end

    return in_blocks(frames, kernel, schema)


def match_chain(frames: list[DataFrame], attrs: list[str], tau: int) -> DataFrame:
    """All matches along the relations, made and tested one by one; those valid together for ``tau`` are passed on.

    Frames have the columns (end, end, t_lo, t_hi).  A match is a row of the left part, whose last relation is the middle
    one, with a row of the right part from the same value; both parts are made for some values at a time.
    """
    steps, mid = len(frames), (len(frames) - 1) // 2
    kinds = [frames[0].schema[0].dataType, *(f.schema[1].dataType for f in frames)]
    schema = T.StructType([*(T.StructField(a, k) for a, k in zip(attrs, kinds, strict=True)), T.StructField(LO, T.LongType()), T.StructField(HI, T.LongType())])
    into = to_arrow_schema(schema)

    def kernel(rels: list[Rows]) -> Iterator[pa.RecordBatch]:
        base = min(int(r[2].min()) for r in rels)
        far = max(max(int(r[2].max()), int(r[3].max())) for r in rels) - base + tau
        kind = np.int32 if far < 1 << 31 and min(int(r[3].min()) for r in rels) - base - tau > -(1 << 31) else np.int64
        graph = []
        for src, dst, lo, hi in rels:
            values, ptr, (src, dst, lo, hi) = _by_source(src, src, dst, lo, hi)
            graph.append((values, ptr, src, dst, (lo - base).astype(kind), (hi - tau - base).astype(kind)))
        # walks of the relations before the middle one
        _, _, _, dst, lo, hi = graph[0]
        places = [np.arange(len(dst))]

        def longer(places: list[np.ndarray], end, lo, hi, k: int):
            values, ptr, _, dst, lo_k, hi_k = graph[k]
            at, ok = _found(values, end)
            i, e = _spread(ptr[at], np.where(ok, ptr[at + 1] - ptr[at], 0))
            return [*(p[i] for p in places), e], dst[e], np.maximum(lo[i], lo_k[e]), np.minimum(hi[i], hi_k[e])

        for k in range(1, mid):
            places, dst, lo, hi = longer(places, dst, lo, hi, k)
        nodes, begins, (l_lo, l_hi, *places) = _by_source(dst, lo, hi, *places)
        # how many walks of the right part begin at a value
        after = None
        for k in reversed(range(mid + 1, steps)):
            values, ptr, _, dst, _, _ = graph[k]
            n = np.ones(len(dst), np.int64)
            if after is not None:
                at, ok = _found(graph[k + 1][0], dst)
                n = np.where(ok, after[at], 0)
            after = np.add.reduceat(n, ptr[:-1])
        values, ptr, src, dst, m_lo, m_hi = graph[mid]
        if not len(nodes):
            return
        left, ok = _found(nodes, src)
        right, also = _found(graph[mid + 1][0], dst)
        edges = np.flatnonzero(ok & also & (after[right] > 0))
        edges = edges[np.argsort(right[edges], kind="stable")]
        left, right = left[edges], right[edges]
        n_left = begins[left + 1] - begins[left]
        groups, g_first = np.unique(right, return_index=True)
        if not len(groups):
            return
        g_first = np.append(g_first, len(edges))
        upto_l, upto_r = np.cumsum(np.add.reduceat(n_left, g_first[:-1])), np.cumsum(after[groups])
        at = 0
        while at < len(groups):
            end = min(int(np.searchsorted(u, (u[at - 1] if at else 0) + WALKS // 2, "right")) for u in (upto_l, upto_r))
            end = max(at + 1, end)
            part = slice(g_first[at], g_first[end])
            i, l = _spread(begins[left[part]], n_left[part])  # noqa: E741
            e = edges[part][i]
            a_lo, a_hi = np.maximum(l_lo[l], m_lo[e]), np.minimum(l_hi[l], m_hi[e])
            start = graph[mid + 1][0][groups[at:end]]
            whole = np.full(len(start), np.iinfo(kind).min, kind), np.full(len(start), np.iinfo(kind).max, kind)
            made, last, b_lo, b_hi = longer([np.arange(len(start))], start, *whole, mid + 1)
            for k in range(mid + 2, steps):
                made, last, b_lo, b_hi = longer(made, last, b_lo, b_hi, k)
            a_cut = upto_l[at:end] - (upto_l[at - 1] if at else 0)
            b_cut = np.cumsum(np.bincount(made[0], minlength=end - at))
            ii, jj = [], []
            a0 = b0 = 0
            for a1, b1 in zip(a_cut.tolist(), b_cut.tolist(), strict=True):
                width = b1 - b0
                for s in range(a0, a1, max(WALKS // 8 // max(width, 1), 1)):
                    t = min(s + max(WALKS // 8 // max(width, 1), 1), a1)
                    kept = np.flatnonzero(np.maximum(a_lo[s:t, None], b_lo[None, b0:b1]) <= np.minimum(a_hi[s:t, None], b_hi[None, b0:b1]))
                    if len(kept):
                        ii.append(s + kept // width)
                        jj.append(b0 + kept % width)
                a0, b0 = a1, b1
            if ii:
                ii, jj = np.concatenate(ii), np.concatenate(jj)
                for s in range(0, len(ii), PIECE):
                    i, j = ii[s : s + PIECE], jj[s : s + PIECE]
                    row, edge = l[i], e[i]
                    found = [graph[0][2][places[0][row]], *(graph[k][3][places[k][row]] for k in range(mid)), graph[mid][3][edge], *(graph[mid + k][3][made[k][j]] for k in range(1, steps - mid))]
                    found = [pa.array(x, mask=x == NULL).cast(f.type) for x, f in zip(found, into, strict=False)]
                    lo, hi = np.maximum(a_lo[i], b_lo[j]).astype(np.int64) + base, np.minimum(a_hi[i], b_hi[j]).astype(np.int64) + base + tau
                    yield pa.RecordBatch.from_arrays([*found, pa.array(lo), pa.array(hi)], schema=into)
            at = end

    return in_blocks(frames, kernel, schema)
