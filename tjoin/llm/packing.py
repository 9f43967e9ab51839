"""Best-fit packing into bins of several permitted sizes.

Texts longer than the largest size are cut into pieces of that size; nothing is
dropped or shortened.  Pieces are dealt to groups of bounded size; a group is packed by
best fit in falling order of length.  All permitted sizes are weighed jointly: for
each size as the upper limit, a new bin gets the size with the least cost for the
tokens it can still expect, or always the limit; each finished bin is downsized to the
smallest size that holds its contents; the packing with the least total cost wins.

Defined results: a null length counts as zero; a text of length zero is one piece of
length zero; ties in length are ordered by key, null last; repeated rows are packed
each on its own; an empty table gives an empty table.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Callable, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tjoin.llm.common import Scratch, arrow_schema, struct_of


def default_cost(size: int) -> float:
    """Padded tokens and a fixed price a sequence."""
    return size + 16.0


def pack_limited(lengths: Sequence[int], sizes: Sequence[int], limit: int, cost: Callable[[int], float], even: bool = False) -> tuple[list[int], list[int]]:
    """Bin of each piece and contents of each bin, opening no size over ``limit`` unless a piece needs it.

    ``even``: every bin is opened at the limit, not at the size of the least cost for what is left.

    Open bins are kept by the room they have left, a bit for each value that occurs,
    so the tightest bin that fits is found at once.
    """
    rooms: list[list[int]] = [[] for _ in range(max(sizes) + 1)]
    mask, fill, where = 0, [], []
    left = sum(lengths)
    for n in lengths:
        fits = mask >> n
        if fits and n:
            room = n + ((fits & -fits).bit_length() - 1)
            b = rooms[room].pop()
            if not rooms[room]:
                mask ^= 1 << room
        elif n == 0 and fill:
            where.append(len(fill) - 1)
            continue
        else:
            allowed = [s for s in sizes if s >= n and (s <= limit or s == min(x for x in sizes if x >= n))]
            room = max(allowed) if even else min(allowed, key=lambda s: (cost(s) / max(min(s, left), 1), -s))
            b = len(fill)
            fill.append(0)
        where.append(b)
        fill[b] += n
        left -= n
        room -= n
        if room:
            rooms[room].append(b)
            mask |= 1 << room
    return where, fill


def pack(lengths: Sequence[int], sizes: Sequence[int], cost: Callable[[int], float] = default_cost) -> tuple[list[int], list[int], list[int]]:
    """(bin of each piece, contents of each bin, size of each bin); lengths in falling order."""
    sizes, best = sorted(sizes), None
    for limit, even in [(s, e) for s in sizes for e in (False, True)]:
        where, fill = pack_limited(lengths, sizes, limit, cost, even)
        fitted = [sizes[bisect_left(sizes, f)] for f in fill]
        total = sum(map(cost, fitted))
        if best is None or total < best[0]:
            best = total, where, fill, fitted
    return best[1:] if best else ([], [], [])


PACKED = "piece int, start long, length long, bin_id long, bin_size int, bin_offset long"


def pack_documents(
    docs: DataFrame,
    length: Column,
    key: str = "doc_id",
    sizes: tuple[int, ...] = (512, 1024, 2048, 4096, 8192),
    group_pieces: int = 16_384,
    cost: Callable[[int], float] = default_cost,
) -> DataFrame:
    """A row for each piece: key, piece, start and length in the text, bin_id, bin_size, bin_offset.

    group_pieces: pieces that are packed together; a group that chance or repeated keys
    make twice as large is packed in parts of that size, so memory is bounded.
    """
    largest = max(sizes)
    key_field = T.StructField("key", docs.schema[key].dataType)
    rows = docs.select(F.col(f"`{key}`").alias("key"), F.greatest(F.coalesce(length.cast("long"), F.lit(0)), F.lit(0)).alias("n"))
    rows = Scratch(docs.sparkSession, "pack").write(rows)  # texts are counted once
    last = F.greatest(F.ceil(F.col("n") / F.lit(largest)), F.lit(1)).cast("int")
    pieces = rows.select("key", "n", F.explode(F.sequence(F.lit(0), last - 1)).alias("piece"))
    start = (F.col("piece") * F.lit(largest)).cast("long")
    pieces = pieces.select("key", "piece", start.alias("start"), F.least(F.col("n") - start, F.lit(largest)).cast("long").alias("length"))
    count = pieces.count()
    groups = max(1, -(-count // group_pieces))
    dealt = pieces.withColumn("group", F.pmod(F.xxhash64("key", "piece"), F.lit(groups)))
    dealt = dealt.repartition(groups, "group").sortWithinPartitions("group", F.desc("length"), F.col("key").asc_nulls_last(), "piece")
    schema = T.StructType([key_field, *struct_of(PACKED).fields])
    into = arrow_schema(schema)

    def close(group: int, first_bin: int, held: list[pa.RecordBatch]):
        t = pa.Table.from_batches(held)
        lengths = t.column("length").to_numpy()
        where, fill, fitted = pack(lengths.tolist(), sizes, cost)
        at = np.array(where, np.int64)
        order = np.argsort(at, kind="stable")
        ends = np.cumsum(lengths[order])
        heads = np.searchsorted(at[order], np.arange(len(fill)))
        before = ends - lengths[order]
        offset = np.empty(len(at), np.int64)
        offset[order] = before - before[heads][at[order]]
        columns = [t.column(c) for c in ("key", "piece", "start", "length")] + [pa.array((group << 32) + first_bin + at), pa.array(np.array(fitted, np.int32)[at]), pa.array(offset)]
        return pa.table(columns, schema=into).to_batches(), first_bin + len(fill)

    def run(batches):
        at, held, size, first = None, [], 0, 0
        for b in batches:
            g = b.column("group").to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(g)) + 1).tolist(), len(g)]
            for a, z in zip(cuts, cuts[1:]):
                while a < z:
                    if at != g[a] or size >= 2 * group_pieces:
                        if held:
                            out, first = close(int(at), first, held)
                            yield from out
                        first = first if at == g[a] else 0
                        at, held, size = g[a], [], 0
                    take = min(z - a, 2 * group_pieces - size)
                    held.append(b.slice(a, take))
                    size, a = size + take, a + take
        if held:
            yield from close(int(at), first, held)[0]

    return dealt.mapInArrow(run, schema).withColumnRenamed("key", key)
