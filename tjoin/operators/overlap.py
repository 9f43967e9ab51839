"""Binary temporal joins: pairs that agree on a key and share an instant."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from tjoin.functions.intervals import all_of, slab_of, slabs
from tjoin.model import HI, LO, TemporalRelation
from tjoin.operators.transforms import merge_intervals, shrink, unshrink

#: Rows and bytes of a broadcast side; its size is measured before the hint is given.
BROADCAST_ROWS, BROADCAST_BYTES = 200_000, 64 << 20


def _small(df: DataFrame) -> bool:
    """Whether a table is within both bounds; no more than the bound's rows are read."""
    some = df.limit(BROADCAST_ROWS + 1)
    width = sum((F.coalesce(F.octet_length(F.col(f.name)), F.lit(0)) if f.dataType.typeName() in ("string", "binary") else F.lit(16)) for f in df.schema.fields)
    got = some.agg(F.count("*").alias("n"), F.sum(width.cast("long")).alias("b")).first()
    return got["n"] <= BROADCAST_ROWS and (got["b"] or 0) <= BROADCAST_BYTES


def _prepared(left: TemporalRelation, right: TemporalRelation, on):
    on = tuple(a for a in left.attrs if a in right.attrs) if on is None else tuple(on)
    own = [a for a in right.attrs if a not in on]
    r = right.df.select(*[F.col(a).alias(f"_r_{a}") for a in on], *own, F.col(LO).alias("_r_lo"), F.col(HI).alias("_r_hi"))
    same = [F.col(a) == F.col(f"_r_{a}") for a in on]
    meet = [] if left.timeless or right.timeless else [F.col(LO) <= F.col("_r_hi"), F.col("_r_lo") <= F.col(HI)]
    return on, own, r, same, meet


def _result(df: DataFrame, left: TemporalRelation, own: list[str], both_timeless: bool) -> TemporalRelation:
    attrs = (*left.attrs, *own)
    out = df.select(*attrs, F.greatest(LO, "_r_lo").alias("_lo"), F.least(HI, "_r_hi").alias("_hi"))
    return TemporalRelation(out.select(*attrs, F.col("_lo").alias(LO), F.col("_hi").alias(HI)), attrs, both_timeless)


def overlap_join(left: TemporalRelation, right: TemporalRelation, on=None, tau: int = 0, method: str = "plain", width: int | None = None) -> TemporalRelation:
    """Pairs with equal ``on`` (by default all shared attributes) that are valid together for tau.

    plain: equality keys with the time test as a residual; broadcast: the same, the right side
    sent to every executor if it is small enough; slab: keys widened by the slabs of time that an
    interval touches, each pair kept in the slab of its first common instant only; dyadic:
    intervals as dyadic cells, for lengths that vary much; scan: a forward scan per key.
    """
    a, b = shrink(left, tau), shrink(right, tau)
    on, own, r, same, meet = _prepared(a, b, on)
    timeless = left.timeless and right.timeless
    if method == "slab" and meet:
        out = _slab(a, r, same, meet, width or slab_width(a, b))
    elif method in ("dyadic", "scan") and meet:
        return unshrunk((scan_pair if method == "scan" else dyadic_pair)(a, b, on), tau)
    else:
        if method == "broadcast" and _small(b.df):
            r = F.broadcast(r)
        elif method not in ("plain", "broadcast", "slab", "dyadic", "scan"):
            raise ValueError(f"method={method!r}")
        out = a.df.join(r, all_of(same + meet)) if same or meet else a.df.crossJoin(r)
    return unshrunk(_result(out, a, own, timeless), tau)


def unshrunk(rel: TemporalRelation, tau: int) -> TemporalRelation:
    return rel if rel.timeless else TemporalRelation(unshrink(rel.df, tau), rel.attrs)


def slab_width(*rels: TemporalRelation) -> int:
    """About the third quartile of the lengths, so an interval touches two slabs mostly."""
    df = rels[0].df.select(LO, HI)
    for r in rels[1:]:
        df = df.unionByName(r.df.select(LO, HI))
    q = df.agg(F.percentile_approx(F.col(HI) - F.col(LO), 0.75, 1000)).first()[0]
    return max(int(q or 0), 1)


def _slab(a: TemporalRelation, r: DataFrame, same, meet, width: int) -> DataFrame:
    left = a.df.withColumn("_slab", F.explode(slabs(LO, HI, width)))
    right = r.withColumn("_r_slab", F.explode(slabs("_r_lo", "_r_hi", width)))
    first = slab_of(F.greatest(LO, "_r_lo"), width) == F.col("_slab")
    return left.join(right, all_of([*same, F.col("_slab") == F.col("_r_slab"), *meet, first]))


#: Pairs that a scan passes on at a time.
SCAN_PAIRS = 1 << 16

Indexes = Iterator[tuple[np.ndarray, np.ndarray]]


def _starts_within(a_lo, a_hi, b_lo, strict: bool) -> Indexes:
    """Indexes (i, j): b starts within a; strict leaves out equal starts.  The starts are in order."""
    first = np.searchsorted(b_lo, a_lo, "right" if strict else "left")
    n = np.maximum(np.searchsorted(b_lo, a_hi, "right") - first, 0)
    yield from _ranges(first, n)


def _ranges(first, n) -> Indexes:
    """Indexes (i, j) for all j of ranges, some ranges at a time."""
    upto, at = np.cumsum(n), 0
    while at < len(n):
        before = int(upto[at - 1]) if at else 0
        end = max(at + 1, int(np.searchsorted(upto, before + SCAN_PAIRS, "right")))
        k = n[at:end]
        i = np.repeat(np.arange(at, end), k)
        yield i, np.arange(len(i)) - np.repeat(np.cumsum(k) - k, k) + first[i]
        at = end


def _starts_in_cells(a_lo, a_hi, b_lo, strict: bool) -> Indexes:
    """The same by dyadic cells: a cell of a's cover against the cells of its level around b's starts."""
    lo, hi, level = a_lo.copy(), a_hi + 1, 0
    while len(some := np.flatnonzero(lo < hi)):
        size = 1 << level
        around = b_lo >> level
        odd = some[(lo[some] >> level) & 1 == 1]
        cover = [(odd, lo[odd] >> level)]
        lo[odd] += size
        some = some[lo[some] < hi[some]]
        odd = some[(hi[some] >> level) & 1 == 1]
        hi[odd] -= size
        cover.append((odd, hi[odd] >> level))
        of, cell = (np.concatenate(x) for x in zip(*cover, strict=True))
        first = np.searchsorted(around, cell, "left")
        for i, j in _ranges(first, np.searchsorted(around, cell, "right") - first):
            i = of[i]
            if strict:
                later = b_lo[j] > a_lo[i]
                i, j = i[later], j[later]
            yield i, j
        level += 1


def scan_pair(left: TemporalRelation, right: TemporalRelation, on) -> TemporalRelation:
    """Forward scan per key: sort both sides by start; each row meets the rows of the other
    side that start while it is valid.  Found by binary search on the sorted starts.

    A task scans the keys of a batch of sorted rows at once and holds the rows of one key besides; its pairs are
    passed on as they are found.
    """
    return _by_key(left, right, on, _starts_within)


def dyadic_pair(left: TemporalRelation, right: TemporalRelation, on) -> TemporalRelation:
    """Two intervals meet iff one of them holds the start of the other.

    One side gives the cells of its cover, the other the cells of all levels around its start: an instant
    lies in one cell of a cover at most, so a pair is found once; of equal starts the first pass has it.
    Cells are of the order of a batch's times; they are made where a key's rows are, so only rows are shuffled.
    Without a key, rows are dealt by stretches of time with about equally many starts: a row is a cover in all
    that it touches, a start in its own.
    """
    if on:
        return _by_key(left, right, on, _starts_in_cells)
    parts = int(left.df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    starts = left.df.select(LO).unionByName(right.df.select(LO))
    steps = starts.agg(F.percentile_approx(LO, [i / parts for i in range(1, parts)] or [0.5], 10_000)).first()[0] or []
    bounds = F.array(*[F.lit(x).cast("long") for x in sorted(set(steps))]) if steps else F.array().cast("array<bigint>")
    stretch = lambda t: F.size(F.filter(bounds, lambda x: x <= F.col(t)))
    dealt = lambda rel: TemporalRelation(rel.df.filter(F.col(LO) <= F.col(HI)).withColumn("_part", F.explode(F.sequence(stretch(LO), stretch(HI)))).withColumn("_own", F.col("_part") == stretch(LO)), (*rel.attrs, "_part", "_own"))
    found = _by_key(dealt(left), dealt(right).rename((*right.attrs, "_part", "_r_own")), ("_part",), _starts_in_cells, ("_own", "_r_own"))
    attrs = (*left.attrs, *right.attrs)
    return TemporalRelation(found.df.select(*attrs, LO, HI), attrs)


def _by_key(left: TemporalRelation, right: TemporalRelation, on, search: Callable, own_starts: tuple[str, str] | None = None) -> TemporalRelation:
    """Pairs per key by a search for starts within intervals; ``own_starts`` names columns that tell which rows count as starts."""
    on = tuple(on)
    own = [a for a in right.attrs if a not in on]
    attrs = (*left.attrs, *own)
    schema = _result(left.df.join(right.df.select(*own, F.col(LO).alias("_r_lo"), F.col(HI).alias("_r_hi")), F.lit(False)), left, own, False).df.schema
    into = to_arrow_schema(schema)
    mine, theirs = [a for a in left.attrs if a not in on], list(left.attrs)

    def side(rel: TemporalRelation, number: int) -> DataFrame:
        other = own if number == 0 else mine
        types = {a: (right if number == 0 else left).df.schema[a].dataType for a in other}
        return rel.df.select(F.lit(number).alias("_side"), *on, *[F.lit(None).cast(types[a]).alias(a) if a in types else F.col(a) for a in (*mine, *own)], LO, HI)

    def changes(t: pa.Table) -> np.ndarray:
        """Where a key begins, in sorted rows."""
        new = np.zeros(t.num_rows, bool)
        new[:1] = True
        for c in on:
            codes = t.column(c).combine_chunks().dictionary_encode()
            codes = (codes.combine_chunks() if isinstance(codes, pa.ChunkedArray) else codes).indices.to_numpy()
            new[1:] |= codes[1:] != codes[:-1]
        return new

    def pairs(t: pa.Table) -> Iterator[pa.RecordBatch]:
        """All pairs of whole keys; starts and ends become numbers that grow with key and time."""
        key = np.cumsum(changes(t))
        times = np.unique(np.concatenate([t.column(c).to_numpy() for c in (LO, HI)]))
        bits = len(times).bit_length()  # a key's times are whole cells
        rank = {c: (key << bits) + np.searchsorted(times, t.column(c).to_numpy()) for c in (LO, HI)}
        side = t.column("_side").to_numpy()
        li, ri = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
        l, r = t.take(pa.array(li)).combine_chunks(), t.take(pa.array(ri)).combine_chunks()  # noqa: E741
        a, b, c, d = (x.column(y).to_numpy() for x, y in ((l, LO), (l, HI), (r, LO), (r, HI)))
        for i, j in some(rank, li, ri, t):
            columns = [l.column(x).take(pa.array(i)).combine_chunks() for x in theirs] + [r.column(x).take(pa.array(j)).combine_chunks() for x in own]
            columns = [x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x for x in columns]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(np.maximum(a[i], c[j])), pa.array(np.minimum(b[i], d[j]))], schema=into)

    def some(rank, li, ri, t: pa.Table) -> Indexes:
        """Indexes of pairs, in pieces that are not small."""
        ii, jj, n = [], [], 0
        for mine, other, strict in ((li, ri, False), (ri, li, True)):
            starts = np.arange(len(other))
            if own_starts:
                starts = np.flatnonzero(t.column(own_starts[0 if strict else 1]).to_numpy()[other])
            for one, two in search(rank[LO][mine], rank[HI][mine], rank[LO][other][starts], strict):
                two = starts[two]
                ii.append(two if strict else one)
                jj.append(one if strict else two)
                n += len(one)
                if n >= SCAN_PAIRS:
                    yield np.concatenate(ii), np.concatenate(jj)
                    ii, jj, n = [], [], 0
        if n:
            yield np.concatenate(ii), np.concatenate(jj)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []  # rows of a key that may go on
        for batch in batches:
            if not batch.num_rows:
                continue
            t = pa.Table.from_batches([batch])
            goes_on = bool(held) and not changes(pa.concat_tables([held[-1].slice(held[-1].num_rows - 1), t.slice(0, 1)]))[1]
            at = int(np.flatnonzero(changes(t))[-1])
            if held and not goes_on:
                yield from pairs(pa.concat_tables(held))
                held = []
            if at:
                yield from pairs(pa.concat_tables([*held, t.slice(0, at)]))
                held = []
            held.append(t.slice(at))
        if held:
            yield from pairs(pa.concat_tables(held))

    both = side(left, 0).unionByName(side(right, 1)).filter(all_of([F.col(LO) <= F.col(HI), *(F.col(c).isNotNull() for c in on)]))
    dealt = both.repartition(*on) if on else both.repartition(1)
    return TemporalRelation(dealt.sortWithinPartitions(*on, "_side", LO).mapInArrow(scan, schema), attrs)


def interval_join(left: TemporalRelation, right: TemporalRelation, tau: int = 0, method: str = "slab", width: int | None = None) -> TemporalRelation:
    """Pairs that share an instant, whatever their attributes."""
    return overlap_join(left, right, (), tau, method, width)


def overlap_semi(left: TemporalRelation, right: TemporalRelation, on=None, tau: int = 0) -> TemporalRelation:
    """Rows of the left that meet some row of the right; the right's timeline per key is merged first."""
    return _filtering(left, right, on, tau, "left_semi")


def overlap_anti(left: TemporalRelation, right: TemporalRelation, on=None, tau: int = 0) -> TemporalRelation:
    """Rows of the left that meet no row of the right."""
    return _filtering(left, right, on, tau, "left_anti")


def _filtering(left, right, on, tau, how):
    a, b = shrink(left, tau), shrink(right, tau)
    on = tuple(x for x in left.attrs if x in right.attrs) if on is None else tuple(on)
    line = TemporalRelation(merge_intervals(b.df, on).select(*on, LO, HI), on)
    _, _, r, same, meet = _prepared(TemporalRelation(a.df, a.attrs), line, on)
    # rows too short for tau meet nothing: they are tested on their shrunk interval, kept with their own
    rows = left.df.withColumn("_hi", F.col(HI) - F.lit(0 if left.timeless else tau)).withColumn("_lo", F.col(LO))
    test = [F.col("_lo") <= F.col("_r_hi"), F.col("_r_lo") <= F.col("_hi"), F.col("_lo") <= F.col("_hi")]
    return left.with_df(rows.join(r, all_of(same + test), how))


def overlap_outer(left: TemporalRelation, right: TemporalRelation, on=None) -> DataFrame:
    """Every row of the left, with its partners or nulls; whole rows, not the fragments left over."""
    on, own, r, same, meet = _prepared(left, right, on)
    out = left.df.join(r, all_of(same + meet), "left")
    none = F.col("_r_lo").isNull()
    return out.select(*left.attrs, *own, F.when(none, F.col(LO)).otherwise(F.greatest(LO, "_r_lo")).alias("_lo"), F.when(none, F.col(HI)).otherwise(F.least(HI, "_r_hi")).alias("_hi"), (~none).alias("matched")).withColumnsRenamed({"_lo": LO, "_hi": HI})


def asof_join(left: DataFrame, right: DataFrame, on, left_time: str, right_time: str, columns) -> DataFrame:
    """Each left row with ``columns`` of the latest right row not after it, by one sorted pass per key."""
    on, columns = list(on), list(columns)
    tag = F.struct(*[F.col(c) for c in columns])
    kept = [c for c in left.columns if c not in columns]
    l = left.select(*[F.col(c) for c in on], F.struct(*kept).alias("_l"), F.lit(None).cast(right.select(tag.alias("x")).schema["x"].dataType).alias("_r"), F.col(left_time).alias("_t"), F.lit(1).alias("_side"))  # noqa: E741
    r = right.select(*on, F.lit(None).cast(l.schema["_l"].dataType).alias("_l"), tag.alias("_r"), F.col(right_time).alias("_t"), F.lit(0).alias("_side"))
    w = Window.partitionBy(*on).orderBy("_t", "_side", "_r").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = l.unionByName(r).withColumn("_r", F.last("_r", ignorenulls=True).over(w)).filter("_side = 1")
    return both.select(*[F.col(f"_l.{c}").alias(c) for c in kept], *[F.col(f"_r.{c}").alias(c) for c in columns])
