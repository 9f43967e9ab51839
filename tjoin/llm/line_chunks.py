"""Line dedup by content-defined chunks (DataFrame functions only).

A text's lines are hashed; a rolling hash over the last line hashes ends a chunk
where it is divisible by a parameter, so boundaries depend on the lines nearby and
shift with them.  Chunks of several lines that occur more than once in the corpus,
compared byte for byte, are removed but for their first occurrence (by key, then
content, then line).

Chunks are counted by 128-bit hashes.  The bytes of chunks that may repeat, and only
of those, are then grouped by hash: least and greatest chunk agree unless two different
chunks share a hash, in which case these are grouped by their bytes.  Both are grouped
minima, so a chunk that many documents share is reduced before it is shuffled.  Texts
are shuffled once at most, and only those that lose lines; what tells them apart
beforehand is a bitmap of fixed size.

Defined results: a null text stays null and has no lines; an empty text has one empty
line; rows that agree in key and text are one document and keep or lose the same lines
(texts are told apart by 128 bits of hash); null keys come last in the order; single lines
are never removed unless ``extend`` is set; an empty table gives an empty table.  A text
that loses all its lines becomes empty.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tjoin.llm.common import WORD, Scratch, filter_of, flagged, free_name


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluate ``value`` once for all its uses in ``body``."""
    return F.element_at(F.transform(F.array(value), body), 1)


def line_hash(line: Column) -> Column:
    """28 bits of a digest that any engine has."""
    return F.conv(F.substring(F.md5(line.cast("binary")), 1, 7), 16, 10).cast("long")


def chunk_spans(lines: Column, window: int, divisor: int) -> Column:
    """Array of (start, end) line numbers, end included."""

    def spans(hashes: Column) -> Column:
        def rolling(i: Column) -> Column:
            total = F.coalesce(F.get(hashes, i), F.lit(0))
            for k in range(1, window):
                total = total + F.coalesce(F.get(hashes, i - k), F.lit(0)) * F.lit(31**k)
            return total

        last = F.size(hashes) - 1
        ends = F.filter(F.sequence(F.lit(0), last), lambda i: (i == last) | (rolling(i) % F.lit(divisor) == 0))
        return _let(ends, lambda e: F.transform(e, lambda x, j: F.struct(F.coalesce(F.get(e, j - 1) + 1, F.lit(0)).alias("start"), x.alias("end"))))

    return _let(F.transform(lines, line_hash), spans)


def chunks_of(text: Column, window: int, divisor: int, long_line: int | None = None) -> Column:
    """Array of (start, end, chunk) of the chunks of at least two lines, and of every line of over ``long_line`` words."""

    def spans(lines: Column) -> Column:
        several = F.filter(chunk_spans(lines, window, divisor), lambda s: s["end"] > s["start"])
        if long_line is None:
            return several
        long = F.filter(F.sequence(F.lit(0), F.size(lines) - 1), lambda i: F.regexp_count(F.get(lines, i), F.lit(WORD)) > long_line)
        return F.concat(several, F.transform(long, lambda i: F.struct(i.alias("start"), i.alias("end"))))

    return _let(
        F.split(text, "\n", -1),
        lambda lines: F.transform(
            spans(lines),
            lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.array_join(F.slice(lines, s["start"] + 1, s["end"] - s["start"] + 1), "\n").alias("chunk")),
        ),
    )


#: What tells documents apart beside their key: 128 bits of hash of the text.
DOC = ("k", "x", "y")


def _doc(key: str, text: Column) -> list[Column]:
    return [F.col(key).alias("k"), F.xxhash64(text).alias("x"), F.xxhash64(F.lit(11), text).alias("y")]


def _same_doc(left: str, right: str, names=DOC) -> Column:
    return F.col(f"{left}.k").eqNullSafe(F.col(f"{right}.{names[0]}")) & (F.col(f"{left}.x") == F.col(f"{right}.{names[1]}")) & (F.col(f"{left}.y") == F.col(f"{right}.{names[2]}"))


def merged_spans(spans: DataFrame, scratch: Scratch) -> DataFrame:
    """(k, x, y, spans) from rows (k, x, y, start, end): disjoint spans of each document in order."""
    order = Window.partitionBy(*DOC).orderBy("start", "end")
    seen = F.max("end").over(order.rowsBetween(Window.unboundedPreceding, -1))
    rows = spans.select(*DOC, "start", "end").distinct().withColumn("new", F.when(seen.isNull() | (F.col("start") > seen + 1), 1).otherwise(0))
    rows = rows.withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    runs = rows.groupBy(*DOC, "run").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    return scratch.write(runs.groupBy(*DOC).agg(F.sort_array(F.collect_list(F.struct("start", "end"))).alias("spans")))


def _without(text: Column, spans: Column) -> Column:
    """The lines outside of disjoint spans in order, by slices, so the work is linear in lines and spans."""

    def kept(lines: Column) -> Column:
        starts = F.concat(F.array(F.lit(0)), F.transform(spans, lambda s: s["end"] + 1))
        ends = F.concat(F.transform(spans, lambda s: s["start"]), F.array(F.size(lines)))
        return F.array_join(F.flatten(F.zip_with(starts, ends, lambda a, b: F.slice(lines, a + 1, b - a))), "\n")

    return _let(F.split(text, "\n", -1), kept)


def repeats(docs: DataFrame, key: str, body: Column, window: int, divisor: int, long_line: int | None, scratch: Scratch) -> DataFrame:
    """(k, x, y, start, end, first): chunks that equal an earlier one byte for byte, and the place (no_key, k, x, y, start) of the first."""
    hashes = [F.xxhash64("c.chunk").alias("a"), F.xxhash64(F.lit(7), "c.chunk").alias("b")]
    chunks = docs.select(*_doc(key, body), F.explode(chunks_of(body, window, divisor, long_line)).alias("c"))
    found = scratch.write(chunks.select(*DOC, "c.start", "c.end", *hashes))
    place = F.struct(F.col("k").isNull().alias("no_key"), *DOC, "start")
    firsts = found.groupBy("a", "b").agg(F.count("*").alias("n"), F.min(place).alias("first")).filter("n > 1").select("a", "b", "first")
    firsts = scratch.write(firsts)
    # the proof: a hash whose least and greatest chunk are the same bytes stands for one chunk
    only = flagged(chunks.select("c", *hashes), F.col("a"), scratch.write(filter_of(firsts, F.col("a"))), "again").filter("again")
    span = only.groupBy("a", "b").agg(F.min("c.chunk").alias("low"), F.max("c.chunk").alias("high"))
    doubtful = scratch.write(span.filter("low <> high").select("a", "b"))
    some = doubtful.limit(1).count() > 0
    if some:
        firsts = firsts.join(doubtful.hint("merge"), ["a", "b"], "left_anti")
    again = found.join(firsts.hint("merge"), ["a", "b"]).filter(~place.eqNullSafe(F.col("first"))).select(*DOC, "start", "end", "first")
    if some:  # different chunks of one hash: by their bytes
        pieces = chunks.select(*DOC, "c.start", "c.end", "c.chunk", *hashes).join(doubtful.hint("merge"), ["a", "b"], "left_semi")
        pieces = scratch.write(pieces.select(*DOC, "start", "end", "chunk"))
        by_bytes = pieces.groupBy("chunk").agg(F.min(place).alias("first"))
        again = again.unionByName(pieces.join(by_bytes, "chunk").filter(~place.eqNullSafe(F.col("first"))).select(*DOC, "start", "end", "first"))
    return scratch.write(again)


#: Lines looked at first when a repeat is grown; where they all agree, the rest is looked at too.
NEAR_LINES = 64


def _same_ahead(a: Column, b: Column) -> Column:
    """How many lines two arrays have in common from their start."""
    return (F.array_position(F.array_append(F.zip_with(a, b, lambda u, v: u.eqNullSafe(v)), F.lit(False)), False) - 1).cast("int")


def _agree(a: Column, b: Column, i: Column, j: Column, most: Column) -> Column:
    """How many lines from ``a[i]`` and ``b[j]`` on agree, ``most`` at most."""
    n = F.least(most, F.size(a) - i, F.size(b) - j)
    upto = lambda m: _same_ahead(F.slice(a, i + 1, m), F.slice(b, j + 1, m))
    near = F.least(n, F.lit(NEAR_LINES))
    return F.when(n <= 0, 0).otherwise(_let(upto(near), lambda k: F.when((k < near) | (n <= NEAR_LINES), k).otherwise(upto(n))))


def extended(again: DataFrame, texts: DataFrame, scratch: Scratch) -> DataFrame:
    """(k, x, y, start, end): repeats and what they become when grown line by line while they equal the first occurrence's text.

    A line is only dropped for an equal one at an earlier place, so one copy of it always stays.
    Repeats within one document stay as they are.  A repeat is grown up to the next one that lies as
    far from its first occurrence, so a long passage is compared once, not once for each chunk in it.
    """
    others = ("k0", "x0", "y0")
    far = again.select(*DOC, "start", "end", *[F.col(f"first.{c}").alias(o) for c, o in zip(DOC, others, strict=True)], F.col("first.start").alias("s0"))
    far = far.filter(~(F.col("k").eqNullSafe(F.col("k0")) & (F.col("x") == F.col("x0")) & (F.col("y") == F.col("y0"))))
    spans = F.sort_array(F.collect_set(F.struct("start", "end", "s0")))
    pairs = scratch.write(far.groupBy(*DOC, *others).agg(spans.alias("spans")))
    need = scratch.write(pairs.select(*DOC).union(pairs.select(*others)).distinct())
    asked = flagged(texts, F.col("x"), scratch.write(filter_of(need, F.col("x"))), "asked").filter("asked").drop("asked")
    texts = scratch.write(asked.alias("p").join(need.hint("merge").alias("n"), _same_doc("p", "n"), "left_semi").dropDuplicates(DOC))
    met = pairs.alias("p").join(texts.alias("m").hint("merge"), _same_doc("m", "p")).join(texts.alias("o").hint("merge"), _same_doc("o", "p", others))
    met = met.select(*[F.col(f"p.{c}") for c in DOC], "p.spans", F.split("m.t", "\n", -1).alias("a"), F.split("o.t", "\n", -1).alias("b"))

    def grow(s: Column, i: Column) -> Column:
        shift = lambda u: u["s0"] - u["start"]
        whole, before, after = F.lit((1 << 31) - 1), F.get("spans", i - 1), F.get("spans", i + 1)
        stop = s["end"] + shift(s)  # the last line of the first occurrence
        room = F.when(shift(after) == shift(s), after["start"] - s["end"] - 1).otherwise(whole)
        ahead = _agree(F.col("a"), F.col("b"), s["end"] + 1, stop + 1, room)
        room = F.when(shift(before) == shift(s), s["start"] - before["end"] - 1).otherwise(whole)
        back = _agree(F.col("ra"), F.col("rb"), F.size("a") - s["start"], F.size("b") - s["s0"], room)
        return F.struct((s["start"] - back).alias("start"), (s["end"] + ahead).alias("end"))

    met = met.withColumns({"ra": F.reverse("a"), "rb": F.reverse("b")})
    grown = met.select(*DOC, F.explode(F.array_distinct(F.transform("spans", grow))).alias("s")).select(*DOC, "s.start", "s.end")
    out = scratch.write(again.select(*DOC, "start", "end").unionByName(grown))
    scratch.drop(pairs, need, texts)
    return out


def dedup_lines(docs: DataFrame, key: str = "doc_id", text: str = "text", window: int = 2, divisor: int = 2, extend: bool = False, long_line: int = 50) -> DataFrame:
    """The same rows and columns with repeated chunks removed, and ``removed_lines``.

    With ``extend`` chunks are anchors only: single lines of over ``long_line`` words are anchors
    too, and each repeat is grown to both sides as far as it equals the first occurrence.
    """
    scratch = Scratch(docs.sparkSession, "lines")
    removed = free_name(docs, "removed_lines")
    body = F.col(f"`{text}`").cast("string")
    cut = docs.filter(body.isNotNull() if extend else body.isNotNull() & F.contains(body, F.lit("\n")))
    again = repeats(cut, key, body, window, divisor, long_line if extend else None, scratch)
    drop = merged_spans(extended(again, cut.select(*_doc(key, body), body.alias("t")), scratch) if extend else again, scratch)
    # rows that lose nothing pass by; the others are merged with their spans
    hit, x, y = (free_name(docs, c) for c in ("hit", "x", "y"))
    rows = flagged(docs, F.xxhash64(body), scratch.write(filter_of(drop, F.col("x"))), hit)
    names = [F.col(f"`{c}`") for c in docs.columns]
    whole = rows.filter(~F.col(hit)).select(*names, F.lit(0).cast("long").alias(removed))
    lossy = rows.filter(hit).withColumns({x: F.xxhash64(body), y: F.xxhash64(F.lit(11), body)}).alias("d")
    on = F.col(f"d.`{key}`").eqNullSafe(F.col("s.k")) & (F.col(f"d.{x}") == F.col("s.x")) & (F.col(f"d.{y}") == F.col("s.y"))
    joined = lossy.join(drop.hint("merge").alias("s"), on, "left")
    own = F.col(f"d.`{text}`")
    kept = F.when(F.col("s.spans").isNull(), own).otherwise(_without(own.cast("string"), F.col("s.spans")))
    lost = F.coalesce(F.aggregate("s.spans", F.lit(0), lambda n, s: n + s["end"] - s["start"] + 1), F.lit(0)).cast("long")
    changed = joined.select(*[kept.alias(text) if c == text else F.col(f"d.`{c}`").alias(c) for c in docs.columns], lost.alias(removed))
    return whole.unionByName(changed)
