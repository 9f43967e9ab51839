"""Mixing sources to target weights by Pareto order sampling (DataFrame functions only).

Every source gets a target size.  A document's expected number of copies is the
target over the source's size, times its own relative weight; whole copies are
certain, the fraction is its inclusion probability p.  Documents are ranked by
Pareto order, random odds u/(1-u) over inclusion odds p/(1-p), and taken in that
order until the source's remaining size is met as nearly as whole documents allow.

The running size over the order is found in two levels so that no task holds a
whole source: sizes are first summed in fixed cells of the rank, the cell where
the target falls is located from those sums, and only the rows of that cell are
ranked one by one.

Defined results: a null source is a source of its own, last in order; null and
empty texts have size 0 and are never repeated by chance; rows that agree in key
and text share their random number, ties between them are broken by row order and
change no total; an empty table gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tjoin.llm.common import WORD, Scratch, free_name, text_of

#: Cells of the rank in which sizes are summed first.
CELLS = 1 << 14


def word_count(column: str = "text") -> Column:
    return F.size(F.regexp_extract_all(text_of(column), F.lit(f"({WORD})"), F.lit(1))).cast("long")


def uniform(key: str, seed: str) -> Column:
    """In (0, 1), from 52 bits of a digest; the same in every run and engine."""
    digest = F.md5(F.concat(F.lit(seed), F.coalesce(F.col(key).cast("string"), F.lit("")).cast("string")).cast("binary"))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("long").cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))


def source_targets(sizes: DataFrame, max_epochs: float = 3.0, weights: tuple[int, ...] = (1, 2, 3), total_share: float = 1.0) -> DataFrame:
    """Targets from a table (source, source_size) of one row a source.

    Weights repeat over the sources by code point, null last.  A target stops at
    ``max_epochs`` times its source; what is over is dealt again by weight.  The
    level at which that settles is found directly: with sources sorted by cap over
    weight, the level after capping the first k is what is left over the weights
    left, and the right k is the first whose level stays under the next cap.
    The table has one row a source, so windows over all of it are small.
    """
    order = Window.orderBy(F.col("source").asc_nulls_last())
    w = F.element_at(F.array(*[F.lit(int(x)) for x in weights]), ((F.row_number().over(order) - 1) % len(weights) + 1).cast("int"))
    total = Window.partitionBy()
    by_cap = Window.orderBy("ratio", "source_size", F.col("source").asc_nulls_last())
    before = by_cap.rowsBetween(Window.unboundedPreceding, -1)
    t = sizes.withColumn("w", w.cast("double")).withColumn("cap", F.lit(float(max_epochs)) * F.col("source_size"))
    t = t.withColumn("ratio", F.col("cap") / F.col("w"))
    t = t.withColumn("left_size", F.lit(float(total_share)) * F.sum("source_size").over(total) - F.coalesce(F.sum("cap").over(before), F.lit(0.0)))
    t = t.withColumn("left_weight", F.sum("w").over(total) - F.coalesce(F.sum("w").over(before), F.lit(0.0)))
    t = t.withColumn("level_here", F.col("left_size") / F.col("left_weight"))
    level = F.min(F.when(F.col("level_here") <= F.col("ratio"), F.struct("ratio", "level_here"))).over(total)["level_here"]
    level = F.coalesce(level, F.lit(float("inf")))
    return t.select("source", "source_size", F.least(level * F.col("w"), F.col("cap")).alias("target"))


def mix(
    docs: DataFrame,
    size: Column,
    key: str = "doc_id",
    source: str = "source",
    weight: Column | None = None,
    seed: str = "mix",
    targets: DataFrame | None = None,
    draw: Column | None = None,
    **target_options,
) -> DataFrame:
    """(key, source, size, source_size, target, copies, taken) for every row of ``docs``.

    ``weight`` makes inclusion unequal within a source: expected copies are the
    source's rate times weight over the source's size-weighted mean weight.  Copies never
    exceed the ceiling of the expected number.  ``draw`` replaces the random numbers, which
    otherwise come from the key.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "mix")
    rows = scratch.write(
        docs.select(
            F.col(key).alias("key"),
            F.col(source).cast("string").alias("source"),
            size.alias("size"),
            (F.lit(1.0) if weight is None else weight.cast("double")).alias("weight"),
            (uniform(key, seed) if draw is None else draw).alias("u"),
        )
    )
    sums = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum(F.col("size") * F.col("weight")).alias("weighted"))
    sums = scratch.write(sums)
    plan = source_targets(sums.select("source", "source_size"), **target_options) if targets is None else targets
    sums = sums.alias("s").join(plan.alias("t"), F.col("s.source").eqNullSafe(F.col("t.source")))
    sums = scratch.write(sums.select("s.source", "s.source_size", "s.weighted", "t.target"))
    # one row a source: a sort-merge join lets Spark split a hot source, a small table is broadcast
    r = rows.alias("r").join(sums.alias("s"), F.col("r.source").eqNullSafe(F.col("s.source")))
    expected = F.when(F.col("s.weighted") > 0, F.col("s.target") / F.col("s.weighted") * F.col("r.weight")).otherwise(0.0)
    r = r.select("r.key", "r.source", "r.size", "r.u", "s.source_size", "s.target", expected.alias("expected"))
    r = r.withColumn("whole", F.floor("expected")).withColumn("p", F.col("expected") - F.col("whole"))
    # q = odds(u) / odds(p); v = q / (1 + q) has the same order and lies in [0, 1]
    q = (F.col("u") * (1 - F.col("p"))) / ((1 - F.col("u")) * F.col("p"))
    r = r.withColumn("v", F.when((F.col("p") > 0) & (F.col("size") > 0), q / (1 + q)))
    cell = F.least(F.floor(F.col("v") * CELLS), F.lit(CELLS - 1)).cast("int")
    ranked = scratch.write(r.withColumn("cell", cell).withColumn("tie", F.monotonically_increasing_id()))

    cells = ranked.groupBy("source", "cell").agg(F.sum("size").alias("cell_size"), F.sum(F.col("whole") * F.col("size")).alias("certain"), F.first("target").alias("target"))
    whole = Window.partitionBy("source")
    upto = whole.orderBy(F.col("cell").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    cells = cells.withColumn("rest", F.col("target") - F.sum("certain").over(whole))
    cells = cells.withColumn("after", F.sum(F.when(F.col("cell").isNotNull(), F.col("cell_size")).otherwise(0)).over(upto))
    cells = cells.filter(F.col("cell").isNotNull()).select("source", "cell", "rest", (F.col("after") - F.col("cell_size")).alias("before"), "after")
    # all of a cell is in if the target lies behind it, none if before it
    cells = scratch.write(cells)
    edge = cells.filter((F.col("before") < F.col("rest")) & (F.col("after") > F.col("rest")))
    within = Window.partitionBy("source", "cell").orderBy("v", F.col("key").asc_nulls_last(), "tie").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    cut = ranked.alias("r").join(edge.alias("c"), F.col("r.source").eqNullSafe(F.col("c.source")) & (F.col("r.cell") == F.col("c.cell")))
    cut = cut.select("r.tie", "r.source", "r.cell", "r.key", "r.v", "r.size", "c.rest", "c.before")
    cut = cut.withColumn("upto", F.col("before") + F.sum("size").over(within))
    # the document at the edge is taken if that comes nearer
    cut = cut.filter(F.abs(F.col("upto") - F.col("rest")) <= F.abs(F.col("rest") - (F.col("upto") - F.col("size")))).select("tie", F.lit(1).alias("extra"))
    full = cells.filter(F.col("after") <= F.col("rest")).select(F.col("source").alias("f_source"), F.col("cell").alias("f_cell"), F.lit(1).alias("all_of_it"))
    out = ranked.join(cut, "tie", "left").join(full, F.col("source").eqNullSafe(F.col("f_source")) & (F.col("cell") == F.col("f_cell")), "left")
    copies = F.col("whole") + F.greatest(F.coalesce("extra", F.lit(0)), F.coalesce("all_of_it", F.lit(0)))
    return out.select(
        F.col("key").alias(key), F.col("source"), "size", "source_size", "target", copies.cast("int").alias("copies"), (copies * F.col("size")).cast("long").alias("taken")
    )


def mix_documents(docs: DataFrame, size: Column, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The mix itself: every row as often as it has copies, with its own columns.

    Copies of rows that agree in key and text are dealt evenly among them.
    """
    scratch = Scratch(docs.sparkSession, "mixed")
    own, of, n, rows, total, copy = (free_name(docs, f"mix_{c}") for c in ("own", "of", "n", "rows", "total", "copy"))
    tagged = docs.withColumn(own, F.struct(F.col(f"`{key}`").alias("k"), F.xxhash64(F.col(f"`{text}`")).alias("x")))
    got = mix(tagged, size, key=own, draw=uniform(key, options.pop("seed", "mix")), **options)
    dealt = got.groupBy(F.col(own).alias(of)).agg(F.sum("copies").alias(total), F.count("*").alias(rows)).filter(F.col(total) > 0)
    met = tagged.join(scratch.write(dealt), F.col(own).eqNullSafe(F.col(of)))
    nth = F.row_number().over(Window.partitionBy(of).orderBy(F.lit(0))) - 1
    single = met.filter(F.col(rows) == 1).withColumn(n, F.col(total))
    several = met.filter(F.col(rows) > 1).withColumn(n, F.floor(F.col(total) / F.col(rows)) + (nth < F.col(total) % F.col(rows)).cast("int"))
    out = single.unionByName(several).filter(F.col(n) > 0)
    return out.select(*[F.col(f"`{c}`") for c in docs.columns], F.explode(F.sequence(F.lit(1), F.col(n).cast("int"))).alias(copy)).drop(copy)
