"""Classification values, transforms, binary joins, aggregates, text form, readers, streams."""

from __future__ import annotations

import random
from fractions import Fraction

import pytest
from helpers import brute_join, listed, random_rows, relations
from pyspark.sql import functions as F

from tjoin.functions import intervals as iv
from tjoin.functions.ticks import from_ticks, threshold, to_ticks
from tjoin.functions.udx import interval_union_agg, max_overlap, register_sql
from tjoin.model import FOREVER_HI, FOREVER_LO, RelationError, TemporalRelation, relation, timeless, validate
from tjoin.operators import overlap, temporal_agg
from tjoin.operators.baselines import best_order, connected_orders
from tjoin.operators.transforms import clip, coalesce, copies, fit_pattern, merge_intervals, ordered_edges, project, shrink, unshrink
from tjoin.plans import hypergraph as hg
from tjoin import metrics
from tjoin.plans.planner import choose, estimate_pairs, explain, recommend, strategy_costs, temporal_join
from tjoin.plans.sqltext import parse, tjoin_sql
from tjoin.sources.readers import noop, read_by_slab, read_relation, row_relation, table_relation, write_by_slab
from tjoin.storage import cut, free_cuts

WIDTHS = {
    "star4": (hg.star(4), 1, 1, 1, 4, 1, 1),
    "five": (hg.five_edge(), 1, 1, 1, 4, 1, 1),
    "line2": (hg.line(2), 1, 1, 1, 2, 1, 1),
    "line3": (hg.line(3), 1, 0, 0, 2, 1, 2),
    "line4": (hg.line(4), 1, 0, 0, 3, 1, 2),
    "line5": (hg.line(5), 1, 0, 0, 3, 1, 2),
    "triangle": (hg.triangle(), 0, 0, 0, Fraction(3, 2), Fraction(3, 2), Fraction(3, 2)),
    "cycle4": (hg.cycle(4), 0, 0, 0, 2, 2, 2),
    "cycle5": (hg.cycle(5), 0, 0, 0, Fraction(5, 2), 2, 2),
    "bowtie": (hg.bowtie(), 0, 0, 0, Fraction(5, 2), Fraction(3, 2), Fraction(3, 2)),
    "linked": (hg.linked_triangles(), 0, 0, 0, 3, Fraction(3, 2), 2),
}


@pytest.mark.parametrize("name", list(WIDTHS))
def test_classes_and_widths(name):
    q, acyclic, hier, r_hier, rho, bag, hwidth = WIDTHS[name]
    assert (hg.is_acyclic(q), hg.is_hierarchical(q), hg.is_r_hierarchical(q)) == (acyclic, hier, r_hier)
    value, weights = hg.cover(q)
    assert value == rho == sum(weights.values())
    assert all(sum(w for n, w in weights.items() if a in q.attrs_of(n)) >= 1 for a in q.attributes)
    assert (hg.bag_width(q)[0], hg.hier_width(q)[0]) == (bag, hwidth)
    assert all(hg.is_decomposition(q, d) for d in hg.decompositions(q))


def test_structure():
    assert hg.find_guarded(hg.line(4)) == hg.line_partition(4)
    assert hg.find_guarded(hg.triangle()) is None
    assert hg.hard_path(hg.star(3)) is None
    assert hg.hard_path(hg.line(3))[1] == ("x2", "x3")
    assert not hg.is_decomposition(hg.line(3), hg.Decomposition((frozenset({"x1", "x2"}), frozenset({"x3", "x4"})), ((0, 1),)))
    assert len(list(hg.counterparts(hg.line(2)))) == 4
    assert hg.is_hierarchical(hg.counterpart(hg.line(2), ["r1", "r2"])) is True
    q = hg.JoinQuery.of({"a": "x y", "b": "y", "c": "y z"})
    assert hg.reduce_query(q)[1] == [("b", "a")]
    assert recommend(hg.star(3))[0] == "star" and recommend(hg.line(3))[0] == "core_interval" and recommend(hg.cycle(4))[0] == "bag_join"
    assert "hard path" in explain(hg.line(3)) and "hard path" not in explain(hg.star(3))


def test_relation_checks(spark):
    df = spark.createDataFrame([(1, 2.0, 3, 4)], "a long, f double, t_lo long, t_hi long")
    with pytest.raises(RelationError):
        relation(df, ("f",))
    with pytest.raises(RelationError):
        relation(df, ("b",))
    with pytest.raises(RelationError):
        validate({"x": TemporalRelation(df.select("a", "t_lo", "t_hi"), ("a",)), "y": TemporalRelation(df.select(F.lit("s").alias("a"), "t_lo", "t_hi"), ("a",))})
    rows = spark.createDataFrame([(1, 5, 3), (None, 1, 2), (2, None, 4), (3, 1, 1)], "a long, t_lo long, t_hi long")
    assert listed(relation(rows, ("a",)).df) == [(3, 1, 1)]
    assert listed(relation(rows, ("a",), null_as="unbounded").df) == [(2, FOREVER_LO, 4), (3, 1, 1)]


def test_toy_chain(spark):
    edges = [("A", "B", 2013, 2016), ("B", "C", 2012, 2016), ("C", "D", 2013, 2015), ("D", "E", 2018, 2019), ("A", "E", 2008, 2009), ("B", "D", 2014, 2017)]
    e = row_relation(spark, ("a", "b"), edges)
    q = hg.line(3)
    rels = {n: e.rename(q.attrs_of(n)) for n in q.names}
    for tau, want in ((0, [("A", "B", "C", "D", 2013, 2015)]), (2, [("A", "B", "C", "D", 2013, 2015)]), (3, [])):
        assert listed(temporal_join(q, rels, tau)) == want


def test_five_edge_example(spark):
    q = hg.five_edge()
    ten, five = (0, 10), (0, 5)
    rows = {
        "r1": [("a1", "b1", *five)],
        "r2": [("a1", "b1", "d1", *ten), ("a1", "b1", "d2", *ten)],
        "r3": [("a1", "b1", "e1", *ten)],
        "r4": [("a1", "c1", "f1", *ten), ("a1", "c1", "f2", *ten), ("a1", "c2", "f1", *ten)],
        "r5": [("a1", "c1", "g1", *ten), ("a1", "c2", "g2", *ten)],
    }
    rels = {n: row_relation(spark, q.attrs_of(n), r) for n, r in rows.items()}
    got = listed(temporal_join(q, rels))
    assert len(got) == 6 and {r[-2:] for r in got} == {five}


def test_sets_shrink_fit(spark):
    r = TemporalRelation(spark.createDataFrame([(1, 1, 3), (1, 2, 5), (1, 6, 7), (1, 9, 9)], "k long, t_lo long, t_hi long"), ("k",))
    assert listed(coalesce(r).df) == [(1, 1, 5), (1, 6, 7), (1, 9, 9)]
    assert listed(coalesce(r, "adjacent").df) == [(1, 1, 7), (1, 9, 9)]
    assert listed(clip(r, 3, 6).df) == [(1, 3, 3), (1, 3, 5), (1, 6, 6)]
    for tau in (0, 1, 3):
        for mode in ("right", "both"):
            assert listed(unshrink(shrink(r, tau, mode).df, tau, mode)) == sorted(x for x in [(1, 1, 3), (1, 2, 5), (1, 6, 7), (1, 9, 9)] if x[2] - x[1] >= tau)
    e = TemporalRelation(spark.createDataFrame([(1, 3, 7), (2, 3, 9)], "k long, t_lo long, t_hi long"), ("k",))
    assert listed(fit_pattern(e, (0, 5), "inside").df) == [(1, 2, 3)]
    assert listed(fit_pattern(e, (0, 5), "covers").df) == [(2, 3, 4)]


@pytest.mark.parametrize("method", ["plain", "broadcast", "slab", "dyadic", "scan"])
def test_binary_methods(spark, method):
    q = hg.line(2)
    rows = random_rows(q, 3, n=25, values=3, ticks=40)
    rows = {n: [(a, b, lo - 15, hi - 15) for a, b, lo, hi in r] for n, r in rows.items()} if method != "dyadic" else rows
    a, b = relations(spark, q, rows).values()
    for tau in (0, 2):
        assert listed(overlap.overlap_join(a, b, None, tau, method, 4).df) == brute_join(q, rows, tau)


def test_semi_anti_outer(spark):
    q = hg.line(2)
    rows = random_rows(q, 9)
    a, b = relations(spark, q, rows).values()
    met = {(r[0], r[1]) for r in brute_join(q, rows)}
    semi, anti = listed(overlap.overlap_semi(a, b).df), listed(overlap.overlap_anti(a, b).df)
    assert sorted(semi + anti) == sorted(rows["r1"]) and not set(semi) & set(anti)
    assert {(r[0], r[1]) for r in semi} <= met
    outer = overlap.overlap_outer(a, b).collect()
    assert sum(r.matched for r in outer) == len(brute_join(q, rows)) and sum(not r.matched for r in outer) == len(anti)


def test_expressions(spark):
    df = spark.createDataFrame([(3, 11), (0, 0), (5, 5), (2, 13)], "a long, b long")
    for a, b, cells in df.select("a", "b", iv.dyadic_cells("a", "b", 6).alias("c")).collect():
        ticks = [t for c in cells for t in range(c.cell << c.level, (c.cell + 1) << c.level)]
        assert sorted(ticks) == list(range(a, b + 1))
    u = spark.createDataFrame([(1, 1, 3), (1, 2, 5), (1, 9, 9), (2, 0, 0)], "k long, lo long, hi long")
    got = {r.k: (r.n, r.c, r.d) for r in u.groupBy("k").agg(interval_union_agg("lo", "hi").alias("u"), max_overlap("lo", "hi").alias("d")).select("k", F.size("u").alias("n"), iv.set_length(F.col("u")).alias("c"), "d").collect()}
    assert got == {1: (2, 4, 2), 2: (1, 0, 1)}
    register_sql(spark)
    assert spark.sql("SELECT t_overlaps(1, 3, 3, 5) AS a, t_slab(-1, 10) AS b").first() == (True, -1)
    assert [r[0] for r in spark.sql("SELECT slab FROM t_slabs(-5, 12, 10)").collect()] == [-1, 0, 1]
    assert threshold("INTERVAL '2' DAY", "minutes") == 2880 and threshold(5) == 5


def test_without_a_key(spark):
    """Merges and counts over no key, in stretches, as one sequence."""
    rng = random.Random(3)
    rows = sorted({(lo, lo + rng.choice([0, 1, 5, 40])) for lo in (rng.randrange(20_000) for _ in range(900))})
    df = spark.createDataFrame(rows, "t_lo long, t_hi long")
    merged: list[list[int]] = []
    for a, b in rows:
        if merged and a <= merged[-1][1]:
            merged[-1][1] = max(b, merged[-1][1])
        else:
            merged.append([a, b])
    assert listed(merge_intervals(df, [])) == [tuple(m) for m in merged]
    depth = [0] * 20_100
    for a, b in rows:
        for t in range(a, b + 1):
            depth[t] += 1
    got = listed(temporal_agg.active_count(df))
    assert [n for a, b, n in got for _ in range(a, b + 1)] == [d for d in depth if d]
    assert all(x[1] < y[0] for x, y in zip(got, got[1:], strict=False))
    none = df.filter("t_lo < 0")
    assert merge_intervals(none, []).count() == temporal_agg.active_count(none).count() == 0


def test_aggregates(spark):
    df = spark.createDataFrame([(1, 0, 4), (1, 2, 6), (1, 9, 9)], "k long, t_lo long, t_hi long")
    assert listed(temporal_agg.active_count(df, ["k"])) == [(1, 0, 1, 1), (1, 2, 4, 2), (1, 5, 6, 1), (1, 9, 9, 1)]
    assert temporal_agg.max_depth(df, ["k"]).first() == (1, 2, 2)
    assert listed(temporal_agg.durability_curve(df, (0, 4, 5))) == [(0, 3), (4, 2), (5, 0)]
    assert [r.durability for r in temporal_agg.top_durable(df, 2).collect()] == [4, 4]


def test_text_form_and_files(spark, tmp_path):
    assert parse("t AS r (a b, c), u (d)") == [("t", "r", [("a", "b"), ("c", "c")]), ("u", "r2", [("d", "d")])]
    with pytest.raises(ValueError, match="cannot read"):
        parse("t (a b c)")
    q = hg.line(2)
    rows = random_rows(q, 4)
    a, b = relations(spark, q, rows).values()
    a.df.createOrReplaceTempView("ta")
    b.df.createOrReplaceTempView("tb")
    assert listed(tjoin_sql(spark, "ta (x1, x2), tb (x2, x3)", 1)) == brute_join(q, rows, 1)
    for fmt in ("parquet", "orc", "csv", "json"):
        a.df.write.format(fmt).save(str(tmp_path / fmt))
        back = read_relation(spark, str(tmp_path / fmt), fmt, ("x1", "x2"), schema=a.df.schema if fmt in ("csv", "json") else None)
        assert listed(back.df) == sorted(rows["r1"])
    write_by_slab(a.df, str(tmp_path / "slabs"), 4, ("x1",))
    got = read_by_slab(spark, str(tmp_path / "slabs"), 4, ("x1", "x2"), (3, 6), longest=5)
    assert listed(got.df) == sorted(r for r in rows["r1"] if r[2] <= 6 and r[3] >= 3)


def test_timeless_relations(spark):
    q = hg.line(3)
    rows = random_rows(q, 8)
    rels = relations(spark, q, rows)
    rels["r3"] = timeless(rels["r3"].df, ("x3", "x4"))
    always = dict(rows, r3=[(*r, FOREVER_LO, FOREVER_HI) for r in {r[:2] for r in rows["r3"]}])
    for strategy in ("auto", "acyclic", "bag_join", "pairwise", "match_then_check"):
        assert listed(temporal_join(q, rels, 1, strategy)) == brute_join(q, always, 1), strategy


def test_streaming_star_equals_batch(spark, tmp_path):
    from tjoin.streaming.windows import run_to_memory, sessions, streaming_star

    q = hg.star(2)
    rows = random_rows(q, 2, n=10)
    flat = [(r[1], k, r[0], r[2], r[3]) for k, n in enumerate(q.names) for r in rows[n]]
    flat.sort(key=lambda r: r[3])
    df = spark.createDataFrame(flat, "y long, leg int, x long, t_lo long, t_hi long").withColumn("at", F.timestamp_seconds(F.col("t_lo") * 60))
    src = str(tmp_path / "in")
    df.filter("t_lo < 6").coalesce(1).write.parquet(src)
    df.filter("t_lo >= 6").coalesce(1).write.mode("append").parquet(src)
    spark.createDataFrame([(99, 0, 0, 500, 500)], "y long, leg int, x long, t_lo long, t_hi long").withColumn("at", F.timestamp_seconds(F.col("t_lo") * 60)).coalesce(1).write.mode("append").parquet(src)
    stream = spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 3).parquet(src)
    got = run_to_memory(streaming_star(stream, 2), "star_out", str(tmp_path / "cp"))
    assert "_late" not in got.columns
    want = sorted((y, x1, x2, a, b) for x1, y, x2, a, b in brute_join(q, rows))
    assert listed(got) == want
    s = run_to_memory(sessions(spark.readStream.schema(df.schema).parquet(src), ["y"], "at", "2 minutes", "0 minutes"), "sess_out", str(tmp_path / "cp2"))
    assert s.count() > 0


def test_streaming_star_counts_late_rows(spark, tmp_path):
    """Rows whose right end the watermark has passed are dropped and counted in the query's progress."""
    from tjoin.streaming.windows import late_rows, streaming_star

    src = str(tmp_path / "in")
    schema = "y long, leg int, x long, t_lo long, t_hi long, m long"

    def add(rows):
        spark.createDataFrame(rows, schema).withColumn("at", F.timestamp_seconds(F.col("m") * 60)).drop("m").coalesce(1).write.mode("append").parquet(src)

    # (root, leg, x, lo, hi, minute of arrival); the watermark runs 10 minutes behind the latest arrival
    add([(1, 0, 5, 0, 100, 100)])
    stream = spark.readStream.schema(spark.read.parquet(src).schema).option("maxFilesPerTrigger", 1).parquet(src)
    q = streaming_star(stream, 2).writeStream.format("memory").queryName("late_out").option("checkpointLocation", str(tmp_path / "cp")).start()
    q.processAllAvailable()
    add([(1, 1, 7, 50, 89, 100), (1, 1, 8, 50, 95, 100), (2, 0, 9, 1, 2, 100)])
    q.processAllAvailable()
    add([(9, 0, 0, 900, 900, 900)])
    q.processAllAvailable()
    q.stop()
    assert listed(spark.table("late_out")) == [(1, 5, 8, 50, 95)]
    assert late_rows(q) == 2


def test_streaming_windows(spark, tmp_path):
    from tjoin.streaming.windows import run_to_memory, stream_overlap, tumbling

    src = str(tmp_path / "in")
    spark.createDataFrame([(1, 0), (1, 30), (1, 70), (2, 61), (1, 100_000)], "k long, s long").withColumn("at", F.timestamp_seconds("s")).coalesce(1).write.parquet(src)
    stream = spark.readStream.schema("k long, s long, at timestamp").parquet(src)
    got = run_to_memory(tumbling(stream, ["k"], "at", "1 minute", "0 minutes"), "tumbling_out", str(tmp_path / "cp"))
    assert sorted((r.k, r.n) for r in got.collect()) == [(1, 1), (1, 2), (2, 1)]
    rows = spark.createDataFrame([(1, 0, 60, 1), (1, 90, 120, 2), (2, 0, 10, 3)], "k long, a long, b long, v long").select("k", F.timestamp_seconds(F.col("a") + 1_000_000).alias("start"), F.timestamp_seconds(F.col("b") + 1_000_000).alias("end"), "v")
    rows.coalesce(1).write.parquet(str(tmp_path / "two"))
    read = lambda: spark.readStream.schema(rows.schema).parquet(str(tmp_path / "two"))
    got = run_to_memory(stream_overlap(read(), read(), "k", "10 minutes"), "overlap_out", str(tmp_path / "cp2"))
    assert sorted((r.v, r.r_v) for r in got.collect()) == [(1, 1), (2, 2), (3, 3)]


def test_relations_between_intervals(spark):
    df = spark.createDataFrame([(1, 3, 4, 6), (1, 3, 3, 6), (1, 3, 1, 6), (4, 6, 1, 6), (2, 4, 1, 6), (1, 5, 2, 6)], "a long, b long, c long, d long")
    ops = (iv.before, iv.meets, iv.starts, iv.finishes, iv.during)
    got = df.select(*[f("a", "b", "c", "d").alias(f.__name__) for f in ops]).collect()
    assert [[i for i, x in enumerate(r) if x] for r in got] == [[0], [1], [2], [3], [4], []]
    sets = spark.createDataFrame([([(1, 4), (8, 9)], [(3, 8), (20, 21)])], "x array<struct<lo:bigint,hi:bigint>>, y array<struct<lo:bigint,hi:bigint>>")
    both, either = sets.select(iv.set_intersect("x", "y"), iv.set_union("x", "y")).first()
    assert list(map(tuple, both)) == [(3, 4), (8, 8)] and list(map(tuple, either)) == [(1, 9), (20, 21)]
    register_sql(spark)
    got = spark.sql("SELECT s.lo, s.hi FROM VALUES (array(named_struct('lo', 5L, 'hi', 6L), named_struct('lo', 1L, 'hi', 3L), named_struct('lo', 2L, 'hi', 4L), named_struct('lo', 9L, 'hi', 7L))) AS t(x), LATERAL t_segments(t.x) s")
    assert listed(got) == [(1, 4), (5, 6)]


def test_ticks_there_and_back(spark):
    df = spark.createDataFrame([("2021-05-17 13:45:12",), ("1969-12-31 23:59:59",)], "s string").withColumn("t", F.col("s").cast("timestamp"))
    for unit in ("days", "quarters", "years", "hours", "minutes", "seconds", "millis", "micros"):
        there = df.select(to_ticks("t", unit).alias("n"))
        again = there.select("n", to_ticks(from_ticks("n", unit), unit).alias("m")).collect()
        assert all(r.n == r.m for r in again), unit


def test_more_transforms(spark):
    r = TemporalRelation(spark.createDataFrame([(1, 2, 1, 3), (1, 3, 2, 5), (2, 1, 6, 7), (2, 1, 6, 7)], "a long, b long, t_lo long, t_hi long"), ("a", "b"))
    assert listed(project(r, ("a",)).df) == [(1, 1, 5), (2, 6, 7)]
    assert listed(ordered_edges(r).df) == [(1, 2, 1, 3), (1, 2, 6, 7), (1, 3, 2, 5)]
    assert [c.attrs for c in copies(r, [("x", "y"), ("y", "z")])] == [("x", "y"), ("y", "z")]
    assert r.keyed(["b"]).rename(("x", "y")).one_row_for({"y", "z"}) and not r.one_row_for({"a", "b"})
    r.df.createOrReplaceTempView("some_rows")
    assert listed(table_relation(spark, "some_rows", ("a", "b")).df) == listed(r.df)


def test_broadcast_sides_are_bounded_in_rows_and_bytes(spark, monkeypatch):
    wide = spark.range(10).select("id", F.repeat(F.lit("x"), 1000).alias("s"))
    assert overlap._small(wide)
    monkeypatch.setattr(overlap, "BROADCAST_BYTES", 5000)
    assert not overlap._small(wide) and overlap._small(wide.select("id"))
    monkeypatch.setattr(overlap, "BROADCAST_ROWS", 9)
    assert not overlap._small(wide.select("id"))


def test_metrics(spark):
    q = hg.line(3)
    rows = random_rows(q, 5)
    rels = relations(spark, q, rows)
    order = ["r1", "r2", "r3"]
    first = hg.line(2)
    middle = brute_join(first, {n: rows[n] for n in first.names}, 1)
    assert metrics.input_size(rels) == sum(map(len, rows.values()))
    assert metrics.step_sizes(q, rels, order, 1) == [("r2", len(middle)), ("r3", len(brute_join(q, rows, 1)))]
    got = metrics.dangling(q, rels, order, 1)
    seen, live = {r[:3] for r in middle}, {r[:3] for r in brute_join(q, rows, 1)}
    assert (got["rows"], got["live"]) == (len(seen), len(live)) and got["dangling"] == pytest.approx(1 - len(live) / len(seen))
    stats = metrics.key_statistics(rels["r1"].df, ["x2"]).first()
    per = {v: sum(r[1] == v for r in rows["r1"]) for v in {r[1] for r in rows["r1"]}}
    assert (stats["rows"], stats["keys"], stats["most"]) == (len(rows["r1"]), len(per), max(per.values()))
    histogram = {r[0]: r[1] for r in metrics.slab_histogram(rels["r1"].df, 4).collect()}
    assert histogram == {s: sum(r[2] // 4 <= s <= r[3] // 4 for r in rows["r1"]) for s in histogram}
    digest = lambda df: tuple(metrics.order_free_hash(df).first())
    assert digest(rels["r1"].df) == digest(rels["r1"].df.orderBy(F.desc("x2"))) != digest(rels["r1"].df.limit(3))
    since = metrics.next_stage(spark)
    rels["r1"].df.groupBy("x2").count().orderBy("x2").collect()
    used = metrics.stage_totals(spark, since)
    assert used["stages"] >= 2 and used["shuffle_write"] > 0 and used["peak_memory"] > 0 and metrics.stage_totals(spark, metrics.next_stage(spark))["stages"] == 0
    timed = metrics.timed(lambda: temporal_join(q, rels, 1), repeats=1)
    assert timed["rows"] == len(brute_join(q, rows, 1)) and timed["throughput"] == pytest.approx(timed["rows"] / timed["seconds"])
    noop(cut(rels["r1"].df))
    assert free_cuts() > 0 and free_cuts() == 0


def test_estimates_and_orders(spark):
    q = hg.line(3)
    rows = {"r1": [(k, k % 20, 0, 9) for k in range(400)], "r2": [(k % 20, k, 0, 9) for k in range(400)], "r3": [(k, 1, 0, 9) for k in range(400)]}
    rels = relations(spark, q, rows)
    assert best_order(q, rels) == best_order(q, rels, 0.5) == ["r2", "r3", "r1"]
    assert len(connected_orders(q)) == 4
    found = estimate_pairs(rels, q, fraction=1.0)
    assert found == {"input": 1200.0, "first_step": 400.0}
    costs = strategy_costs(q, rels, fraction=1.0)
    assert costs == {"core_interval": 3600.0, "pairwise": 1600.0} and choose(q, rels, 0, "cost") == "pairwise" and choose(q, rels) == "core_interval"


def test_shared_folder_must_be_named_on_a_cluster(spark, monkeypatch):
    from tjoin import storage

    class Session:
        class conf:  # noqa: N801
            get = staticmethod(lambda *a: None)

        class sparkContext:  # noqa: N801
            master = "spark://host:7077"

            class _jsc:  # noqa: N801
                sc = staticmethod(lambda: type("C", (), {"getCheckpointDir": staticmethod(lambda: type("O", (), {"isDefined": staticmethod(lambda: False)}))}))

    with pytest.raises(RuntimeError, match="checkpoint.dir"):
        storage.shared_dir(Session)


def _two_sides(spark, q):
    rows = random_rows(q, 21, n=30)
    return rows, relations(spark, q, rows)


def test_dyadic_cells_are_not_broadcast(spark):
    """Few bytes become many cells: no side may be sent to the driver on the strength of its file."""
    q = hg.line(2)
    rows, rels = _two_sides(spark, q)
    found = overlap.overlap_join(rels["r1"], rels["r2"], method="dyadic").df.select("x1", "x2", "x3", "t_lo", "t_hi")
    assert "BroadcastHashJoin" not in found._jdf.queryExecution().executedPlan().toString()
    assert listed(found) == brute_join(q, rows)


def test_scan_takes_many_keys_a_call(spark):
    """One call for a partition, keys that go on over batches, null keys that meet nothing."""
    q = hg.line(2)
    rows, _ = _two_sides(spark, q)
    with_null = {n: [*r, *((None, None, 0, 9),)] for n, r in rows.items()}
    rels = relations(spark, q, with_null)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "3")
    try:
        found = overlap.overlap_join(rels["r1"], rels["r2"], method="scan").df.select("x1", "x2", "x3", "t_lo", "t_hi")
        assert "FlatMapGroupsInArrow" not in found._jdf.queryExecution().executedPlan().toString()
        assert listed(found) == brute_join(q, rows)
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)


def test_semijoin_program_counts_without_listing(spark):
    from collections import Counter

    from tjoin.operators.attrwise import semijoin_program

    for n in (3, 4):
        q = hg.line(n)
        edges = sorted({(a, b) for a, b, *_ in random_rows(hg.line(2), 5, n=12)["r1"]})
        frames = {r: spark.createDataFrame(edges, ", ".join(f"{a} long" for a in q.attrs_of(r))) for r in q.names}
        listing = Counter((r.x1, r[f"x{n + 1}"]) for r in semijoin_program(q, frames).collect())
        counted = semijoin_program(q, frames, counted=("x1", f"x{n + 1}"))
        assert {(r.x1, r[f"x{n + 1}"]): r.n for r in counted.collect()} == listing


def plan_of(df) -> str:
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_walks_are_counted_without_shuffled_sums(spark):
    """Neither joins nor sums of walks are in the plan; ends may be null, and relations may differ."""
    from collections import Counter

    from tjoin.operators.attrwise import semijoin_program

    rng = __import__("random").Random(3)
    for n, values in ((2, 4), (3, 40), (4, 3), (5, 12)):
        q = hg.line(n)
        rows = {r: {(rng.randrange(-values, values), rng.randrange(-values, values)) for _ in range(30)} for r in q.names}
        rows["r1"] |= {(None, b) for _, b in list(rows["r1"])[:5]} | {(1, None)}
        rows[f"r{n}"] |= {(a, None) for a, _ in list(rows[f"r{n}"])[:5]} | {(None, 1)}
        frames = {r: spark.createDataFrame(sorted(x, key=str), ", ".join(f"{a} {'int' if n == 3 else 'long'}" for a in q.attrs_of(r))) for r, x in rows.items()}
        walks = Counter((a, b) for a, b in rows["r1"] if b is not None)
        for r in q.names[1:]:
            walks, before = Counter(), walks
            for (a, b), k in before.items():
                for c, d in rows[r]:
                    if b is not None and b == c:
                        walks[a, d] += k
        counted = semijoin_program(q, frames, counted=("x1", f"x{n + 1}"))
        assert {(r.x1, r[f"x{n + 1}"]): r.n for r in counted.collect()} == walks
        assert "sum(n" not in plan_of(counted)


def test_walks_go_on_in_pieces(monkeypatch):
    """One value's walks may be more than a piece; sums beyond what floats hold are exact."""
    import numpy as np

    from tjoin.operators import chains

    monkeypatch.setattr(chains, "WALKS", 5)
    ptr, dst = np.array([0, 8, 9, 12]), np.array([0, 1, 2, 3, 0, 1, 2, 3, 3, 3, 1, 0])
    for exact, kind, big in ((True, np.float64, 3), (False, np.int64, (1 << 53) + 1)):
        for width in (4, 1000):
            row, end, n = chains._step(np.array([0, 0, 1]), np.array([0, 2, 1]), np.array([big, 1, 2], kind), ptr, dst, 2, width, exact)
            got = {(r, e): k for r, e, k in zip(row.tolist(), end.tolist(), n.tolist(), strict=True)}
            assert got == {(0, 0): 2 * big + 1, (0, 1): 2 * big + 1, (0, 2): 2 * big, (0, 3): 2 * big + 1, (1, 3): 2}


def test_dyadic_cells_are_not_shuffled(spark):
    """Cells are made within a key's rows; without a key, rows are dealt by stretches of time."""
    for seed in (1, 2):
        q = hg.line(2)
        rows = random_rows(q, seed, n=40, values=4, ticks=30)
        rows["r1"] += [(1, 2, -(1 << 61), 1 << 61), (0, 3, 5, 5)]
        rows["r2"] += [(2, 1, 3, 1 << 61), (3, 3, 5, 5)]
        rels = relations(spark, q, rows)
        found = overlap.overlap_join(rels["r1"], rels["r2"], method="dyadic").df.select("x1", "x2", "x3", "t_lo", "t_hi")
        assert listed(found) == brute_join(q, rows)
        assert "Generate" not in plan_of(found)
        apart = overlap.interval_join(rels["r1"], rels["r2"].rename(("y2", "y3")), 2, "dyadic")
        pairs = [(a, b, c, d, max(lo, l), min(hi, h)) for a, b, lo, hi in rows["r1"] for c, d, l, h in rows["r2"] if max(lo, l) + 2 <= min(hi, h)]  # noqa: E741
        assert listed(apart.df.select("x1", "x2", "y2", "y3", "t_lo", "t_hi")) == sorted(pairs)
