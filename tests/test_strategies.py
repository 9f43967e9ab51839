"""Every strategy against brute force, on every class of query that it covers."""

from __future__ import annotations

import random
from functools import partial

import pyarrow as pa
import pytest
from helpers import brute_join, listed, random_rows, relations

from tjoin.operators.attrwise import attrwise_temporal
from tjoin.operators.baselines import brute, durable_after, match_then_check, pairwise
from tjoin.operators.hierarchical import NotApplicable, acyclic_join, participating, star_join, tree_count, tree_join
from tjoin.model import FOREVER_HI, FOREVER_LO, RelationError, timeless
from tjoin.operators.hybrid import PUBLISHED, bag_join, core_interval, core_residual, published_plan
from tjoin.operators.sweep import decomp_sweep, line_sweep, naive_sweep, sweep_general, sweep_hierarchical, sweep_line, tree_sweep
from tjoin.plans.hypergraph import Decomposition, JoinQuery, bowtie, cycle, decompositions, five_edge, is_decomposition, is_hierarchical, line, star, triangle
from tjoin.plans.planner import fold_keys, temporal_join

APART = JoinQuery.of({"r1": "a", "r2": "b"})
CONTAINED = JoinQuery.of({"r1": "a b c", "r2": "b c", "r3": "c d"})
QUERIES = {"star3": star(3), "line2": line(2), "line3": line(3), "line4": line(4), "triangle": triangle(), "cycle4": cycle(4), "cycle5": cycle(5), "bowtie": bowtie(), "five": five_edge(), "apart": APART, "contained": CONTAINED}

EVERY = "star3 line2 line3 line4 triangle cycle4 cycle5 bowtie five apart contained"
CASES = [
    ("star_join", star_join, "star3 line2"),
    ("tree_join", tree_join, "star3 line2 five apart contained"),
    ("tree_sweep", tree_sweep, "star3 line2 five apart contained"),
    ("tree_sweep_slabs", partial(tree_sweep, split_by="slab", width=3), "star3 line2 five apart"),
    ("acyclic_join", acyclic_join, "star3 line2 line3 line4 five apart contained"),
    ("decomp_sweep", decomp_sweep, EVERY),
    ("decomp_sweep_parts", partial(decomp_sweep, width=4, group_rows=5), "line3 cycle4 apart"),
    ("line_sweep", line_sweep, "line2 line3 line4"),
    ("line_sweep_parts", partial(line_sweep, width=4, group_rows=5), "line3 line4"),
    ("naive_sweep", naive_sweep, "star3 line3 triangle apart"),
    ("bag_join", bag_join, EVERY),
    ("core_residual", core_residual, "star3 line2 line3 line4 cycle4_core"),
    ("core_interval", core_interval, "line2 line3 line4"),
    ("attrwise", attrwise_temporal, "star3 line3 triangle cycle4 cycle5 bowtie apart"),
    ("pairwise", pairwise, EVERY),
    ("match_then_check", match_then_check, EVERY),
    ("brute", brute, "triangle"),
    ("auto", partial(temporal_join, strategy="auto"), EVERY),
    ("cost", partial(temporal_join, strategy="cost"), "line3 star3 triangle"),
]


@pytest.mark.parametrize(("strategy", "name"), [(s, n) for _, s, names in CASES for n in names.split()], ids=[f"{k}-{n}" for k, _, names in CASES for n in names.split()])
def test_equals_brute_force(spark, strategy, name):
    q = QUERIES[name.split("_")[0]]
    small = len(q.names) > 4
    for seed, tau in ((1, 0), (2, 1)) if name in ("star3", "line3", "triangle") else ((2, 1),):
        rows = random_rows(q, seed, n=9 if small else 14, values=2 if small else 3)
        extra = {"outer": {"x2", "x4"}, "core": {"x1", "x3"}} if name == "cycle4_core" else {}
        assert listed(strategy(q, relations(spark, q, rows), tau, **extra)) == brute_join(q, rows, tau)


@pytest.mark.parametrize(("pattern", "method"), [(p, m) for p, plan in PUBLISHED.items() for m, key in (("decomp_sweep", "sweep"), ("bag_join", "bags"), ("core_interval", "core"), ("core_residual", "core")) if key in plan])
def test_published_plans(spark, pattern, method):
    q = bowtie() if pattern == "bowtie" else {"line": line, "cycle": cycle}[pattern[:-1]](int(pattern[-1]))
    options = published_plan(q, pattern, method)
    assert is_decomposition(q, options["decomposition"]) if "decomposition" in options else options["core"] | options["outer"] == set(q.attributes)
    rows = random_rows(q, 3, n=8, values=2)
    assert listed(temporal_join(q, relations(spark, q, rows), 1, method, **options)) == brute_join(q, rows, 1)
    assert published_plan(star(4), "star4", "tree") == {}
    with pytest.raises(NotApplicable):
        published_plan(star(4), "star4", "bag_join")


def test_declared_keys_fold_relations(spark):
    """A chain whose dimension keys are declared becomes one relation; without them it stays."""
    q = JoinQuery.of({"c": "cust nation", "o": "order cust", "l": "order part", "p": "part name"})
    rng = random.Random(1)
    span = lambda: (lo := rng.randrange(12), lo + rng.randrange(6))
    rows = {
        "c": [(k, k % 2, *span()) for k in range(4)],
        "o": [(k, rng.randrange(5), *span()) for k in range(8)],
        "l": sorted({(rng.randrange(9), rng.randrange(4)): span() for _ in range(30)}.items()),
        "p": [(rng.randrange(4), k, *span()) for k in range(10)],
    }
    rows["l"] = [(*k, *v) for k, v in rows["l"]]
    rels = relations(spark, q, rows)
    keyed = dict(rels, c=rels["c"].keyed(["cust"]), o=rels["o"].keyed(["order"]))
    small, kept = fold_keys(q, keyed)
    assert small.names == ["l", "p"] and set(kept["l"].attrs) == {"order", "part", "cust", "nation"}
    assert fold_keys(q, rels)[0] == q
    timed = dict(keyed, p=timeless(rels["p"].df, ("part", "name")))
    always = dict(rows, p=[(*r, FOREVER_LO, FOREVER_HI) for r in {r[:2] for r in rows["p"]}])
    for tau in (0, 2):
        for strategy in ("auto", "cost", "core_interval", "acyclic", "bag_join"):
            assert listed(temporal_join(q, keyed, tau, strategy)) == brute_join(q, rows, tau), strategy
        assert listed(temporal_join(q, timed, tau)) == brute_join(q, always, tau)
    with pytest.raises(RelationError):
        rels["c"].keyed(["order"])


@pytest.mark.parametrize("name", list(QUERIES))
def test_sweeps_in_plain_python(name):
    """Many tied endpoints; each result exactly once."""
    q = QUERIES[name]
    for seed in range(12 if len(q.names) < 5 else 4):
        rows = random_rows(q, seed, n=8, values=2, ticks=6)
        flat = [(n, r[:-2], r[-2], r[-1]) for n in q.names for r in rows[n]]
        expected = brute_join(q, rows)
        if is_hierarchical(q):
            assert sorted(sweep_hierarchical(q, flat)) == expected
        assert sorted(sweep_general(q, flat, Decomposition((frozenset(q.attributes),), ()))) == expected
        assert sorted(sweep_general(q, flat, next(decompositions(q)))) == expected
        if name.startswith("line"):
            assert sorted(sweep_line(q, flat)) == expected


def test_refusals(spark):
    q = line(3)
    rels = relations(spark, q, random_rows(q, 1))
    for strategy in (star_join, tree_join, tree_sweep, tree_count):
        with pytest.raises(NotApplicable):
            strategy(q, rels)
    q = triangle()
    rels = relations(spark, q, random_rows(q, 1))
    for strategy in (acyclic_join, core_interval):
        with pytest.raises(NotApplicable):
            strategy(q, rels)


@pytest.mark.parametrize("name", ["star3", "line2", "five", "contained", "apart", "deep"])
def test_counts_without_listing(spark, name):
    deep = JoinQuery.of({"r1": "a b c", "r2": "a b d", "r3": "a e f", "r4": "a e g", "r5": "a"})
    q = QUERIES.get(name, deep)
    for seed in range(3):
        rows = random_rows(q, seed, n=9 if len(q.names) > 3 else 20, values=2, ticks=7)
        assert tree_count(q, relations(spark, q, rows), 1).first()[0] == len(brute_join(q, rows, 1))


def test_attributes_may_have_any_name(spark):
    """Names that strategies might use inside."""
    for names in ("t d e o0 c0 a0 now0", "opens closes t_ u n k v"):
        a, b, c, d, e, f, g = names.split()
        for q, strategies in ((JoinQuery.of({"r1": (a, b), "r2": (a, c), "r3": (a, d)}), ("star", "tree", "acyclic", "bag_join", "tree_sweep")), (JoinQuery.of({"r1": (a, b, c), "r2": (a, b, d), "r3": (a, e, f), "r4": (a, e, g)}), ("tree", "acyclic", "core_residual"))):
            rows = random_rows(q, 4, n=8, values=2)
            rels = relations(spark, q, rows)
            for strategy in strategies if "core_residual" not in strategies else strategies[:2]:
                assert listed(temporal_join(q, rels, 1, strategy)) == brute_join(q, rows, 1), (strategy, names)
            assert tree_count(q, rels, 1).first()[0] == len(brute_join(q, rows, 1))


def test_durability_ways_agree(spark):
    q = line(3)
    rows = random_rows(q, 5)
    rels = relations(spark, q, rows)
    for tau in (1, 3, 50):
        expected = brute_join(q, rows, tau)
        assert listed(acyclic_join(q, rels, tau)) == expected
        assert listed(durable_after(q, rels, tau, core_interval)) == expected


def test_matchers_and_kernels(spark):
    q = line(3)
    rows = random_rows(q, 6)
    rels = relations(spark, q, rows)
    expected = brute_join(q, rows, 1)
    for matcher in ("attrwise", "semijoin"):
        assert listed(match_then_check(q, rels, 1, matcher)) == expected
    for kernel in ("slab", "scan"):
        assert listed(pairwise(q, rels, 1, order=["r2", "r1", "r3"], kernel=kernel)) == expected
    assert listed(naive_sweep(q, rels, 1)) == expected


def test_participating_tuples(spark):
    q = line(3)
    rows = random_rows(q, 7)
    got = listed(participating(q, relations(spark, q, rows), "r2", 1))
    assert got == sorted({(r[1], r[2]) for r in brute_join(q, rows, 1)})


def test_empty_relation(spark):
    q = line(3)
    rows = random_rows(q, 1)
    rows["r3"] = []
    rels = relations(spark, q, rows)
    for strategy in (acyclic_join, core_interval, bag_join, core_residual, decomp_sweep):
        assert listed(strategy(q, rels)) == []


def test_naive_sweep_writes_no_snapshots(spark):
    """Snapshots live in the tasks that join them: no join or written table in the plan, in many slabs, parts and blocks."""
    from tjoin.operators import sweep

    q = line(3)
    rows = random_rows(q, 5, n=20)
    rels = relations(spark, q, rows)
    found = naive_sweep(q, rels, 1, width=4, group_rows=5)
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
    assert listed(found) == brute_join(q, rows, 1)
    t = [("r1", None, 1, None, None, 0, 5), ("r2", None, 1, 2, None, 1, 9), ("r3", None, None, 2, 7, 2, 8), ("r3", None, None, None, 7, 2, 8)]
    into = pa.schema([*((a, pa.int64()) for a in q.attributes), ("t_lo", pa.int64()), ("t_hi", pa.int64())])
    table = pa.table(dict(zip(("_rel", *q.attributes, "t_lo", "t_hi"), map(list, zip(*t, strict=True)), strict=True)), schema=pa.schema([("_rel", pa.string()), *into]))
    held, sweep.SNAPSHOT_ROWS = sweep.SNAPSHOT_ROWS, 1
    try:
        got = [r for b in sweep.sweep_snapshots(q, table, q.names, (0, 20), into) for r in b.to_pylist()]
    finally:
        sweep.SNAPSHOT_ROWS = held
    assert got == [{"x1": None, "x2": 1, "x3": 2, "x4": 7, "t_lo": 2, "t_hi": 5}]


def test_match_then_check_writes_no_match(spark, monkeypatch):
    """Every match is made and tested, none is written; rings are matched from two halves."""
    from tjoin.operators import baselines

    monkeypatch.setattr(baselines, "cut", lambda df, label="cut": pytest.fail(f"wrote {label}"))
    for q in (line(3), cycle(4), cycle(5)):
        rows = random_rows(q, 8, n=8)
        assert listed(match_then_check(q, relations(spark, q, rows), 1)) == brute_join(q, rows, 1)


def test_core_of_a_ring_is_no_product(spark):
    """Core tuples are those for which both outer parts have rows that meet."""
    from tjoin.operators.hybrid import _met_core

    q = cycle(4)
    rows = {n: [(i, i, 0, 5) for i in range(6)] for n in q.names}
    base = _met_core(q, relations(spark, q, rows), {"x2", "x4"}, {"x1", "x3"})
    assert base.df.count() == 6
    apart = rows | {"r2": [(i, i, 7, 9) for i in range(6)]}  # meets r1 never
    assert _met_core(q, relations(spark, q, apart), {"x2", "x4"}, {"x1", "x3"}).df.count() == 0


def test_a_chain_is_matched_without_shuffled_matches(spark):
    """No join is in the plan; rows repeat, values are far from zero, times are far apart."""
    for n, far in ((4, 0), (5, 0), (6, 1 << 40)):
        q = line(n)
        rows = random_rows(q, n + 20, n=9, values=2, ticks=3)
        rows = {r: [(a, b, lo * (1 + far), hi * (1 + far)) for a, b, lo, hi in x] for r, x in rows.items()}
        rows["r2"] += rows["r2"][:3]
        rows["r1"] += [(1, 7, 0, 5), (-(1 << 40), 0, 0, 12 * (1 + far))]
        found = match_then_check(q, relations(spark, q, rows), 1)
        assert listed(found) == brute_join(q, rows, 1) != []
        assert "Join" not in found._jdf.queryExecution().optimizedPlan().toString()
