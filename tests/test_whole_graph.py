"""Queries over the hand-offs of all event types, against plain Python."""

from collections import Counter, defaultdict

from tjoin import workloads
from tjoin.sources import fixtures  # noqa: F401  registers the views


def test_semijoin_line3_all(spark, sf_dir):
    edges = {(r.src, r.dst) for r in workloads.load(spark, sf_dir, "handoff_v").df.select("src", "dst").collect()}
    after = defaultdict(list)
    for a, b in edges:
        after[a].append(b)
    walks = Counter()
    for a, b in edges:
        for c in after[b]:
            for d in after[c]:
                walks[a, d] += 1
    got = {(r.a, r.b): r.n_walks for r in workloads.QUERIES["semijoin_line3_all"](spark, sf_dir).collect()}
    assert got == walks and any(a % 5 != d % 5 for a, d in got)


def test_whole_graph_patterns(spark, sf_dir):
    """The sweep equals the star join of the same graph, and every pattern has a query on all hand-offs."""
    key = lambda n: sorted(map(tuple, workloads.QUERIES[n](spark, sf_dir).collect()))
    assert key("handoff_star3__tree_sweep__2880") == key("handoff_star3__star__2880")
    for name in ("handoff_line4__acyclic__1440", "handoff_star4__star__1440", "handoff_cycle4__bag_join__1440", "interval_join_all"):
        assert "handoff_purchase_v" not in workloads.ORACLE[name]
    many, few = (sum(r.n_results for r in workloads.QUERIES[n](spark, sf_dir).collect()) for n in ("interval_join_all", "interval_join"))
    assert many > few
