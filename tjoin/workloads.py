"""The experiment workloads on the given tables, and the catalogue of registered queries."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tjoin.functions import intervals as iv
from tjoin.functions.udx import interval_union_agg
from tjoin.model import HI, LO, TemporalRelation
from tjoin.operators import overlap, temporal_agg
from tjoin.operators.attrwise import attrwise_join, semijoin_program
from tjoin.operators.baselines import brute_sql, durable_after
from tjoin.operators.hierarchical import Rels, star_join, tree_count
from tjoin.operators.hybrid import published_plan
from tjoin.operators.transforms import absorb, both_directions, coalesce, distinct_attrs, fit_pattern, lead_gap, shrink, timeslice, unshrink, widen_instants
from tjoin.plans.hypergraph import JoinQuery, bowtie, counterpart, cycle, line, star, triangle
from tjoin.plans.planner import key_aware, restore_payload, temporal_join
from tjoin.plans.sqltext import tjoin_sql
from tjoin.sources import fixtures, synthetic
from tjoin.storage import cut

Query = Callable[[SparkSession, str], DataFrame]

QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}


def register(name: str, run: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered twice")
    QUERIES[name] = run
    if sql is not None:
        ORACLE[name] = sql


# -- chains over the order tables -------------------------------------------------------------------

C, O, L, S = ("cust", "nation"), ("order", "cust"), ("order", "part", "supp"), ("supp", "s_nation")

CHAINS: dict[str, tuple[JoinQuery, dict[str, str]]] = {
    "tpc3": (JoinQuery.of({"c": C, "o": O, "l": L}), {"c": "customer_v", "o": "orders_v", "l": "lineitem_v"}),
    "tpc5": (JoinQuery.of({"c": C, "o": O, "l": L, "s": S}), {"c": "customer_v", "o": "orders_v", "l": "lineitem_v", "s": "supplier_v"}),
    "tpc5_cycle": (JoinQuery.of({"c": C, "o": O, "l": L, "s": ("supp", "nation")}), {"c": "customer_v", "o": "orders_v", "l": "lineitem_v", "s": "supplier_v"}),
    "tpc9_full": (JoinQuery.of({"p": ("part", "supp"), "l": L, "o": O}), {"p": "partsupp_v", "l": "lineitem_v", "o": "orders_v"}),
    "tpc9_part": (JoinQuery.of({"p": ("part", "ps_supp"), "l": L, "o": O}), {"p": "partsupp_v", "l": "lineitem_v", "o": "orders_v"}),
    "tpc10_full": (JoinQuery.of({"p": ("part", "supp"), "l": L, "o": O, "c": C}), {"p": "partsupp_v", "l": "lineitem_v", "o": "orders_v", "c": "customer_v"}),
    "tpc10_part": (JoinQuery.of({"p": ("part", "ps_supp"), "l": L, "o": O, "c": C}), {"p": "partsupp_v", "l": "lineitem_v", "o": "orders_v", "c": "customer_v"}),
}
COLUMNS = {
    "customer_v": ("c_custkey", "c_nationkey"),
    "orders_v": ("o_orderkey", "o_custkey"),
    "lineitem_v": ("l_orderkey", "l_partkey", "l_suppkey"),
    "partsupp_v": ("ps_partkey", "ps_suppkey"),
    "supplier_v": ("s_suppkey", "s_nationkey"),
    "holding_v": ("cust", "part"),
    "handoff_v": ("src", "dst"),
    "handoff_purchase_v": ("src", "dst"),
    "coorder_v": ("src", "dst"),
}


def load(spark: SparkSession, sf_dir: str, fixture: str) -> TemporalRelation:
    if fixture == "handoff_purchase_v":
        return fixtures.handoff_v(spark, sf_dir, "purchase")
    return getattr(fixtures, fixture)(spark, sf_dir)


def chain(spark: SparkSession, sf_dir: str, name: str) -> tuple[JoinQuery, Rels]:
    q, of = CHAINS[name]
    return q, {n: load(spark, sf_dir, f).rename(q.attrs_of(n)) for n, f in of.items()}


def _renamed(q: JoinQuery, of: dict[str, str]) -> tuple[str, dict[str, str]]:
    """WITH clause of the fixtures and a view per relation under the query's attribute names."""
    with_ = fixtures.with_sql(*dict.fromkeys(of.values()))
    for n in q.names:
        columns = ", ".join(f'{c} AS "{a}"' for c, a in zip(COLUMNS[of[n]], q.attrs_of(n), strict=True))
        with_ += f",\nv_{n} AS (SELECT {columns}, t_lo, t_hi FROM {of[n]})"
    return with_, {n: f"v_{n}" for n in q.names}


def _quoted(q: JoinQuery) -> JoinQuery:
    return JoinQuery(tuple((n, tuple(f'"{a}"' for a in attrs)) for n, attrs in q.edges))


def join_sql(q: JoinQuery, of: dict[str, str], tau: int) -> str:
    with_, views = _renamed(q, of)
    return f"{with_}\n{brute_sql(_quoted(q), views, tau)}"


def add_chain(name: str, strategy: str, tau: int, **options) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        q, rels = chain(spark, sf_dir, name)
        return temporal_join(q, rels, tau, strategy, **options)

    register(f"{name}__{strategy}__{tau}", run, join_sql(*CHAINS[name], tau))


#: Orders of the chains of binary joins with the least rows in between, found beforehand by
#: ``best_order`` on the table of scale factor 0.01; the search is no part of the baseline.
ORDERS: dict[str, list[str]] = {
    "tpc3": ["l", "o", "c"],
    "tpc5": ["l", "o", "c", "s"],
    "tpc9_full": ["l", "o", "p"],
    "tpc9_part": ["l", "o", "p"],
    "tpc10_part": ["l", "o", "c", "p"],
    "synthetic_line4": ["r1", "r2", "r3", "r4"],
    "synthetic_star4": ["r1", "r4", "r2", "r3"],
    "synthetic_cycle4": ["r1", "r2", "r3", "r4"],
}


def _options(workload: str, strategy: str, **options):
    return {"order": ORDERS[workload], **options} if strategy == "pairwise" and workload in ORDERS else options


for _s in ("auto", "cost", "core_interval", "bag_join", "acyclic", "core_residual", "pairwise", "match_then_check"):
    add_chain("tpc3", _s, 90, **_options("tpc3", _s))
for _s in ("auto", "core_interval", "bag_join", "pairwise"):
    add_chain("tpc5", _s, 90, **_options("tpc5", _s))
add_chain("tpc5_cycle", "auto", 90)
for _s in ("auto", "tree", "pairwise"):
    add_chain("tpc9_full", _s, 90, **_options("tpc9_full", _s))
for _s in ("auto", "cost", "core_interval", "acyclic", "bag_join", "pairwise"):
    add_chain("tpc9_part", _s, 180, **_options("tpc9_part", _s))
add_chain("tpc10_full", "auto", 90)
for _s in ("auto", "core_interval", "acyclic", "bag_join", "pairwise"):
    add_chain("tpc10_part", _s, 180, **_options("tpc10_part", _s))


def tpc3_key_aware(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The customer's key is unique: its nation is payload, and the chain becomes hierarchical."""
    q, rels = chain(spark, sf_dir, "tpc3")
    small, kept, back = key_aware(q, rels, {"c": ("cust",)})
    return restore_payload(temporal_join(small, {n: kept[n] for n in small.names}, 90, "tree"), q, rels, back)


register("tpc3__key_aware_tree__90", tpc3_key_aware, join_sql(*CHAINS["tpc3"], 90))


# -- graph patterns ----------------------------------------------------------------------------------


def pattern(kind: str, n: int = 0) -> JoinQuery:
    return {"line": lambda: line(n), "star": lambda: star(n), "cycle": lambda: cycle(n), "bowtie": bowtie, "triangle": triangle}[kind]()


def graph(spark: SparkSession, sf_dir: str, q: JoinQuery, fixture: str) -> Rels:
    """A copy of the edges for every relation; the shared attribute of a star is an edge's start."""
    edges = load(spark, sf_dir, fixture)
    edges = edges.with_df(cut(edges.df, "edges"))
    return {n: edges.rename(_ends(q, n)) for n in q.names}


def _ends(q: JoinQuery, n: str) -> tuple[str, str]:
    a, b = q.attrs_of(n)
    return (b, a) if b == "y" else (a, b)


def graph_sql(q: JoinQuery, fixture: str, tau: int, by: str | None = None) -> str:
    with_ = fixtures.with_sql(fixture)
    for n in q.names:
        a, b = _ends(q, n)
        with_ += f",\nv_{n} AS (SELECT src AS {a}, dst AS {b}, t_lo, t_hi FROM {fixture})"
    inner = brute_sql(q, {n: f"v_{n}" for n in q.names}, tau)
    return f"{with_}\n{summary_sql(inner, by)}" if by is not None else f"{with_}\n{inner}"


def summary_sql(inner: str, by: str = "") -> str:
    head = f"{by}, " if by else ""
    tail = f" GROUP BY {by}" if by else ""
    return f"SELECT {head}count(*)::BIGINT AS n_results, coalesce(sum(t_hi - t_lo), 0)::BIGINT AS sum_durability, min(t_lo) AS min_lo, max(t_hi) AS max_hi FROM ({inner}){tail}"


def add_graph(label: str, q: JoinQuery, fixture: str, strategy: str, tau: int, by: str = "", **options) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rels = graph(spark, sf_dir, q, fixture)
        return temporal_agg.summary(temporal_join(q, {n: _shaped(rels[n], q, n) for n in q.names}, tau, strategy, **options), [by] if by else [])

    register(f"{label}__{strategy}__{tau}", run, graph_sql(q, fixture, tau, by))


def _shaped(rel: TemporalRelation, q: JoinQuery, n: str) -> TemporalRelation:
    """Attributes in the query's order."""
    return TemporalRelation(rel.df.select(*q.attrs_of(n), LO, HI), q.attrs_of(n))


def add_patterns(label: str, q: JoinQuery, fixture: str, strategies, tau: int, by: str, **options) -> None:
    """In these patterns the relations' own order is a best one (``best_order`` found no other)."""
    for strategy in strategies:
        fixed = {"order": list(q.names)} if strategy == "pairwise" else options.get(strategy, {})
        add_graph(label, q, fixture, strategy, tau, by, **fixed)


PARTED = {"core_residual": {"outer": {"x2", "x4"}, "core": {"x1", "x3"}}}
add_patterns("handoff_line2", line(2), "handoff_v", ("auto", "tree_sweep", "pairwise"), 600, "x1")
add_patterns("handoff_line3", line(3), "handoff_v", ("auto", "acyclic", "bag_join", "core_residual", "pairwise", "match_then_check"), 2880, "x1")
add_patterns("handoff_line4", line(4), "handoff_v", ("acyclic",), 1440, "x1")
add_patterns("handoff_star3", star(3), "handoff_v", ("star", "tree", "tree_sweep", "acyclic", "pairwise", "match_then_check"), 2880, "y")
add_graph("handoff_star3_slabs", star(3), "handoff_v", "tree_sweep", 2880, "y", split_by="slab")
add_patterns("handoff_star4", star(4), "handoff_v", ("star",), 1440, "y")
add_patterns("handoff_cycle3", triangle(), "handoff_v", ("auto", "bag_join", "attrwise", "pairwise", "match_then_check"), 600, "x1")
add_patterns("handoff_cycle4", cycle(4), "handoff_v", ("bag_join",), 1440, "x1")
# the kernels in Python, and the patterns of more relations, on the hand-offs that start with a purchase
add_patterns("purchase_line3", line(3), "handoff_purchase_v", ("decomp_sweep", "line_sweep", "naive_sweep"), 2880, "x1")
add_patterns("purchase_line4", line(4), "handoff_purchase_v", ("auto", "acyclic", "bag_join", "pairwise"), 1440, "x1")
add_patterns("purchase_line5", line(5), "handoff_purchase_v", ("auto", "acyclic", "bag_join", "pairwise", "match_then_check"), 1440, "x1")
add_patterns("purchase_star4", star(4), "handoff_purchase_v", ("star", "tree", "pairwise", "match_then_check"), 1440, "y")
add_patterns("purchase_star5", star(5), "handoff_purchase_v", ("star", "pairwise"), 2880, "y")
add_patterns("purchase_cycle4", cycle(4), "handoff_purchase_v", ("bag_join", "core_residual", "decomp_sweep", "pairwise", "match_then_check"), 1440, "x1", **PARTED)
add_patterns("purchase_cycle5", cycle(5), "handoff_purchase_v", ("bag_join", "pairwise", "match_then_check"), 600, "x1")
add_patterns("purchase_bowtie", bowtie(), "handoff_purchase_v", ("bag_join", "pairwise", "match_then_check"), 600, "x1")
# the published plans
for _p, _q, _f, _t, _by in (("line3", line(3), "handoff_v", 2880, "x1"), ("line4", line(4), "handoff_purchase_v", 1440, "x1"), ("line5", line(5), "handoff_purchase_v", 1440, "x1")):
    for _s in ("bag_join", "core_interval"):
        add_graph(f"published_{_p}", _q, _f, _s, _t, _by, **published_plan(_q, _p, _s))
add_graph("published_line3", line(3), "handoff_purchase_v", "decomp_sweep", 2880, "x1", **published_plan(line(3), "line3", "decomp_sweep"))
for _p, _q, _f, _t in (("cycle3", triangle(), "handoff_v", 600), ("cycle4", cycle(4), "handoff_purchase_v", 1440), ("cycle5", cycle(5), "handoff_purchase_v", 600), ("bowtie", bowtie(), "handoff_purchase_v", 600)):
    add_graph(f"published_{_p}", _q, _f, "bag_join", _t, "x1", **published_plan(_q, _p, "bag_join"))
# interval sets: parts ordered together, all strategies
# (a match without time is left to three relations: of four it has up to thousands of rows an edge)
_CHAINED, _STARRED = ("auto", "acyclic", "bag_join", "pairwise"), ("auto", "tree", "pairwise")
for _k, _n, _t, _names in (
    ("line", 3, 0, (*_CHAINED, "match_then_check")), ("line", 4, 0, _CHAINED), ("line", 5, 0, ("auto", "pairwise")),
    ("star", 3, 1, (*_STARRED, "match_then_check")), ("star", 4, 1, _STARRED), ("star", 5, 1, ("auto", "pairwise")),
):
    add_patterns(f"coorder_{_k}{_n}", pattern(_k, _n), "coorder_v", _names, _t, LO)


# -- similar traders -----------------------------------------------------------------------------------


def traders(spark: SparkSession, sf_dir: str, n: int, tau: int, min_common: int) -> DataFrame:
    """Sets of n customers who held at least ``min_common`` parts together for tau days each."""
    q = JoinQuery.of({f"r{i}": (f"c{i}", "part") for i in range(1, n + 1)})
    h = load(spark, sf_dir, "holding_v")
    h = h.with_df(cut(h.df, "holding"))
    found = star_join(q, {f"r{i}": h.rename((f"c{i}", "part")) for i in range(1, n + 1)}, tau, ascending=True)
    by = [f"c{i}" for i in range(1, n + 1)]
    return found.groupBy(*by).agg(F.countDistinct("part").alias("n_parts"), F.count("*").alias("n_results")).filter(F.col("n_parts") >= min_common)


def traders_sql(n: int, tau: int, min_common: int) -> str:
    by = ", ".join(f"c{i}" for i in range(1, n + 1))
    los, his = (f"{f}({', '.join(f'h{i}.{c}' for i in range(1, n + 1))})" for f, c in (("greatest", "t_lo"), ("least", "t_hi")))
    joins = " ".join(f"JOIN holding_v h{i} ON h{i}.part = h1.part AND h{i - 1}.cust < h{i}.cust" for i in range(2, n + 1))
    return f"""{fixtures.with_sql('holding_v')}
SELECT {by}, count(DISTINCT part)::BIGINT AS n_parts, count(*)::BIGINT AS n_results
FROM (SELECT {', '.join(f'h{i}.cust AS c{i}' for i in range(1, n + 1))}, h1.part AS part, {los} AS a, {his} AS b FROM holding_v h1 {joins})
WHERE a + {tau} <= b GROUP BY {by} HAVING count(DISTINCT part) >= {min_common}"""


for _n, _t, _m in ((2, 30, 3), (3, 30, 2), (5, 170, 1)):
    register(f"traders_n{_n}", lambda s, d, n=_n, t=_t, m=_m: traders(s, d, n, t, m), traders_sql(_n, _t, _m))


def holding_star3(spark: SparkSession, sf_dir: str, tau: int = 180) -> DataFrame:
    """The flagship: triples of customers, in order, that hold a part together for tau days."""
    q = JoinQuery.of({f"r{i}": (f"c{i}", "part") for i in (1, 2, 3)})
    h = load(spark, sf_dir, "holding_v")
    h = h.with_df(cut(h.df, "holding"))
    return star_join(q, {f"r{i}": h.rename((f"c{i}", "part")) for i in (1, 2, 3)}, tau, ascending=True)


_STAR3 = f"""{fixtures.with_sql('holding_v')}
SELECT a.cust AS c1, a.part AS part, b.cust AS c2, c.cust AS c3, greatest(a.t_lo, b.t_lo, c.t_lo) AS t_lo, least(a.t_hi, b.t_hi, c.t_hi) AS t_hi
FROM holding_v a JOIN holding_v b ON a.part = b.part AND a.cust < b.cust JOIN holding_v c ON b.part = c.part AND b.cust < c.cust
WHERE greatest(a.t_lo, b.t_lo, c.t_lo) + {{}} <= least(a.t_hi, b.t_hi, c.t_hi)"""
register("holding_star3__star__180", holding_star3, _STAR3.format(180))


def star_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    q = star(3)
    h = load(spark, sf_dir, "holding_v")
    return tree_count(q, {n: h.rename(q.attrs_of(n)) for n in q.names}, 90)


register("star_count_closed_form", star_count, f"""{fixtures.with_sql('holding_v')}
SELECT count(*)::BIGINT AS n_results FROM holding_v a JOIN holding_v b ON a.part = b.part JOIN holding_v c ON b.part = c.part
WHERE greatest(a.t_lo, b.t_lo, c.t_lo) + 90 <= least(a.t_hi, b.t_hi, c.t_hi)""")


def deep_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Results of a query with a tree of two levels, counted without listing them: two lines of an order, the order,
    and another order of its customer."""
    q = JoinQuery.of({"o": ("cust", "order"), "l": ("cust", "order", "part"), "m": ("cust", "order", "part2"), "p": ("cust", "order2")})
    o = load(spark, sf_dir, "orders_v").rename(("order", "cust"))
    li = load(spark, sf_dir, "lineitem_v").df.withColumnsRenamed({LO: "_lo", HI: "_hi"})
    li = li.join(o.df.select("order", "cust"), F.col("l_orderkey") == F.col("order"))
    li = coalesce(TemporalRelation(li.select("cust", "order", F.col("l_partkey").alias("part"), F.col("_lo").alias(LO), F.col("_hi").alias(HI)), ("cust", "order", "part")))
    rels = {"o": _shaped(o, q, "o"), "l": li, "m": li.rename(("cust", "order", "part2")), "p": _shaped(o.rename(("order2", "cust")), q, "p")}
    return tree_count(q, rels, 90)


register("deep_tree_count", deep_count, f"""{fixtures.with_sql('orders_v', 'lineitem_v')},
{fixtures._merged('lines', 'SELECT o_custkey, l_orderkey, l_partkey, l.t_lo, l.t_hi FROM lineitem_v l JOIN orders_v ON l_orderkey = o_orderkey', 'o_custkey, l_orderkey, l_partkey')}
SELECT count(*)::BIGINT AS n_results FROM orders_v o JOIN lines l ON l.l_orderkey = o.o_orderkey JOIN lines m ON m.l_orderkey = o.o_orderkey JOIN orders_v p ON p.o_custkey = o.o_custkey
WHERE greatest(o.t_lo, l.t_lo, m.t_lo, p.t_lo) + 90 <= least(o.t_hi, l.t_hi, m.t_hi, p.t_hi)""")


# -- synthetic -----------------------------------------------------------------------------------------

SYNTHETIC = {"line": (synthetic.syn_line, 4, 10), "star": (synthetic.syn_star, 4, 5), "cycle": (synthetic.syn_cycle, 4, 8)}


def add_synthetic(kind: str, strategy: str, tau: int) -> None:
    make, n, fanout = SYNTHETIC[kind]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return temporal_join(*make(spark, sf_dir, n, fanout), tau, strategy, **_options(f"synthetic_{kind}{n}", strategy))

    q, with_, views = synthetic.sql(kind, n, fanout)
    register(f"synthetic_{kind}{n}__{strategy}__{tau}", run, f"{with_}\n{brute_sql(q, views, tau)}")


for _t in (20, 100, 200, 400, 800, 1000):
    add_synthetic("line", "core_interval", _t)
for _k, _names in (("line", ("acyclic", "bag_join", "pairwise")), ("star", ("star", "tree", "pairwise")), ("cycle", ("bag_join", "pairwise"))):
    for _s in _names:
        add_synthetic(_k, _s, 20)
add_synthetic("line", "pairwise", 100)


# -- counts against the threshold -------------------------------------------------------------------------

TAUS = (0, 600, 1440, 2880)
PATTERNS = (("line2", line(2)), ("line3", line(3)), ("star3", star(3)), ("triangle", triangle()))


def durability_curves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many patterns of each kind are at least that durable; each pattern joined once."""
    out = None
    for label, q in PATTERNS:
        rels = graph(spark, sf_dir, q, "handoff_v")
        found = temporal_join(q, {n: _shaped(rels[n], q, n) for n in q.names})
        curve = temporal_agg.durability_curve(found, TAUS).withColumn("pattern", F.lit(label))
        out = curve if out is None else out.unionByName(curve)
    return out.select("pattern", "tau", "n_results")


def _curves_sql() -> str:
    parts, with_ = [], fixtures.with_sql("handoff_v")
    for label, q in PATTERNS:
        views = {}
        for n in q.names:
            a, b = _ends(q, n)
            views[n] = f"{label}_{n}"
            with_ += f",\n{views[n]} AS (SELECT src AS {a}, dst AS {b}, t_lo, t_hi FROM handoff_v)"
        parts.append(f"SELECT '{label}' AS pattern, tau::BIGINT AS tau, (SELECT count(*) FROM {label}_all WHERE t_hi - t_lo >= tau)::BIGINT AS n_results FROM taus")
        with_ += f",\n{label}_all AS ({brute_sql(q, views)})"
    return f"{with_},\ntaus AS (SELECT unnest([{', '.join(map(str, TAUS))}]) AS tau)\n" + "\nUNION ALL ".join(parts)


register("durability_curve", durability_curves, _curves_sql())


def _line2(spark, sf_dir) -> tuple[JoinQuery, Rels]:
    q = line(2)
    rels = graph(spark, sf_dir, q, "handoff_v")
    return q, {n: _shaped(rels[n], q, n) for n in q.names}


_LINE2 = graph_sql(line(2), "handoff_v", 1440)
register("durable_right", lambda s, d: temporal_join(*_line2(s, d), 1440, "acyclic"), _LINE2)
register("durable_after", lambda s, d: durable_after(*_line2(s, d), 1440, lambda q, r, t: temporal_join(q, r, t, "acyclic")), _LINE2)


def durable_both(spark, sf_dir) -> DataFrame:
    q, rels = _line2(spark, sf_dir)
    found = temporal_join(q, {n: shrink(r, 1440, "both") for n, r in rels.items()}, 0, "acyclic")
    return unshrink(found, 1440, "both")


register("durable_both", durable_both, _LINE2)


# -- predicates that become overlap --------------------------------------------------------------------------


def within_tau_events(spark, sf_dir) -> DataFrame:
    """Pairs of events of one type within ten minutes of each other."""
    e = fixtures.event_points(spark, sf_dir)
    a = widen_instants(e.withColumnRenamed("event_id", "e1"), ("event_type", "e1"), "t", 10)
    b = widen_instants(e.withColumnRenamed("event_id", "e2"), ("event_type", "e2"), "t", 10)
    found = overlap.overlap_join(a, b, ("event_type",), method="slab", width=20)
    return found.df.filter("e1 < e2").select("event_type", "e1", "e2")


register("within_tau_events", within_tau_events, f"""{fixtures.with_sql('event_points')}
SELECT a.event_type, a.event_id AS e1, b.event_id AS e2 FROM event_points a JOIN event_points b ON a.event_type = b.event_type AND a.event_id < b.event_id AND abs(a.t - b.t) <= 10""")


def lead_gap_orders(spark, sf_dir) -> DataFrame:
    """Orders that were over at least 400 days before a line of theirs was shipped."""
    o = load(spark, sf_dir, "orders_v").rename(("order", "cust"))
    li = load(spark, sf_dir, "lineitem_v").rename(("order", "part", "supp"))
    a, b = lead_gap(o, li)
    return overlap.overlap_join(a, b, ("order",), tau=400).df


_OL = fixtures.with_sql("orders_v", "lineitem_v")
register("lead_gap_orders", lead_gap_orders, f"""{_OL}
SELECT o_orderkey AS "order", o_custkey AS cust, l_partkey AS part, l_suppkey AS supp, o.t_hi AS t_lo, l.t_lo AS t_hi FROM orders_v o JOIN lineitem_v l ON o_orderkey = l_orderkey WHERE l.t_lo - o.t_hi >= 400""")


def pattern_fit(fit: str) -> Query:
    spans = {"inside": ((0, 3000), (600, 3600), (0, 4200)), "covers": ((0, 200), (100, 400), (50, 300))}[fit]

    def run(spark, sf_dir) -> DataFrame:
        q = triangle()
        rels = graph(spark, sf_dir, q, "handoff_v")
        fitted = {n: coalesce(fit_pattern(_shaped(rels[n], q, n), s, fit)) for n, s in zip(q.names, spans, strict=True)}
        return temporal_join(q, fitted, 0, "bag_join")

    with_ = fixtures.with_sql("handoff_v")
    for i, (lo, hi) in enumerate(spans):
        a, b = f"x{i + 1}", f"x{(i + 1) % 3 + 1}"
        left, right = (f"t_hi - {hi}", f"t_lo - {lo}") if fit == "inside" else (f"t_lo - {lo}", f"t_hi - {hi}")
        with_ += ",\n" + fixtures._merged(f"f{i}", f"SELECT src AS {a}, dst AS {b}, {left} AS t_lo, {right} AS t_hi FROM handoff_v WHERE {left} <= {right}", f"{a}, {b}")
    register(f"pattern_{fit}", run, f"{with_}\n{brute_sql(triangle(), {'r1': 'f0', 'r2': 'f1', 'r3': 'f2'})}")
    return run


pattern_fit("inside")
pattern_fit("covers")


# -- binary joins ------------------------------------------------------------------------------------------------


def _sides(spark, sf_dir):
    return load(spark, sf_dir, "orders_v").rename(("order", "cust")), load(spark, sf_dir, "lineitem_v").rename(("order", "part", "supp"))


_BINARY = f"""{_OL}
SELECT o_orderkey AS "order", o_custkey AS cust, l_partkey AS part, l_suppkey AS supp, greatest(o.t_lo, l.t_lo) AS t_lo, least(o.t_hi, l.t_hi) AS t_hi
FROM orders_v o JOIN lineitem_v l ON o_orderkey = l_orderkey WHERE greatest(o.t_lo, l.t_lo) + 30 <= least(o.t_hi, l.t_hi)"""
for _m in ("plain", "broadcast", "slab", "dyadic", "scan"):
    register(f"overlap_{_m}", lambda s, d, m=_m: overlap.overlap_join(*_sides(s, d), ("order",), 30, m, 180).df, _BINARY)

_MEETS = "SELECT 1 FROM lineitem_v l WHERE l_orderkey = o_orderkey AND l.t_lo <= o.t_hi AND o.t_lo <= l.t_hi"
register("overlap_semi", lambda s, d: overlap.overlap_semi(*_sides(s, d), ("order",)).df, f'{_OL}\nSELECT o_orderkey AS "order", o_custkey AS cust, t_lo, t_hi FROM orders_v o WHERE EXISTS ({_MEETS})')
register("overlap_anti", lambda s, d: overlap.overlap_anti(*_sides(s, d), ("order",)).df, f'{_OL}\nSELECT o_orderkey AS "order", o_custkey AS cust, t_lo, t_hi FROM orders_v o WHERE NOT EXISTS ({_MEETS})')
register("overlap_outer", lambda s, d: overlap.overlap_outer(*_sides(s, d), ("order",)), f"""{_OL}
SELECT o_orderkey AS "order", o_custkey AS cust, l_partkey AS part, l_suppkey AS supp, coalesce(greatest(o.t_lo, CASE WHEN l_orderkey IS NULL THEN o.t_lo ELSE l.t_lo END), o.t_lo) AS t_lo,
  least(o.t_hi, CASE WHEN l_orderkey IS NULL THEN o.t_hi ELSE l.t_hi END) AS t_hi, l_orderkey IS NOT NULL AS matched
FROM orders_v o LEFT JOIN lineitem_v l ON o_orderkey = l_orderkey AND l.t_lo <= o.t_hi AND o.t_lo <= l.t_hi""")


def interval_pairs(spark, sf_dir, fixture: str = "handoff_purchase_v") -> DataFrame:
    """Purchase hand-offs of unrelated users that overlap for two days, without any key; counted by start."""
    e = load(spark, sf_dir, fixture)
    found = overlap.interval_join(e.rename(("a", "b")), e.rename(("c", "d")), 2880)
    return temporal_agg.summary(distinct_attrs(found.df, ("a", "b", "c", "d")), ["a"])


register("interval_join", interval_pairs, f"""{fixtures.with_sql('handoff_purchase_v')}
{summary_sql("SELECT p.src AS a, greatest(p.t_lo, q.t_lo) AS t_lo, least(p.t_hi, q.t_hi) AS t_hi FROM handoff_purchase_v p, handoff_purchase_v q WHERE greatest(p.t_lo, q.t_lo) + 2880 <= least(p.t_hi, q.t_hi) AND p.src <> q.src AND p.src <> q.dst AND p.dst <> q.src AND p.dst <> q.dst", "a")}""")
register("interval_join_all", lambda s, d: interval_pairs(s, d, "handoff_v"), f"""{fixtures.with_sql('handoff_v')}
{summary_sql("SELECT p.src AS a, greatest(p.t_lo, q.t_lo) AS t_lo, least(p.t_hi, q.t_hi) AS t_hi FROM handoff_v p, handoff_v q WHERE greatest(p.t_lo, q.t_lo) + 2880 <= least(p.t_hi, q.t_hi) AND p.src <> q.src AND p.src <> q.dst AND p.dst <> q.src AND p.dst <> q.dst", "a")}""")


def asof(spark, sf_dir) -> DataFrame:
    """Each order with its customer's latest earlier order of the same status."""
    o = fixtures.table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", F.unix_date(F.col("o_orderdate").cast("date")).cast("long").alias("d"))
    left = o.withColumn("before", F.col("d") - 1)
    right = o.groupBy("o_custkey", "o_orderstatus", "d").agg(F.max("o_orderkey").alias("last_order")).withColumnRenamed("d", "at")
    return overlap.asof_join(left, right, ("o_custkey", "o_orderstatus"), "before", "at", ("last_order",)).select("o_orderkey", "last_order")


_D = "date_diff('day', DATE '1970-01-01', CAST({} AS DATE))"
register("asof", asof, f"""WITH o AS (SELECT o_orderkey, o_custkey, o_orderstatus, {_D.format('o_orderdate')} AS d FROM orders),
r AS (SELECT o_custkey, o_orderstatus, d, max(o_orderkey) AS last_order FROM o GROUP BY 1, 2, 3)
SELECT o.o_orderkey, r.last_order FROM o ASOF LEFT JOIN r ON o.o_custkey = r.o_custkey AND o.o_orderstatus = r.o_orderstatus AND o.d > r.d""")


# -- transforms and aggregates over time -----------------------------------------------------------------------------


def raw_holding(spark, sf_dir) -> TemporalRelation:
    li = load(spark, sf_dir, "lineitem_v").df.select(F.col("l_partkey").alias("part"), LO, HI)
    return TemporalRelation(li, ("part",))


_RAW = fixtures.with_sql("lineitem_v")
for _m, _step in (("overlap", 0), ("adjacent", 1)):
    register(f"coalesce_{_m}", lambda s, d, m=_m: coalesce(raw_holding(s, d), m).df.select("part", LO, HI), f"{_RAW},\n{fixtures._merged('merged', 'SELECT l_partkey AS part, t_lo, t_hi FROM lineitem_v', 'part', _step)}\nSELECT * FROM merged")
register("interval_union_agg", lambda s, d: raw_holding(s, d).df.groupBy("part").agg(interval_union_agg(LO, HI).alias("u")).select("part", F.size("u").cast("long").alias("n_spans"), iv.set_length(F.col("u")).alias("covered")), f"""{_RAW},
{fixtures._merged('merged', 'SELECT l_partkey AS part, t_lo, t_hi FROM lineitem_v', 'part')}
SELECT part, count(*)::BIGINT AS n_spans, sum(t_hi - t_lo)::BIGINT AS covered FROM merged GROUP BY part""")
register("islands_quarters", lambda s, d: load(s, d, "coorder_v").df, f"{fixtures.with_sql('coorder_v')}\nSELECT src, dst, t_lo, t_hi FROM coorder_v")
register("timeslice", lambda s, d: timeslice(load(s, d, "orders_v"), 10_000), f"{fixtures.with_sql('orders_v')}\nSELECT DISTINCT o_orderkey, o_custkey FROM orders_v WHERE t_lo <= 10000 AND t_hi >= 10000")

_EVENTS = """ev AS (SELECT l_partkey AS part, t, sum(d) AS d FROM (SELECT l_partkey, t_lo AS t, 1 AS d FROM lineitem_v UNION ALL SELECT l_partkey, t_hi + 1, -1 FROM lineitem_v) GROUP BY 1, 2 HAVING sum(d) <> 0),
run AS (SELECT part, t AS t_lo, lead(t) OVER w - 1 AS t_hi, sum(d) OVER (PARTITION BY part ORDER BY t ROWS UNBOUNDED PRECEDING)::BIGINT AS n_active FROM ev WINDOW w AS (PARTITION BY part ORDER BY t)),
act AS (SELECT * FROM run WHERE n_active > 0)"""
register("active_count", lambda s, d: temporal_agg.active_count(raw_holding(s, d).df, ("part",)), f"{_RAW},\n{_EVENTS}\nSELECT part, t_lo, t_hi, n_active FROM act")
register("max_depth", lambda s, d: temporal_agg.max_depth(raw_holding(s, d).df, ("part",)), f"{_RAW},\n{_EVENTS}\nSELECT part, max(n_active) AS max_depth, min(t_lo) FILTER (WHERE n_active = m) AS first_at FROM (SELECT *, max(n_active) OVER (PARTITION BY part) AS m FROM act) GROUP BY part")
register("time_weighted", lambda s, d: temporal_agg.time_weighted_average(raw_holding(s, d).df, ("part",)), f"{_RAW},\n{_EVENTS}\nSELECT part, sum(n_active * (t_hi - t_lo + 1))::BIGINT AS row_ticks, sum(t_hi - t_lo + 1)::BIGINT AS ticks FROM act GROUP BY part")
register("top_durable", lambda s, d: temporal_agg.top_durable(temporal_join(*chain(s, d, "tpc3"), 90), 25), f"SELECT *, t_hi - t_lo AS durability FROM ({join_sql(*CHAINS['tpc3'], 90)}) ORDER BY durability DESC, cust, nation, \"order\", part, supp, t_lo, t_hi LIMIT 25")
register("rollup_durability", lambda s, d: temporal_agg.durability_rollup(temporal_join(*chain(s, d, "tpc3"), 90).select("nation", "cust", LO, HI), ("nation", "cust")), f"SELECT nation, cust, count(*)::BIGINT AS n_results, sum(t_hi - t_lo)::BIGINT AS sum_durability, grouping_id(nation, cust)::BIGINT AS level FROM ({join_sql(*CHAINS['tpc3'], 90)}) GROUP BY ROLLUP (nation, cust)")


def absorb_partsupp(spark, sf_dir) -> DataFrame:
    li = load(spark, sf_dir, "lineitem_v").rename(("order", "part", "supp"))
    return absorb(li, load(spark, sf_dir, "partsupp_v").rename(("part", "supp"))).df


register("absorb_partsupp", absorb_partsupp, f"""{fixtures.with_sql('lineitem_v', 'partsupp_v')}
SELECT l_orderkey AS "order", l_partkey AS part, l_suppkey AS supp, greatest(l.t_lo, p.t_lo) AS t_lo, least(l.t_hi, p.t_hi) AS t_hi
FROM lineitem_v l JOIN partsupp_v p ON l_partkey = ps_partkey AND l_suppkey = ps_suppkey WHERE l.t_lo <= p.t_hi AND p.t_lo <= l.t_hi""")


# -- joins without time, and what the theory says -----------------------------------------------------------------------


def _plain_edges(spark, sf_dir) -> DataFrame:
    return load(spark, sf_dir, "handoff_purchase_v").df.select("src", "dst").distinct()


def attrwise_triangle(spark, sf_dir) -> DataFrame:
    q, e = triangle(), cut(_plain_edges(spark, sf_dir), "edges")
    return attrwise_join(q, {n: e.toDF(*q.attrs_of(n)) for n in q.names})


_PLAIN = fixtures.with_sql("handoff_purchase_v") + ",\ne AS (SELECT DISTINCT src, dst FROM handoff_purchase_v)"
register("attrwise_triangle", attrwise_triangle, f"{_PLAIN}\nSELECT a.src AS x1, a.dst AS x2, b.dst AS x3 FROM e a JOIN e b ON a.dst = b.src JOIN e c ON b.dst = c.src AND c.dst = a.src")


def semijoin_line(spark, sf_dir, n: int, fixture: str) -> DataFrame:
    """Walks of n edges, counted by their ends."""
    q, e = line(n), cut(load(spark, sf_dir, fixture).df.select("src", "dst").distinct(), "edges")
    found = semijoin_program(q, {r: e.toDF(*q.attrs_of(r)) for r in q.names}, counted=("x1", f"x{n + 1}"))
    return found.select(F.col("x1").alias("a"), F.col(f"x{n + 1}").alias("b"), F.col("n").alias("n_walks"))


def _walks(n: int) -> str:
    joins = " ".join(f"JOIN e e{i} ON e{i - 1}.dst = e{i}.src" for i in range(2, n + 1))
    return f"SELECT e1.src AS a, e{n}.dst AS b, count(*)::BIGINT AS n_walks FROM e e1 {joins} GROUP BY 1, 2"


# of four edges, the hand-offs of all event types have 1.2e9 walks at a scale factor of 0.01
register("semijoin_line4", lambda s, d: semijoin_line(s, d, 4, "handoff_purchase_v"), f"{_PLAIN}\n{_walks(4)}")
register("semijoin_line3_all", lambda s, d: semijoin_line(s, d, 3, "handoff_v"), f"{fixtures.with_sql('handoff_v')},\ne AS (SELECT DISTINCT src, dst FROM handoff_v)\n{_walks(3)}")


def triangle_via_line3(spark, sf_dir) -> DataFrame:
    """Triangles as a temporal line of three.

    Vertices are ticks: the outer relations are valid at their outer vertex only, so both ends of a
    line must be one vertex.  Every triangle of the undirected graph is found six times.
    """
    und = both_directions(TemporalRelation(_plain_edges(spark, sf_dir).withColumns({LO: F.lit(0), HI: F.lit(0)}), ("src", "dst")))
    und = cut(und.df.select("src", "dst").filter("src <> dst").distinct(), "und")
    at = lambda c: {LO: F.col(c).cast("long"), HI: F.col(c).cast("long")}
    q = line(3)
    always = {LO: F.lit(-(1 << 40)).cast("long"), HI: F.lit(1 << 40).cast("long")}
    rels = {
        "r1": TemporalRelation(und.toDF("x1", "x2").withColumns(at("x1")), ("x1", "x2")),
        "r2": TemporalRelation(und.toDF("x2", "x3").withColumns(always), ("x2", "x3")),
        "r3": TemporalRelation(und.toDF("x3", "x4").withColumns(at("x4")), ("x3", "x4")),
    }
    found = temporal_join(q, rels, 0, "core_interval")
    return found.agg(F.count("*").alias("n_lines"), F.sum(F.when(F.col("x1") == F.col("x4"), 1).otherwise(0)).cast("long").alias("n_closed"))


register("triangle_via_line3", triangle_via_line3, f"""{_PLAIN},
u AS (SELECT src, dst FROM e WHERE src <> dst UNION SELECT dst, src FROM e WHERE src <> dst)
SELECT count(*)::BIGINT AS n_lines, count(*)::BIGINT AS n_closed FROM u a JOIN u b ON a.dst = b.src JOIN u c ON b.dst = c.src AND c.dst = a.src""")


def counterpart_join(spark, sf_dir) -> DataFrame:
    """A temporal line of three whose outer relations are valid at single ticks and whose middle always is, as its
    non-temporal counterpart: the outer relations share one more attribute, the tick."""
    q = line(3)
    edges = graph(spark, sf_dir, q, "handoff_v")
    plain = counterpart(q, ("r1", "r3"))
    frames = {n: _shaped(edges[n], q, n).df.select(*q.attrs_of(n), *([F.col(LO).alias("t")] if n != "r2" else [])) for n in q.names}
    found = attrwise_join(plain, frames)
    return found.groupBy("t").agg(F.count("*").alias("n_results"))


def counterpart_temporal(spark, sf_dir) -> DataFrame:
    """The same by the temporal join itself."""
    q = line(3)
    edges = graph(spark, sf_dir, q, "handoff_v")
    rels = {}
    for n in q.names:
        df = _shaped(edges[n], q, n).df
        df = df.withColumn(HI, F.col(LO)).distinct() if n != "r2" else df.select(*q.attrs_of(n)).distinct().withColumns({LO: F.lit(-(1 << 40)).cast("long"), HI: F.lit(1 << 40).cast("long")})
        rels[n] = TemporalRelation(df, q.attrs_of(n))
    return temporal_join(q, rels, 0, "core_interval").groupBy(F.col(LO).alias("t")).agg(F.count("*").alias("n_results"))


_COUNTERPART = f"""{fixtures.with_sql('handoff_v')},
m AS (SELECT DISTINCT src, dst FROM handoff_v), o AS (SELECT DISTINCT src, dst, t_lo FROM handoff_v)
SELECT a.t_lo AS t, count(*)::BIGINT AS n_results FROM o a JOIN m ON a.dst = m.src JOIN o c ON m.dst = c.src AND a.t_lo = c.t_lo GROUP BY 1"""
register("counterpart_line3__attrwise", counterpart_join, _COUNTERPART)
register("counterpart_line3__core_interval", counterpart_temporal, _COUNTERPART)


def text_form(spark, sf_dir) -> DataFrame:
    load(spark, sf_dir, "orders_v").df.createOrReplaceTempView("tj_orders")
    load(spark, sf_dir, "lineitem_v").df.createOrReplaceTempView("tj_lines")
    load(spark, sf_dir, "customer_v").df.createOrReplaceTempView("tj_customers")
    text = "tj_customers AS c (c_custkey cust, c_nationkey nation), tj_orders AS o (o_orderkey order, o_custkey cust), tj_lines AS l (l_orderkey order, l_partkey part, l_suppkey supp)"
    return tjoin_sql(spark, text, "INTERVAL '90' DAY")


register("text_form_tpc3", text_form, join_sql(*CHAINS["tpc3"], 90))
