"""Relations with many live pairs and few full results, from the keys of ``orders``.

In a line, intervals come in phases so that neighbours overlap and relations two apart do
not: every binary step is alive and nearly every triple dead.  In a star, keys are split into
classes and in each class another leg is shifted away, so that no fixed order avoids all
of them.  Planted rows have keys of their own and intervals whose common part has a chosen
length, up to ``longest``, so results thin out as the threshold grows and vanish beyond it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tjoin.model import HI, LO, TemporalRelation
from tjoin.plans.hypergraph import JoinQuery, cycle, line, star

#: One order in so many is planted; its length is a multiple of STEP up to LONGEST.
PLANT, STEP, LONGEST = 97, 10, 1000
#: Ticks of a phase; neighbours overlap by half of it.
PHASE = 100


def _ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/orders.parquet").select(F.col("o_orderkey").cast("long").alias("i"))


def _length(i):
    """Planted lengths: STEP, 2 STEP, ... LONGEST - STEP."""
    return F.pmod(F.floor(i / PLANT), F.lit(LONGEST // STEP - 1)) * STEP + STEP


def _edge(ids: DataFrame, a: str, b: str, left, right, lo, hi) -> TemporalRelation:
    i = F.col("i")
    planted = F.pmod(i, F.lit(PLANT)) == 0
    rows = ids.select(
        F.when(planted, -i - 1).otherwise(left(i)).cast("long").alias(a),
        F.when(planted, -i - 1).otherwise(right(i)).cast("long").alias(b),
        F.when(planted, F.lit(0)).otherwise(lo(i)).cast("long").alias(LO),
        F.when(planted, _length(i)).otherwise(hi(i)).cast("long").alias(HI),
    )
    return TemporalRelation(rows, (a, b))


def _middle(fanout: int, n: int, k: int):
    """The value of a middle attribute: each of about n / fanout values has ``fanout`` rows on either side."""
    groups = max(n // fanout, 1)
    return lambda i: F.pmod(i * (2 * k + 1), F.lit(groups))


def size(spark: SparkSession, sf_dir: str) -> int:
    return _ids(spark, sf_dir).agg(F.max("i")).first()[0] + 1


def syn_line(spark: SparkSession, sf_dir: str, n_edges: int = 4, fanout: int = 20) -> tuple[JoinQuery, dict[str, TemporalRelation]]:
    q, ids, n = line(n_edges), _ids(spark, sf_dir), size(spark, sf_dir)
    rels = {}
    for k, name in enumerate(q.names):
        a, b = q.attrs_of(name)
        end = lambda i: i  # noqa: E731  outer attributes differ from row to row
        left = _middle(fanout, n, k) if k else end
        right = _middle(fanout, n, k + 1) if k < n_edges - 1 else end
        rels[name] = _edge(ids, a, b, left, right, lambda i, k=k: F.lit(k * PHASE // 2 + 2 * k), lambda i, k=k: F.lit(k * PHASE // 2 + PHASE // 2 + 2 * k + 5))
    return q, rels


def syn_star(spark: SparkSession, sf_dir: str, legs: int = 4, fanout: int = 8) -> tuple[JoinQuery, dict[str, TemporalRelation]]:
    q, ids, n = star(legs), _ids(spark, sf_dir), size(spark, sf_dir)
    key = _middle(fanout, n, 0)
    rels = {}
    for k, name in enumerate(q.names):
        away = lambda i, k=k: F.pmod(key(i), F.lit(legs)) == k
        a, b = q.attrs_of(name)
        rels[name] = _edge(ids, a, b, lambda i: i, key, lambda i, f=away: F.when(f(i), 10 * PHASE).otherwise(0), lambda i, f=away: F.when(f(i), 11 * PHASE).otherwise(PHASE))
    return q, rels


def syn_cycle(spark: SparkSession, sf_dir: str, n_edges: int = 4, fanout: int = 12) -> tuple[JoinQuery, dict[str, TemporalRelation]]:
    q, ids, n = cycle(n_edges), _ids(spark, sf_dir), size(spark, sf_dir)
    rels = {}
    for k, name in enumerate(q.names):
        a, b = q.attrs_of(name)
        left, right = _middle(fanout, n, k), _middle(fanout, n, (k + 1) % n_edges)
        rels[name] = _edge(ids, a, b, left, right, lambda i, k=k: F.lit(k * PHASE // 2 + 2 * k), lambda i, k=k: F.lit(k * PHASE // 2 + PHASE // 2 + 2 * k + 5))
    return q, rels


# -- the same for DuckDB --------------------------------------------------------------------------


def sql(kind: str, n_edges: int, fanout: int) -> tuple[JoinQuery, str, dict[str, str]]:
    """(query, WITH clause, view of each relation)."""
    q = {"line": line, "star": star, "cycle": cycle}[kind](n_edges)
    parts = [f"ids AS (SELECT o_orderkey::BIGINT AS i, o_orderkey % {PLANT} = 0 AS p, (SELECT greatest((max(o_orderkey) + 1) // {fanout}, 1) FROM orders) AS g FROM orders)"]
    length = f"((i // {PLANT}) % {LONGEST // STEP - 1}) * {STEP} + {STEP}"
    for k, name in enumerate(q.names):
        a, b = q.attrs_of(name)
        mid = lambda j: f"(i * {2 * j + 1}) % g"
        if kind == "star":
            left, right = "i", mid(0)
            lo = f"CASE WHEN ({mid(0)}) % {n_edges} = {k} THEN {10 * PHASE} ELSE 0 END"
            hi = f"CASE WHEN ({mid(0)}) % {n_edges} = {k} THEN {11 * PHASE} ELSE {PHASE} END"
        else:
            if kind == "line":
                left, right = mid(k) if k else "i", mid(k + 1) if k < n_edges - 1 else "i"
            else:
                left, right = mid(k), mid((k + 1) % n_edges)
            lo, hi = str(k * PHASE // 2 + 2 * k), str(k * PHASE // 2 + PHASE // 2 + 2 * k + 5)
        case = lambda x: f"(CASE WHEN p THEN -i - 1 ELSE {x} END)::BIGINT"
        parts.append(f"{name} AS (SELECT {case(left)} AS {a}, {case(right)} AS {b}, (CASE WHEN p THEN 0 ELSE {lo} END)::BIGINT AS t_lo, (CASE WHEN p THEN {length} ELSE {hi} END)::BIGINT AS t_hi FROM ids)")
    return q, "WITH " + ",\n".join(parts), {n: n for n in q.names}
