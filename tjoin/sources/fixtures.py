"""The given tables as interval-stamped relations, and the same as SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tjoin.functions.ticks import to_ticks
from tjoin.model import HI, LO, TemporalRelation, relation, timeless
from tjoin.operators.transforms import islands, merge_intervals


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _normal(df: DataFrame, attrs: tuple[str, ...], lo: Column, hi: Column) -> TemporalRelation:
    return TemporalRelation(merge_intervals(relation(df, attrs, lo, hi).df, attrs).select(*attrs, LO, HI), attrs)


def customer_v(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    """A customer is valid from the first to the last of its orders."""
    o = table(spark, sf_dir, "orders").select("o_custkey", to_ticks("o_orderdate").alias("d"))
    span = o.groupBy("o_custkey").agg(F.min("d").alias(LO), F.max("d").alias(HI))
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    return relation(c.join(span, F.col("c_custkey") == F.col("o_custkey")), ("c_custkey", "c_nationkey")).keyed(["c_custkey"])


def orders_v(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    d = to_ticks("o_orderdate")
    days = F.when(F.col("o_orderstatus") == "O", 720).when(F.col("o_orderstatus") == "P", 360).otherwise(180)
    return _normal(table(spark, sf_dir, "orders"), ("o_orderkey", "o_custkey"), d, d + days).keyed(["o_orderkey"])


def _shipped(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, Column, Column]:
    d = to_ticks("l_shipdate")
    return table(spark, sf_dir, "lineitem"), d, d + (F.col("l_quantity").cast("long") * 10)


def lineitem_v(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    return _normal(_shipped(spark, sf_dir)[0], ("l_orderkey", "l_partkey", "l_suppkey"), *_shipped(spark, sf_dir)[1:])


def partsupp_v(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    li, d, _ = _shipped(spark, sf_dir)
    ps = li.groupBy(F.col("l_partkey").alias("ps_partkey"), F.col("l_suppkey").alias("ps_suppkey")).agg((F.min(d) - 90).alias(LO), (F.max(d) + 90).alias(HI))
    return relation(ps, ("ps_partkey", "ps_suppkey")).keyed(["ps_partkey", "ps_suppkey"])


def supplier_v(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    return timeless(table(spark, sf_dir, "supplier"), ("s_suppkey", "s_nationkey")).keyed(["s_suppkey"])


def holding_v(spark: SparkSession, sf_dir: str) -> TemporalRelation:
    li, d, end = _shipped(spark, sf_dir)
    o = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("cust"))
    rows = li.select("l_orderkey", F.col("l_partkey").alias("part"), d.alias(LO), end.alias(HI)).join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    return _normal(rows, ("cust", "part"), F.col(LO), F.col(HI))


def handoff_v(spark: SparkSession, sf_dir: str, event_type: str | None = None) -> TemporalRelation:
    """From each event's user to the next event's, valid for as many hours as the event says.

    The order of all events is one sequence: its sort is global, so it is split by minute first
    and each minute's last event is handed the next one's first.
    """
    e = table(spark, sf_dir, "events").select("ts", "event_id", "user_id", "event_type", "props")
    by_part = Window.partitionBy("_part").orderBy("ts", "event_id")
    e = e.withColumn("_part", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 60_000_000)).withColumn("dst", F.lead("user_id").over(by_part))
    first = e.groupBy("_part").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("_first"))
    parts = Window.orderBy("_part")  # a row a minute
    after = first.select("_part", F.lead("_first").over(parts).alias("_next"))
    e = e.join(after, "_part").withColumn("dst", F.coalesce("dst", "_next"))
    lo = to_ticks("ts", "minutes")
    hours = F.get_json_object("props", "$.k").cast("long")
    e = e.filter(F.col("dst").isNotNull() & (F.col("dst") != F.col("user_id")))
    if event_type:
        e = e.filter(F.col("event_type") == event_type)
    return _normal(e.withColumnRenamed("user_id", "src"), ("src", "dst"), lo, lo + hours * 60)


def coorder_v(spark: SparkSession, sf_dir: str, priority: str = "1-URGENT") -> TemporalRelation:
    """Two parts in one urgent order, in runs of consecutive quarters."""
    o = table(spark, sf_dir, "orders").filter(F.col("o_orderpriority") == priority).select("o_orderkey", to_ticks("o_orderdate", "quarters").alias("q"))
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct().join(o, F.col("l_orderkey") == F.col("o_orderkey")).select("l_orderkey", "l_partkey", "q")
    other = li.select(F.col("l_orderkey").alias("k"), F.col("l_partkey").alias("dst"))
    pairs = li.join(other, (F.col("l_orderkey") == F.col("k")) & (F.col("l_partkey") < F.col("dst"))).select(F.col("l_partkey").alias("src"), "dst", "q")
    return relation(islands(pairs, ("src", "dst"), "q"), ("src", "dst"))


def event_points(spark: SparkSession, sf_dir: str, unit: str = "minutes") -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", to_ticks("ts", unit).alias("t"))


# -- the same for DuckDB ---------------------------------------------------------------------------


def _merged(name: str, source: str, keys: str, step: int = 0) -> str:
    """CTEs that merge a table's intervals per key."""
    return f"""{name}_0 AS (SELECT DISTINCT {keys}, t_lo, t_hi FROM ({source})),
{name}_1 AS (SELECT *, max(t_hi) OVER (PARTITION BY {keys} ORDER BY t_lo, t_hi ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS m FROM {name}_0),
{name}_2 AS (SELECT *, sum(CASE WHEN m IS NULL OR t_lo > m + {step} THEN 1 ELSE 0 END) OVER (PARTITION BY {keys} ORDER BY t_lo, t_hi ROWS UNBOUNDED PRECEDING) AS g FROM {name}_1),
{name} AS (SELECT {keys}, min(t_lo)::BIGINT AS t_lo, max(t_hi)::BIGINT AS t_hi FROM {name}_2 GROUP BY {keys}, g)"""


_DAY = "date_diff('day', DATE '1970-01-01', CAST({} AS DATE))"
_SHIP = _DAY.format("l_shipdate")
_ORDER = _DAY.format("o_orderdate")
_MINUTE = "(epoch_us(CAST(ts AS TIMESTAMP)) // 60000000)"

_HANDOFF = f"""SELECT user_id AS src, dst, {_MINUTE} AS t_lo, {_MINUTE} + 60 * CAST(json_extract_string(props, '$.k') AS BIGINT) AS t_hi, event_type
FROM (SELECT *, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND dst <> user_id"""

SQL = {
    "customer_v": f"customer_v AS (SELECT c_custkey, c_nationkey, min({_ORDER})::BIGINT AS t_lo, max({_ORDER})::BIGINT AS t_hi FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1, 2)",
    "orders_v": _merged("orders_v", f"SELECT o_orderkey, o_custkey, {_ORDER} AS t_lo, {_ORDER} + CASE o_orderstatus WHEN 'O' THEN 720 WHEN 'P' THEN 360 ELSE 180 END AS t_hi FROM orders", "o_orderkey, o_custkey"),
    "lineitem_v": _merged("lineitem_v", f"SELECT l_orderkey, l_partkey, l_suppkey, {_SHIP} AS t_lo, {_SHIP} + 10 * CAST(l_quantity AS BIGINT) AS t_hi FROM lineitem", "l_orderkey, l_partkey, l_suppkey"),
    "partsupp_v": f"partsupp_v AS (SELECT l_partkey AS ps_partkey, l_suppkey AS ps_suppkey, (min({_SHIP}) - 90)::BIGINT AS t_lo, (max({_SHIP}) + 90)::BIGINT AS t_hi FROM lineitem GROUP BY 1, 2)",
    "supplier_v": "supplier_v AS (SELECT DISTINCT s_suppkey, s_nationkey, -2305843009213693952 AS t_lo, 2305843009213693952 AS t_hi FROM supplier)",
    "holding_v": _merged("holding_v", f"SELECT o_custkey AS cust, l_partkey AS part, {_SHIP} AS t_lo, {_SHIP} + 10 * CAST(l_quantity AS BIGINT) AS t_hi FROM lineitem JOIN orders ON l_orderkey = o_orderkey", "cust, part"),
    "handoff_v": _merged("handoff_v", _HANDOFF, "src, dst"),
    "handoff_purchase_v": _merged("handoff_purchase_v", f"SELECT * FROM ({_HANDOFF}) WHERE event_type = 'purchase'", "src, dst"),
    "coorder_v": """coorder_p AS (SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst, year(o_orderdate) * 4 + quarter(o_orderdate) - 1 AS q
FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey JOIN orders ON a.l_orderkey = o_orderkey WHERE o_orderpriority = '1-URGENT'),
coorder_v AS (SELECT src, dst, min(q)::BIGINT AS t_lo, max(q)::BIGINT AS t_hi FROM (SELECT *, q - row_number() OVER (PARTITION BY src, dst ORDER BY q) AS g FROM coorder_p) GROUP BY src, dst, g)""",
    "event_points": f"event_points AS (SELECT event_id, user_id, event_type, {_MINUTE}::BIGINT AS t FROM events)",
}


def with_sql(*names: str) -> str:
    """A WITH clause of the named fixtures."""
    return "WITH " + ",\n".join(SQL[n] for n in names)
