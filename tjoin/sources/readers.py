"""Relations from files, tables and rows; results to files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tjoin.functions.intervals import slab_of
from tjoin.model import HI, LO, TemporalRelation, relation, timeless

FORMATS = ("parquet", "orc", "csv", "json", "text")


def read_relation(spark: SparkSession, path: str, fmt: str, attrs, lo=LO, hi=HI, schema: T.StructType | str | None = None, always: bool = False, null_as: str | None = None, **options) -> TemporalRelation:
    """A relation from files; only its attributes and bounds are read."""
    if fmt not in FORMATS:
        raise ValueError(f"format {fmt!r} is none of {FORMATS}")
    reader = spark.read.format(fmt).options(**options)
    if schema is not None:
        reader = reader.schema(schema)
    elif fmt in ("csv", "json"):
        raise ValueError(f"{fmt} files need a schema: inferring it would read them twice")
    df = reader.load(path)
    return timeless(df, attrs) if always else relation(df, attrs, lo, hi, null_as)


def table_relation(spark: SparkSession, name: str, attrs, lo=LO, hi=HI) -> TemporalRelation:
    return relation(spark.table(name), attrs, lo, hi)


def row_relation(spark: SparkSession, attrs, rows, kind: str = "string") -> TemporalRelation:
    """Literal rows: attribute values, then lo and hi."""
    attrs = tuple(attrs)
    schema = ", ".join([*(f"{a} {kind}" for a in attrs), f"{LO} long", f"{HI} long"])
    return relation(spark.createDataFrame(list(rows), schema), attrs)


def write_by_slab(df: DataFrame, path: str, width: int, keys=(), mode: str = "error") -> None:
    """Partitioned by the slab of the start and sorted by key, so readers can skip by time and key."""
    df.withColumn("slab", slab_of(LO, width)).repartition("slab").sortWithinPartitions("slab", *keys, LO).write.mode(mode).partitionBy("slab").parquet(path)


def read_by_slab(spark: SparkSession, path: str, width: int, attrs, within: tuple[int, int] | None = None, longest: int | None = None) -> TemporalRelation:
    """``within`` prunes slabs: starts after its end, and before its start less the longest interval."""
    df = spark.read.parquet(path)
    if within is not None:
        df = df.filter((F.col("slab") <= within[1] // width) & (F.col(LO) <= within[1]) & (F.col(HI) >= within[0]))
        if longest is not None:
            df = df.filter(F.col("slab") >= (within[0] - longest) // width)
    return relation(df, attrs)


def noop(df: DataFrame) -> None:
    """Run the whole plan and keep nothing, for timing."""
    df.write.format("noop").mode("overwrite").save()
