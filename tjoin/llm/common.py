"""Helpers shared by the corpus operators: written cuts, indexes, word patterns."""

from __future__ import annotations

import atexit
import ctypes
import gc
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tjoin.storage import shared_dir

#: White space as the contracts define it: space and the control characters 9 to 13.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"

_roots: list[tuple[SparkSession, str]] = []


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def _sweep() -> None:
    for spark, path in _roots:
        try:
            _delete(spark, path)
        except Exception:  # noqa: BLE001  the session has ended; the folder is scratch
            return


atexit.register(_sweep)


class Scratch:
    """Tables written to the shared folder to cut lineage.

    A written table survives lost executors, gives AQE exact sizes, and has no
    partitioning of its own, so later joins can split skewed keys on both sides.
    """

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"
        self._n = 0
        self._paths: dict[int, tuple[DataFrame, str]] = {}
        _roots.append((spark, self.root))

    def write(self, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{self._n}"
        self._n += 1
        df.write.option("compression", "zstd").parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self._paths[id(out)] = (out, path)
        return out

    def drop(self, *tables: DataFrame) -> None:
        """Delete tables that no later step reads."""
        for table in tables:
            found = self._paths.pop(id(table), None)
            if found:
                _delete(self.spark, found[1])


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of finished steps now, not at its next collection.

    Only files whose data frames are no longer referenced go; call it after a table is written.
    The driver keeps hold of what ran last, so something small runs first.
    """
    gc.collect()
    spark.range(1).write.format("noop").mode("overwrite").save()
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def give_back() -> None:
    """Return memory that a Python worker has freed to the system, as idle workers live on between stages."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def text_of(column: str = "text") -> Column:
    """The text, null counting as empty."""
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def crc_mod(column: str, modulus: int) -> Column:
    return F.crc32(F.col(column).cast("string").cast("binary")) % modulus


def ascii_lower(column: Column) -> Column:
    return F.translate(column, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


#: Bits of a membership filter: 4 MB, whatever the data is.
FILTER_BITS = 1 << 25
_PAGE = 1 << 15  # bits of one row of a filter, fixed by Spark's bitmap functions


def _place(value: Column) -> Column:
    return F.pmod(value, F.lit(FILTER_BITS))


def filter_of(df: DataFrame, value: Column) -> DataFrame:
    """(page, bits): a bitmap of fixed size with a bit set for every long ``value``.

    It may be broadcast at any size of ``df``: it has at most FILTER_BITS / 8 bytes.  The
    values are shuffled, not the bitmaps of each task, which are larger.
    """
    at = df.select(_place(value).alias("at"))
    rows = at.select(F.floor(F.col("at") / _PAGE).cast("int").alias("page"), (F.col("at") % _PAGE).alias("bit")).repartition("page")
    return rows.groupBy("page").agg(F.bitmap_construct_agg("bit").alias("bits"))


def flagged(df: DataFrame, value: Column, bitmap: DataFrame, name: str) -> DataFrame:
    """``df`` with a boolean ``name``: false only where ``value`` is in no row that the filter was made from."""
    page, bits = free_name(df, f"{name}_page"), free_name(df, f"{name}_bits")
    found = F.broadcast(bitmap.select(F.col("page").alias(page), F.col("bits").alias(bits)))
    at = _place(value)
    byte = F.conv(F.hex(F.substring(F.col(bits), (at % _PAGE / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    bit = F.getbit(byte, (at % 8).cast("int"))
    met = df.join(found, F.floor(at / _PAGE).cast("int") == F.col(page), "left")
    return met.withColumn(name, F.coalesce(bit == 1, F.lit(False))).drop(page, bits)


def row_tag(df: DataFrame, name: str) -> DataFrame:
    """A row number that is unique, not dense.  Write the result before using it twice."""
    return df.withColumn(name, F.monotonically_increasing_id())


def free_name(df: DataFrame, stem: str) -> str:
    """A column name that the table does not have yet."""
    taken = {c.lower() for c in df.columns}
    name = stem
    while name.lower() in taken:
        name += "_"
    return name


def arrow_schema(schema: T.StructType):
    from pyspark.sql.pandas.types import to_arrow_schema

    return to_arrow_schema(schema)


_SIMPLE = {
    "long": T.LongType(), "int": T.IntegerType(), "double": T.DoubleType(), "string": T.StringType(),
    "binary": T.BinaryType(), "boolean": T.BooleanType(), "longs": T.ArrayType(T.LongType()), "doubles": T.ArrayType(T.DoubleType()),
}


def struct_of(fields: str) -> T.StructType:
    """A struct from "name type, ..." with simple types; needs no running session."""
    return T.StructType([T.StructField(name, _SIMPLE[kind]) for name, kind in (f.split() for f in fields.split(","))])
