"""Written cuts: tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Where the session has none, a temporary one is set if all runs on one machine, else it is an error.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    context = spark.sparkContext
    at = context._jsc.sc().getCheckpointDir()
    if at.isDefined():
        return at.get()
    if not re.fullmatch(r"local(\[[^\]]*\])?", context.master):
        raise RuntimeError("spark.checkpoint.dir is not set; it must name a folder that driver and executors share")
    folder = tempfile.mkdtemp(prefix="tjoin-shared-")
    context.setCheckpointDir(folder)
    return folder


def cut(df: DataFrame, label: str = "cut") -> DataFrame:
    """Write ``df`` and read it back.

    Ends the lineage where a plan would otherwise be copied by several readers.  The
    table survives lost executors, gives AQE exact sizes and carries no partitioning, so
    later joins may split skewed keys.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def free_cuts() -> int:
    """Delete every table that ``cut`` has written so far; for long sessions, once their readers are done."""
    freed = len(_written)
    while _written:
        spark, path = _written.pop()
        target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
    return freed


def _sweep() -> None:
    try:
        free_cuts()
    except Exception:  # noqa: BLE001  the session is over; its folder is scratch
        return


atexit.register(_sweep)
