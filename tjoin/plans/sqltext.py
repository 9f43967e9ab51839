"""A small text form of temporal joins, for use beside SQL."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from tjoin.model import HI, LO, relation
from tjoin.plans.hypergraph import JoinQuery
from tjoin.plans.planner import temporal_join

_PART = re.compile(r"\s*([A-Za-z_][\w.]*)\s*(?:AS\s+(\w+)\s*)?\(([^)]*)\)\s*", re.I)


def parse(text: str) -> list[tuple[str, str, list[tuple[str, str]]]]:
    """(table, name, [(column, attribute)]) of "table AS name (column attribute, ...), ...".

    A column without an attribute goes by its own name.
    """
    out, at = [], 0
    while at < len(text):
        m = _PART.match(text, at)
        if not m:
            raise ValueError(f"cannot read the join from {text[at:]!r}")
        columns = []
        for item in m[3].split(","):
            words = item.split()
            if not 1 <= len(words) <= 2:
                raise ValueError(f"cannot read the column {item!r}")
            columns.append((words[0], words[-1]))
        out.append((m[1], m[2] or f"r{len(out) + 1}", columns))
        at = m.end()
        if at < len(text):
            if text[at] != ",":
                raise ValueError(f"a comma is missing before {text[at:]!r}")
            at += 1
    return out


def tjoin_sql(spark: SparkSession, text: str, tau=0, view: str | None = None, strategy: str = "auto", lo: str = LO, hi: str = HI, unit: str = "days") -> DataFrame:
    """Run a join in text form over tables or views that have the bound columns; register it as a view if asked."""
    parts = parse(text)
    q = JoinQuery.of({name: tuple(a for _, a in columns) for _, name, columns in parts})
    rels = {}
    for source, name, columns in parts:
        df = spark.table(source).selectExpr(*[f"`{c}` AS `{a}`" for c, a in columns], f"`{lo}` AS {LO}", f"`{hi}` AS {HI}")
        rels[name] = relation(df, [a for _, a in columns])
    out = temporal_join(q, rels, tau, strategy, unit)
    if view:
        out.createOrReplaceTempView(view)
    return out
