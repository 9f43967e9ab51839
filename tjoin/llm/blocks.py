"""Exact deduplication by deterministic block naming.

A text, without white space, is cut into blocks of a fixed number of bytes.  The
distinct blocks are sorted and named by integers; then adjacent pairs of names
are named again, level by level, until every document has one name.  Documents
with the same number of levels and the same last name are equal, byte for byte:
a name stands for one block or one pair only.

Only distinct blocks are shuffled with their bytes.  Occurrences carry a 128-bit
hash; before names are joined on it, it is proved that no two distinct blocks
share one, and otherwise the join is on the bytes themselves.

Defined results: a null text counts as empty, and empty texts are equal to each
other; rows that agree in everything are all but one dropped (ties in length go
to the smallest key, null keys last, then to the first row); an empty table gives
an empty table.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tjoin.llm.common import SPACE, Scratch, text_of

#: Bytes in a block.
BLOCK = 2048


def normalised(column: str = "text") -> Column:
    return F.regexp_replace(text_of(column), SPACE + "+", "")


def _hash(block: Column) -> Column:
    return F.struct(F.xxhash64(block).alias("a"), F.xxhash64(F.lit(7), block).alias("b"))


def _cut(raw: Column, block: int) -> Column:
    """The blocks of a binary value; an empty value is one empty block."""
    last = F.greatest(F.ceil(F.octet_length(raw) / F.lit(block)), F.lit(1)).cast("int")
    return F.transform(F.sequence(F.lit(0), last - 1), lambda i: F.substring(raw, i * block + 1, F.lit(block)))


def name_texts(docs: DataFrame, scratch: Scratch, content: Column, extra: dict[str, Column], block: int = BLOCK, hasher: Callable[[Column], Column] = _hash) -> DataFrame:
    """One row per input row: ``extra`` and its identity (levels, name), written to the scratch folder."""
    raw = content.cast("binary")
    base = docs.select(F.monotonically_increasing_id().alias("row"), *[c.alias(n) for n, c in extra.items()], raw.alias("raw"))
    rows = scratch.write(base.select("row", *extra, F.transform(_cut(F.col("raw"), block), hasher).alias("hashes")))
    cut = docs.select(F.explode(_cut(raw, block)).alias("block")).select(hasher(F.col("block")).alias("h"), "block")
    # blocks that differ stay apart: the bytes are part of the key
    distinct = cut.groupBy("h", "block").agg(F.count("*").alias("n"))
    names = scratch.write(distinct.sortWithinPartitions("h", "block").select("h", F.monotonically_increasing_id().alias("name")))
    size = F.size("hashes").alias("n")
    if names.groupBy("h").count().filter("count > 1").limit(1).count():
        names = scratch.write(distinct.sortWithinPartitions("h", "block").select("block", F.monotonically_increasing_id().alias("name")))
        whole = scratch.write(base.select("row", *extra, F.octet_length("raw").alias("bytes"), "raw"))
        rows = whole.select("row", *extra)
        n = F.greatest(F.ceil(F.col("bytes") / F.lit(block)), F.lit(1)).cast("int").alias("n")
        blocks = whole.select("row", n, F.posexplode(_cut(F.col("raw"), block)).alias("pos", "block"))
        named = blocks.join(names, "block").select("row", "n", "pos", "name")
    else:
        named = rows.select("row", size, F.posexplode("hashes").alias("pos", "h")).join(names, "h").select("row", "n", "pos", "name")
    named = scratch.write(named)
    longest = named.agg(F.max("n")).first()[0] or 1
    levels, done = 0, []
    while True:
        # texts that are down to one name are finished; of the others, adjacent names are paired
        done.append(named.filter("n = 1").select("row", F.lit(levels).alias("levels"), "name"))
        if longest == 1:
            break
        left, right = (F.max(F.when(F.col("pos") % 2 == side, F.col("name"))) for side in (0, 1))
        fewer = F.ceil(F.first("n") / F.lit(2)).cast("int").alias("n")
        by_row = named.filter("n > 1").groupBy("row", F.floor(F.col("pos") / 2).cast("int").alias("pos"))
        pairs = scratch.write(by_row.agg(fewer, left.alias("l"), F.coalesce(right, F.lit(-1)).alias("r")))
        kinds = pairs.groupBy("l", "r").agg(F.count("*").alias("count")).sortWithinPartitions("l", "r")
        kinds = scratch.write(kinds.select("l", "r", F.monotonically_increasing_id().alias("name")))
        named = scratch.write(pairs.join(kinds, ["l", "r"]).select("row", "n", "pos", "name"))
        scratch.drop(pairs, kinds)
        levels, longest = levels + 1, -(-longest // 2)
    identity = done[0]
    for d in done[1:]:
        identity = identity.unionByName(d)
    return scratch.write(rows.select("row", *extra).join(identity, "row"))


def exact_groups(docs: DataFrame, key: str = "doc_id", text: str = "text", block: int = BLOCK, hasher: Callable[[Column], Column] = _hash) -> DataFrame:
    """(key, keep_id, group_size, kept, text_sha256) for every row of ``docs``.

    Kept is the row with the most code points in its original text, then the smallest key.
    """
    scratch = Scratch(docs.sparkSession, "exact")
    clean = normalised(text)
    rows = name_texts(docs, scratch, clean, {"key": F.col(key), "n_chars": F.length(text_of(text)), "sha": F.sha2(clean, 256)}, block, hasher)
    best = F.min(F.struct((-F.col("n_chars")).alias("shorter"), F.col("key").isNull().alias("no_key"), F.col("key"), F.col("row")))
    groups = scratch.write(rows.groupBy("levels", "name").agg(F.count("*").alias("group_size"), best.alias("best")))
    out = rows.join(groups, ["levels", "name"])
    return out.select(
        F.col("key").alias(key),
        F.col("best.key").alias("keep_id"),
        "group_size",
        (F.col("row") == F.col("best.row")).alias("kept"),
        F.col("sha").alias("text_sha256"),
    )
