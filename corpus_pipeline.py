"""The corpus pipeline: five stages over ``documents``, each written as Parquet and read again.

Toxic documents go; repeated chunks of lines go, but for their first occurrence; of
each group of near duplicates one document stays; sources are mixed to their target
weights; what is left is packed into training sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tjoin.llm import line_chunks, mixing, packing, simhash, toxicity
from tjoin.llm.common import Scratch, crc_mod, free_name, row_tag

#: Near duplicates: five-word shingles, an exact similarity of 0.8 or more.
NEAR = {"words": 5, "similarity": 0.8}


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score less than 0.5 stay, rows with a null key or text as any other."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").filter(crc_mod("doc_id", 5) != 0)
    name = free_name(docs, "toxicity")
    scored = toxicity.score(docs, toxicity.fit(docs, labels), name=name)
    return scored.filter(F.col(f"{name}.score") < 0.5).select(*[F.col(f"`{c}`") for c in docs.columns])


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows stay; of a passage that texts share, only the first occurrence does.  Null and empty texts stay as they are."""
    return line_chunks.dedup_lines(docs, extend=True).select(*[F.col(f"`{c}`") for c in docs.columns])


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The row with the smallest doc_id of each group stays, null ids last; rows are told apart by a tag, so ids may be
    null or repeated.  Texts without words are equal to each other."""
    scratch = Scratch(spark, "near")
    tag = free_name(docs, "tag")
    tagged = scratch.write(row_tag(docs, tag))
    kept = simhash.similar_parts(tagged, tag, **NEAR).select(F.col("first.tag").alias(tag))
    return tagged.join(kept, tag, "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns])


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows repeated or left out until each source has its share of words; a null source is one of its own; texts without words are never repeated by chance."""
    return mixing.mix_documents(docs, mixing.word_count())


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each piece of a document and its place in a sequence; a document's end counts as a word."""
    return packing.pack_documents(docs, mixing.word_count() + 1)


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_repeated_lines),
    ("near dedup", drop_near_duplicates),
    ("mix", mix_sources),
    ("pack", pack_sequences),
]

#: The first stage learns a model, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = scratch.write(stage(spark, docs, sf_dir))
    return docs
