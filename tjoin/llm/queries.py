"""One query per corpus operator, over whole tables, and SQL where SQL can say the same."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tjoin.llm import blocks, html_cut, line_chunks, mixing, ngram, ordinal, packing, simhash, tiff, toxicity
from tjoin.llm.common import crc_mod, text_of


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def held(modulus: int, rest: int) -> Column:
    """Whether a row is held out; rows with a null doc_id are not."""
    return F.coalesce(crc_mod("doc_id", modulus) == rest, F.lit(False))


def op1_block_naming(spark: SparkSession, sf_dir: str) -> DataFrame:
    return blocks.exact_groups(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op2_ngram_trie(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = held(7, 2)
    scored = ngram.score(docs, ~held_out)
    return scored.select("doc_id", held_out.alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op3_best_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sequences of up to 8192 words, a document's end counted as one."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return packing.pack_documents(docs, mixing.word_count() + 1)


def op4_line_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return line_chunks.dedup_lines(docs)


def op5_tiff(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", text_of().alias("text"))
    files = tiff.store(docs.withColumn("n_bytes", F.octet_length("text").cast("long")), "text").drop("text")
    return tiff.read_pages(files, features=tiff.digest, feature_schema=tiff.DIGEST, pixels=False).select("doc_id", "n_bytes", *tiff.DIGEST.fieldNames())


def op6_ordinal_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = held(5, 0)
    model = ordinal.fit(docs, table(spark, sf_dir, "labels").filter(~held_out))
    return ordinal.score(docs, model).select("doc_id", held_out.alias("held_out"), "expected_grade", "tail", "keep")


def op7_toxic_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    labels = table(spark, sf_dir, "labels").filter(crc_mod("doc_id", 5) != 0)
    scored = toxicity.toxicity(docs, labels)
    s = F.col("toxicity.score")
    return scored.select("doc_id", held(5, 0).alias("held_out"), s.alias("score"), (s >= 0.5).cast("int").alias("predicted"), F.size("toxicity.passages").alias("n_passages"))


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    groups = simhash.near_groups(docs)
    return groups.select("doc_id", simhash.hex_fingerprint(F.col("fp")).alias("fingerprint"), F.col("component").alias("component_id"))


def op9_pareto_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return mixing.mix(docs, mixing.word_count()).select("doc_id", "size", "source_size", "target", "taken")


def op10_html_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return html_cut.extract(pages).select("page_id", "url", "text", F.length("text").cast("long").alias("n_chars"))


QUERIES = {f.__name__: f for f in (op1_block_naming, op2_ngram_trie, op3_best_fit, op4_line_chunks, op5_tiff, op6_ordinal_quality, op7_toxic_segments, op8_simhash, op9_pareto_mix, op10_html_cut)}

ORACLE = {
    "op1_block_naming": r"""
WITH n AS (
  SELECT doc_id, length(coalesce(text, '')) AS n_chars,
         regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g') AS clean
  FROM documents
), r AS (
  SELECT doc_id, clean,
         first_value(doc_id) OVER (PARTITION BY clean ORDER BY n_chars DESC, doc_id) AS keep_id,
         count(*) OVER (PARTITION BY clean) AS group_size
  FROM n
)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(clean) AS text_sha256 FROM r
""",
    "op4_line_chunks": r"""
WITH l AS (
  SELECT doc_id, text, line, (i - 1)::BIGINT AS i, count(*) OVER (PARTITION BY doc_id) AS n
  FROM (SELECT doc_id, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents)
), h AS (
  SELECT *, ('0x' || substr(md5(line), 1, 7))::BIGINT AS h FROM l
), b AS (
  SELECT *, i = n - 1 OR (h + 31 * coalesce(lag(h) OVER (PARTITION BY doc_id ORDER BY i), 0)) % 2 = 0 AS is_end FROM h
), c AS (
  SELECT *, coalesce(sum(is_end::INT) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS c FROM b
), k AS (
  SELECT doc_id, c, min(i) AS a, string_agg(line, chr(10) ORDER BY i) AS chunk, count(*) AS n FROM c GROUP BY doc_id, c HAVING count(*) > 1
), f AS (
  SELECT *, row_number() OVER (PARTITION BY chunk ORDER BY doc_id, a) AS nth FROM k
), r AS (
  SELECT c.doc_id, string_agg(CASE WHEN f.nth > 1 THEN NULL ELSE c.line END, chr(10) ORDER BY c.i) AS kept, sum(CASE WHEN f.nth > 1 THEN 1 ELSE 0 END) AS lost
  FROM c LEFT JOIN f ON c.doc_id = f.doc_id AND c.c = f.c GROUP BY c.doc_id
)
SELECT d.doc_id, CASE WHEN d.text IS NULL THEN NULL ELSE coalesce(r.kept, '') END AS text, coalesce(r.lost, 0)::BIGINT AS removed_lines
FROM documents d LEFT JOIN r USING (doc_id)
""",
    "op9_pareto_mix": r"""
WITH d AS (
  SELECT doc_id, source,
         len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         (('0x' || substr(md5('mix' || coalesce(doc_id::VARCHAR, '')), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0 AS u
  FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size, ((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::DOUBLE AS w
  FROM d GROUP BY source
), c AS (
  SELECT *, 3.0::DOUBLE * source_size AS cap, 3.0::DOUBLE * source_size / w AS ratio FROM s
), l AS (
  SELECT *,
    (1.0::DOUBLE * sum(source_size) OVER ()::BIGINT - coalesce(sum(cap) OVER b, 0.0))
      / (sum(w) OVER () - coalesce(sum(w) OVER b, 0.0)) AS level_here
  FROM c
  WINDOW b AS (ORDER BY ratio, source_size, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), t AS (
  SELECT source, source_size,
         least(coalesce((SELECT arg_min(level_here, ratio) FROM l WHERE level_here <= ratio), 'Infinity'::DOUBLE) * w, cap) AS target
  FROM l
), e AS (
  SELECT d.*, t.source_size, t.target, CASE WHEN t.source_size > 0 THEN t.target / t.source_size * 1.0::DOUBLE ELSE 0.0 END AS expected
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
), v AS (
  SELECT *, floor(expected)::BIGINT AS whole,
         CASE WHEN expected > floor(expected) AND size > 0
              THEN (u * (1 - (expected - floor(expected)))) / ((1 - u) * (expected - floor(expected))) END AS q
  FROM e
), k AS (
  SELECT *, target - sum(whole * size) OVER (PARTITION BY source) AS rest,
         CASE WHEN q IS NULL THEN NULL ELSE sum(CASE WHEN q IS NULL THEN 0 ELSE size END) OVER (PARTITION BY source ORDER BY q NULLS LAST, doc_id ROWS UNBOUNDED PRECEDING) END AS upto
  FROM v
)
SELECT doc_id, size, source_size, target,
       ((whole + CASE WHEN upto IS NOT NULL AND (upto <= rest OR abs(upto - rest) <= abs(rest - (upto - size))) THEN 1 ELSE 0 END) * size)::BIGINT AS taken
FROM k
""",
}
