"""Every operator and pipeline stage on odd rows, and with columns whose names clash."""

from __future__ import annotations

import random
import re

import pytest
from pyspark.sql import functions as F
from pyspark.sql import types as T

import corpus_pipeline
from tjoin.llm import blocks, html_cut, line_chunks, mixing, ngram, ordinal, packing, simhash, tiff, toxicity

#: Names that operators use inside, or for what they add.
CLASHING = (
    "k x y n c s t p b a h id key row page page_ width height tag hit again asked size start end spans first rows total copies u v cell rest tie at fp more content "
    "media pixels error _page _text _content _key scored_text expected_grade tail keep removed_lines mix_own mix_rows mix_copy label score n_words block word batch shard blob train hit_page hit_bits piece"
).split()
LONG = "a long text of words " * 60_000
ROWS = [
    (None, None, None), (None, "null key", "b"), (1, None, "a"), (2, "", "a"), (3, " \t\n", "b"), (4, "same text here\nin two lines", "a"),
    (4, "same text here\nin two lines", "a"), (5, "same text here\nin two lines", None), (6, "same text here\nin two lines", "b"), (7, LONG, "b"), (8, "other words", "c"),
]


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


@pytest.fixture(scope="module")
def odd(spark):
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("source", T.StringType()), *(T.StructField(c, T.IntegerType()) for c in CLASHING)])
    return spark.createDataFrame([(*r, *range(len(CLASHING))) for r in ROWS], schema)


def kept_whole(df, got):
    """The clashing columns are there with their values."""
    assert set(df.columns) <= set(got.columns) | {"text", "html"}
    for r in got.select(*[F.col(f"`{c}`") for c in CLASHING]).distinct().collect():
        assert list(r) == list(range(len(CLASHING)))


def test_exact_dedup(odd):
    got = blocks.exact_groups(odd).collect()
    assert len(got) == len(ROWS) and sum(r.kept for r in got) == 5
    same = [r for r in got if r.doc_id in (4, 5, 6)]
    assert {(r.keep_id, r.group_size) for r in same} == {(4, 4)} and sum(r.kept for r in same) == 1


def test_scores(odd):
    got = ngram.score(odd, F.lit(True), shard_tokens=50_000).collect()
    assert len(got) == len(ROWS) and all(r.score <= 0 and r.train_tokens == sum(len(words(t)) + 1 for _, t, _ in ROWS) for r in got)
    assert len({r.score for r in got if r.doc_id in (4, 5, 6)}) == 1


def test_packing(odd):
    got = packing.pack_documents(odd, mixing.word_count(), sizes=(64, 256)).collect()
    assert sum(r.length for r in got) == sum(len(words(t)) for _, t, _ in ROWS) and {r.doc_id for r in got} == {i for i, *_ in ROWS}


@pytest.mark.parametrize("extend", [False, True])
def test_lines(odd, extend):
    got = line_chunks.dedup_lines(odd, extend=extend)
    kept_whole(odd, got)
    by = {}
    for r in got.collect():
        by.setdefault(r.doc_id, []).append(r)
    assert len(by[4]) == 2 and by[1][0].text is None and by[2][0].text == "" and by[7][0].text == LONG
    assert {r.text for r in by[4]} in ({ROWS[5][1]}, {""})


def test_media(odd):
    got = tiff.read_pages(tiff.store(odd, "text", media="file"), media="file")
    kept_whole(odd, got)
    assert "page__" in got.columns and "width_" in got.columns and "pixels_" in got.columns
    assert {len(r.pixels_) % 192 for r in got.collect()} == {0} and got.count() == len(ROWS)


def test_quality(odd, spark):
    ratings = spark.createDataFrame([(2, 0), (4, 1), (8, 2), (None, 2), (7, None)], "doc_id long, quality int")
    got = ordinal.score(odd, ordinal.fit(odd, ratings, bits=10))
    kept_whole(odd, got)
    rows = got.collect()
    assert len(rows) == len(ROWS) and all(0 <= r.expected_grade_ <= 2 for r in rows)
    assert len({r.expected_grade_ for r in rows if r.doc_id in (4, 5, 6)}) == 1


def test_toxic(odd, spark):
    labels = spark.createDataFrame([(2, 0), (4, 1), (4, 0), (8, 0), (None, 1), (7, None)], "doc_id long, toxic int")
    got = toxicity.score(odd, toxicity.fit(odd, labels, min_z=0.1))
    kept_whole(odd, got)
    assert got.count() == len(ROWS) and all(0 <= r.toxicity.score <= 1 for r in got.collect())


def test_near(odd):
    got = simhash.near_groups(odd).collect()
    assert len(got) == len(ROWS)
    assert {r.component for r in got if r.doc_id in (4, 5, 6)} == {4} and {r.component for r in got if r.doc_id in (1, 2, 3)} == {1}


def test_mix(odd):
    got = mixing.mix_documents(odd, mixing.word_count())
    assert got.columns == odd.columns
    kept_whole(odd, got)
    assert sum(len(words(r.text)) for r in got.collect()) > 0


def test_pages(spark):
    schema = T.StructType([T.StructField("page_id", T.LongType()), T.StructField("html", T.StringType()), *(T.StructField(c, T.IntegerType()) for c in CLASHING)])
    pages = spark.createDataFrame([(i, h, *range(len(CLASHING))) for i, h in ((1, None), (None, ""), (2, "<p>A sentence that is long enough to be read.</p>" * 3000), (2, "<p>x"))], schema)
    got = html_cut.extract(pages)
    kept_whole(pages, got)
    assert sorted(len(r.text) for r in got.collect())[-1] == 3000 * 43 - 1


# -- the pipeline's stages ---------------------------------------------------------------------------


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    """Tables of some documents: toxic ones, repeated passages, near copies, odd rows."""
    rng = random.Random(4)
    path = str(tmp_path_factory.mktemp("tables"))
    vocabulary = [f"word{k}" for k in range(400)]
    text = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    passage = "\n".join(text(20) for _ in range(12))
    rows, labels = [r for r in ROWS if r[1] != LONG], []
    for k in range(240):
        t = [text(60) for _ in range(3)]
        toxic = k % 8 == 0
        if toxic:
            t.insert(1, " ".join(rng.choice(["vilename", "scumbag", "hateword"]) for _ in range(8)))
        if k % 6 == 1:
            t.insert(2, passage)
        rows.append((100 + k, "\n".join(t), rng.choice(["a", "b", "c"])))
        labels.append((100 + k, int(toxic)))
    for k in range(20):  # one line each, so no line repeats
        near = text(150).split(" ")
        rows.append((500 + k, " ".join(near), "a"))
        near[rng.randrange(10, 140)] = "changed"
        rows.append((1000 + k, " ".join(near), "b"))
    spark.createDataFrame(rows, "doc_id long, text string, source string").withColumns({"lang": F.lit("en"), "n_chars": F.length("text"), "first": F.lit(1), "tag": F.lit(2), "toxicity": F.lit(3)}).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, toxic int").write.parquet(f"{path}/labels.parquet")
    return path


def test_stages(spark, folder, tmp_path):
    docs, seen = spark.read.parquet(f"{folder}/documents.parquet"), {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, folder)
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns
        out.write.parquet(f"{tmp_path}/{k}")
        seen[name] = docs, spark.read.parquet(f"{tmp_path}/{k}")
        docs = seen[name][1]
    before, after = (x.collect() for x in seen["toxicity"])
    left = {r.doc_id for r in after}
    assert not any(100 + k in left for k in range(0, 240, 8)) and all(100 + k in left for k in range(240) if k % 8)
    assert sum(r.doc_id is None for r in after) == 2 and {r.toxicity for r in after} == {3}
    before, after = (x.collect() for x in seen["line dedup"])
    assert len(before) == len(after)
    lines = [set((r.text or "").split("\n")) for r in after if 100 <= (r.doc_id or 0) < 340]
    shared = [x for x in set.intersection(*[set(r.text.split("\n")) for r in before if (r.doc_id or 0) in (101, 107, 113)])]
    assert len(shared) >= 12 and sum(any(s in x for s in shared) for x in lines) <= 1 + len(lines) // 50
    before, after = (x.collect() for x in seen["near dedup"])
    assert not any(1000 <= (r.doc_id or 0) < 1020 for r in after) and sum(500 <= (r.doc_id or 0) < 520 for r in after) == 20
    assert {r.doc_id for r in before if 100 <= (r.doc_id or 0) < 340} == {r.doc_id for r in after if 100 <= (r.doc_id or 0) < 340}
    assert sum(not words(r.text) for r in after) == 1
    before, after = (x.collect() for x in seen["mix"])
    assert sum(len(words(r.text)) for r in after) == pytest.approx(sum(len(words(r.text)) for r in before), rel=0.05)
    before, after = (x.collect() for x in seen["pack"])
    assert sum(r.length for r in after) == sum(len(words(r.text)) + 1 for r in before)


def test_stages_on_empty_tables(spark, folder):
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, spark.read.parquet(f"{folder}/documents.parquet").limit(0), folder).count() == 0
