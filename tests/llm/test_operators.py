"""Corpus operators on small tables: brute force, round trips, and odd rows."""

from __future__ import annotations

import hashlib
import itertools
import math
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from tjoin.llm import blocks, html_cut, line_chunks, mixing, ngram, ordinal, packing, simhash, tiff, toxicity

DOCS = "doc_id long, text string, source string, n_chars long, start long"


def docs(spark, rows):
    """Rows (doc_id, text, source); further columns whose names operators might use."""
    return spark.createDataFrame([(i, t, s, len(t or ""), 5) for i, t, s in rows], DOCS)


ODD = [(1, None, "a"), (2, "", None), (3, "x", "a"), (3, "x", "a"), (None, "y z", "b"), (4, "w " * 3000, "b"), (5, " \t\n ", "b")]


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


# -- 1 ---------------------------------------------------------------------------------------------


def exact_expected(rows):
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]", "", t or "")
    groups = {}
    for i, t, _ in rows:
        groups.setdefault(norm(t), []).append((-len(t or ""), i is None, i))
    return sorted((str(i), str(min(groups[norm(t)])[2]), len(groups[norm(t)]), hashlib.sha256(norm(t).encode()).hexdigest()) for i, t, _ in rows)


@pytest.mark.parametrize("weak", [False, True])
def test_block_naming(spark, weak):
    rng = random.Random(3)
    base = ["".join(rng.choice("ab") for _ in range(n)) for n in (1, 7, 8, 9, 30, 64)]
    rows = ODD + [(10 + k, "".join(c + rng.choice(["", " ", "\n"]) for c in rng.choice(base)), "s") for k in range(60)]
    hasher = (lambda b: F.struct((F.xxhash64(b) % 2).alias("a"), F.lit(0).alias("b"))) if weak else blocks._hash
    got = blocks.exact_groups(docs(spark, rows), block=4, hasher=hasher).collect()
    assert sorted((str(r.doc_id), str(r.keep_id), r.group_size, r.text_sha256) for r in got) == exact_expected(rows)
    assert sum(r.kept for r in got) == len({r.text_sha256 for r in got})


# -- 2 ---------------------------------------------------------------------------------------------


def test_elias_fano():
    rng = np.random.default_rng(0)
    for n, top in ((0, 1), (1, 5), (1000, 50), (500, 1 << 60), (30_000, 1 << 30)):
        v = np.sort(rng.integers(0, top, n).astype(np.uint64))
        ef = ngram.EliasFano.of(ngram.EliasFano.encode(v).parts())
        assert (ef.values() == v).all()
        for i, j in np.sort(rng.integers(0, n + 1, (20, 2))):
            assert (ef.slice(int(i), int(j)) == v[i:j]).all()


def test_trie_reads_the_range_of_the_parent_only(monkeypatch):
    pairs = np.array([0 * 9 + 1, 0 * 9 + 4, 3 * 9 + 2, 7 * 9 + 0], np.uint64)
    triples = np.array([0 * 9 + 3, 0 * 9 + 8, 2 * 9 + 1], np.uint64)
    t = ngram.Trie.build(9, [pairs, triples], [np.array([5, 1, 2, 400]), np.array([4, 1, 2])], 1000, 0.5).mapped()
    ranks = t.find_first(np.array([0, 3, 8], np.uint64))
    assert ranks.tolist() == [0, 1, -1]
    assert t.find(0, np.array([0, 1, 1, -1]), np.array([4, 0, 2, 0], np.uint64)).tolist() == [1, -1, 2, -1]
    assert t.find(1, np.array([0, 1, 2]), np.array([8, 3, 1], np.uint64)).tolist() == [1, -1, 2]
    count, ratio = ngram.CountCode(1000).book, ngram.RatioCode(ngram.least_ratio(1000)).book
    assert count[t.codes[0][0]] == 5 and abs(count[t.codes[0][3]] / 400 - 1) < 0.02
    assert np.allclose(ratio[t.codes[1]], [3.5 / 5, 0.5 / 5, 1.5 / 2], rtol=0.04)
    assert np.allclose(ratio[t.weights[0]], [0.5 * 2 / 5, 0, 0.5 / 2, 0], rtol=0.04)

    rng = np.random.default_rng(1)
    of = np.sort(rng.integers(0, 5000, 100_000)).astype(np.uint64)
    keys = np.unique(of * np.uint64(1000) + rng.integers(0, 1000, len(of)).astype(np.uint64))
    t = ngram.Trie.build(1000, [np.arange(5000, dtype=np.uint64) * np.uint64(7), keys], [np.ones(5000, int), np.ones(len(keys), int)], 10**6, 0.5).mapped()
    decoded = []
    whole = ngram.EliasFano.slice
    monkeypatch.setattr(ngram.EliasFano, "slice", lambda self, i, j: decoded.append(j - i) or whole(self, i, j))
    k = int(np.searchsorted(keys, 2500 * 1000))
    assert t.find(1, np.array([2500, 2500]), keys[k : k + 2] % np.uint64(1000)).tolist() == [k, k + 1]
    assert sum(decoded) < 100


@pytest.mark.parametrize("order, hot", [(3, None), (4, None), (4, 3), (5, None)])
def test_ngram_scores(spark, order, hot):
    rng = random.Random(1)
    rows = [r for r in ODD if r[0] is not None] + [(20 + k, " ".join(rng.choice("a B c dd E".split()) for _ in range(rng.randrange(30))), "s") for k in range(40)]
    rows += [(None, "a b c", "s"), (90, "long " + "a b " * 40_000, "s")]
    got = {}
    options = {"order": order, "mu2": 5.0, "discount": 0.75, "batch_bytes": 300, "shard_tokens": 20_000, "hot_tokens": hot}
    for r in ngram.score(docs(spark, rows), F.col("doc_id") % 3 != 0, **options).collect():
        got[r.doc_id] = r
    assert len(got) == len({i for i, *_ in rows})
    toks = [(i, [w.lower() for w in words(t)] + [""]) for i, t, _ in rows]
    train = [t for i, t in toks if i is not None and i % 3 != 0]
    counts = Counter(g for t in train for n in range(1, order + 1) for g in zip(*(t[k:] for k in range(n))))
    children = Counter(g[:-1] for g in counts if len(g) > 2)
    n, v = sum(c for g, c in counts.items() if len(g) == 1), sum(len(g) == 1 for g in counts)
    for i, t in toks:
        base = score = 0.0
        for k, w in enumerate(t):
            p = (counts[w,] + 1) / (n + v + 1)
            base += math.log10(p)
            for m in range(1, min(k, order - 1) + 1):
                h, c = tuple(t[k - m : k]), counts[tuple(t[k - m : k + 1])]
                if m == 1:
                    p = (c + 5 * p) / (counts[h] + 5)
                elif m == 2 and min(counts[h[0],], counts[h[1],]) >= (hot or 20_000):
                    p = (c + 5 * p) / (counts[h] + 5)
                elif counts[h]:
                    p = max(c - 0.75, 0) / counts[h] + 0.75 * children[h] / counts[h] * p
            score += math.log10(p)
        r = got[i]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(t), sum(counts[w,] > 0 for w in t), n)
        assert abs(r.base_score - base) < 1e-9 * len(t) + 1e-9 and abs(r.score - score) <= 0.02 * len(t) + 1e-9


# -- 3 ---------------------------------------------------------------------------------------------


def test_packing_small_cases():
    for seed in range(200):
        rng = random.Random(seed)
        sizes = [4, 8, 16]
        lengths = sorted((rng.randint(0, 16) for _ in range(rng.randint(1, 12))), reverse=True)
        where, fill, fitted = packing.pack(lengths, sizes)
        assert len(where) == len(lengths)
        for b, (f, s) in enumerate(zip(fill, fitted, strict=True)):
            assert f == sum(n for n, w in zip(lengths, where, strict=True) if w == b) <= s
            assert s == min(x for x in sizes if x >= f)
        cost = sum(map(packing.default_cost, fitted))
        naive = sum(packing.default_cost(min(x for x in sizes if x >= n)) for n in lengths)
        assert cost <= naive


def best_fit(lengths, sizes, limit, cost, even=False):
    """By definition: the tightest open bin that fits, the first of equals' latest; else a new bin of the least cost a token."""
    room, where, fill, left = [], [], [], sum(lengths)
    for n in lengths:
        fits = [(r, -b) for b, r in enumerate(room) if r >= max(n, 1)]
        if n == 0 and room:
            where.append(len(room) - 1)
            continue
        if n and fits:
            b = -min(fits)[1]
        else:
            permitted = [s for s in sizes if s >= n and (s <= limit or s == min(x for x in sizes if x >= n))]
            room.append(max(permitted) if even else min(permitted, key=lambda s: (cost(s) / max(min(s, left), 1), -s)))
            fill.append(0)
            b = len(room) - 1
        where.append(b)
        room[b] -= n
        fill[b] += n
        left -= n
    return where, fill


def test_packing_is_best_fit_and_near_the_optimum():
    sizes, cost = [4, 8, 16], packing.default_cost
    fitted = lambda fill: sum(cost(min(x for x in sizes if x >= f)) for f in fill)

    def optimum(lengths):
        """Over all partitions into bins."""
        best = math.inf

        def go(i, bins):
            nonlocal best
            if i == len(lengths):
                best = min(best, fitted(bins))
                return
            for b in range(len(bins)):
                if bins[b] + lengths[i] <= sizes[-1]:
                    go(i + 1, bins[:b] + [bins[b] + lengths[i]] + bins[b + 1 :])
            go(i + 1, [*bins, lengths[i]])

        go(0, [])
        return best

    for seed in range(120):
        rng = random.Random(seed)
        lengths = sorted((rng.randint(0, 16) for _ in range(rng.randint(1, 7))), reverse=True)
        ways = [(limit, even) for limit in sizes for even in (False, True)]
        for limit, even in ways:
            # bins of equal room are interchangeable: contents agree as a multiset
            assert sorted(packing.pack_limited(lengths, sizes, limit, cost, even)[1]) == sorted(best_fit(lengths, sizes, limit, cost, even)[1])
        got, least = sum(map(cost, packing.pack(lengths, sizes)[2])), optimum(lengths)
        assert least <= got <= 1.15 * least
        assert got == min(fitted(best_fit(lengths, sizes, limit, cost, even)[1]) for limit, even in ways)


def test_packing_table(spark):
    rows = ODD + [(30 + k, "w " * (k % 40), "s") for k in range(300)]
    got = packing.pack_documents(docs(spark, rows), mixing.word_count(), sizes=(16, 32, 64), group_pieces=50).collect()
    assert sum(r.length for r in got) == sum(len(words(t)) for _, t, _ in rows)
    by = {}
    for r in got:
        by.setdefault(r.bin_id, []).append(r)
    for b in by.values():
        spans = sorted((r.bin_offset, r.bin_offset + r.length) for r in b)
        assert all(a[1] <= c[0] for a, c in itertools.pairwise(spans)) and spans[-1][1] <= b[0].bin_size
    assert len(got) >= len(rows)


# -- 4 ---------------------------------------------------------------------------------------------


def test_line_chunks(spark):
    rng = random.Random(5)
    lines = [f"line {k} of text" for k in range(12)]
    shared = [f"passage {k} shared by many" for k in range(6)]
    rows = list(ODD)
    for k in range(40):
        body = [rng.choice(lines) + str(rng.random()) for _ in range(3)]
        rows.append((50 + k, "\n".join(body[:2] + (shared if k % 2 else []) + body[2:]), "s"))
    df = docs(spark, rows)
    got = line_chunks.dedup_lines(df)
    assert got.columns == [*df.columns, "removed_lines"]
    got = got.collect()

    def spans(text):
        ls = text.split("\n")
        h = [int(hashlib.md5(x.encode()).hexdigest()[:7], 16) for x in ls]
        start = 0
        for i in range(len(ls)):
            if i == len(ls) - 1 or (h[i] + 31 * (h[i - 1] if i else 0)) % 2 == 0:
                if i > start:
                    yield start, i, "\n".join(ls[start : i + 1])
                start = i + 1

    first = {}
    for i, t, _ in sorted((r for r in rows if r[1]), key=lambda r: (r[0] is None, r[0] or 0)):
        for a, _b, chunk in spans(t):
            first.setdefault(chunk, (i, a))
    want = []
    for i, t, _ in rows:
        lost = set()
        for a, b, chunk in spans(t or ""):
            if first[chunk] != (i, a):
                lost |= set(range(a, b + 1))
        kept = None if t is None else "\n".join(x for k, x in enumerate(t.split("\n")) if k not in lost)
        want.append((i, kept, len(lost)))
    assert sorted(map(str, ((r.doc_id, r.text, r.removed_lines) for r in got))) == sorted(map(str, want))
    assert sum(r.removed_lines for r in got) > 0


def test_line_chunks_extend_planted_passages(spark):
    rng = random.Random(3)
    line = lambda n=20: " ".join(f"v{rng.randrange(10**9)}" for _ in range(n))
    planted = [[line() for _ in range(20)] for _ in range(6)] + [[line(60)]]
    rows, last = list(ODD), []
    for k in range(60):
        p = planted[k % 7]
        head, tail = [line() for _ in range(3)], [line() for _ in range(3)]
        rows.append((50 + k, "\n".join(head + p + tail), "s"))
        last.append((50 + k, head, p, tail))
    df = docs(spark, rows)
    got = {r.doc_id: r for r in line_chunks.dedup_lines(df, extend=True).collect() if (r.doc_id or 0) >= 50}
    left = {n: 0 for n in range(7)}
    for k, head, p, tail in last:
        lines = got[k].text.split("\n")
        assert lines[:3] == head and lines[-3:] == tail and set(lines) <= {*head, *p, *tail}
        assert got[k].removed_lines == len(p) + 6 - len(lines)
        if k >= 57:
            left[k % 7] += sum(x in lines for x in p)
        else:
            assert got[k].removed_lines == 0
    # every passage has an anchor, the last a line of over 50 words, so every later copy goes whole
    assert not any(left.values())


def test_line_chunks_of_a_long_repetitive_text(spark):
    rng = random.Random(2)
    chunk = "\n".join(f"repeated line {k} of a chunk that comes again and again" for k in range(12))
    text = "\n".join(chunk + f"\nown line {k} {rng.random()}" for k in range(8_000))
    assert len(text) > 5_000_000
    df = docs(spark, [(1, text, "s"), (2, "head\n" + chunk + "\ntail", "s"), (3, None, None)])
    for extend in (False, True):
        began = time.perf_counter()
        got = {r.doc_id: r for r in line_chunks.dedup_lines(df, extend=extend).collect()}
        assert time.perf_counter() - began < 120
        assert got[1].removed_lines > 15_000 and got[3].text is None
        assert all(f"own line {k} " in got[1].text for k in range(0, 8_000, 397))


def test_line_chunks_whose_hashes_collide(spark, monkeypatch):
    """Different chunks of one hash are told apart by their bytes."""
    rows = [(k, f"a{k % 3} one\na{k % 3} two\na{k % 3} three\na{k % 3} four\nown {k}", "s") for k in range(30)]
    df = docs(spark, rows)
    want = sorted(line_chunks.dedup_lines(df).collect())
    whole = F.xxhash64
    monkeypatch.setattr(line_chunks.F, "xxhash64", lambda *c: F.lit(5).cast("long") if any(x == "c.chunk" for x in c if isinstance(x, str)) else whole(*c))
    assert sorted(line_chunks.dedup_lines(df).collect()) == want
    assert sum(r.removed_lines for r in want) > 0


# -- 5 ---------------------------------------------------------------------------------------------


def test_tiff_round_trips():
    rng = np.random.default_rng(1)
    for comp, pred, tile in itertools.product(tiff.ENCODERS, (False, True), (None, (16, 32))):
        images = [rng.integers(0, rng.choice([3, 256]), (rng.integers(1, 90), rng.integers(1, 70), s)).astype(np.uint8) for s in (1, 3)]
        pages = list(tiff.pages(tiff.write_tiff(images, comp, pred, strip_rows=20, tile=tile)))
        assert [(p.error, p.pixels) for p in pages] == [(None, i.tobytes()) for i in images]
    broken = bytearray(tiff.write_tiff(images, "lzw"))
    broken[8:40] = b"\xff" * 32
    assert any(p.error for p in tiff.pages(bytes(broken)))
    assert next(tiff.pages(b"nonsense")).error and next(tiff.pages(None)).error


def test_media_columns(spark):
    df = docs(spark, ODD).withColumn("n_bytes", F.coalesce(F.octet_length("text"), F.lit(0)))
    got = tiff.read_pages(tiff.store(df, "text"), features=tiff.digest, feature_schema=tiff.DIGEST).collect()
    assert len(got) == len(ODD)
    for r, (_, t, _s) in zip(sorted(got, key=lambda r: str((r.doc_id, r.n_bytes))), sorted(ODD, key=lambda r: str((r[0], len((r[1] or "").encode())))), strict=True):
        raw = (t or "").encode()
        padded = raw.ljust(max(-(-len(raw) // 192), 1) * 192)
        assert bytes(r.pixels) == padded and r.payload_sha256 == hashlib.sha256(padded).hexdigest() and r.tail_crc32 == zlib.crc32(padded[-16:])


# -- 6, 7 ------------------------------------------------------------------------------------------


def test_ordinal_grades(spark):
    rng = random.Random(2)
    rows, ratings = [], []
    for k in range(300):
        g = k % 4
        rows.append((k, " ".join(rng.choices(["plain", "words", "here"], k=12 - 3 * g) + rng.choices(["fine", "prose", "reads"], k=1 + 3 * g)), "s"))
        ratings.append((k, g))
    labels = spark.createDataFrame([r for r in ratings if r[0] % 5], "doc_id long, quality int")
    df = docs(spark, rows + [(1000, None, None), (1001, "", "s")])
    model = ordinal.fit(df, labels, bits=14)
    assert model.grades == [0, 1, 2, 3] and (np.diff(model.thresholds) > 0).all()
    got = {r.doc_id: r for r in ordinal.score(df, model, wanted=2).collect()}
    held = [k for k in range(300) if k % 5 == 0]
    assert np.mean([abs(got[k].expected_grade - k % 4) for k in held]) < 0.5
    assert np.mean([got[k].keep == (k % 4 >= 2) for k in held]) > 0.9
    assert len(got) == 302
    empty = ordinal.fit(df, labels.filter("quality = 9"), bits=14)
    assert {r.expected_grade for r in ordinal.score(df, empty).collect()} == {0.0}


def test_ordinal_fit_climbs_the_likelihood():
    """Four grades: the fitted model's likelihood, from its definition, is near that of a generic optimiser."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(400, 2)).astype(np.float32)
    latent = x @ np.array([1.5, -1.0]) + rng.logistic(size=400)
    grade = np.digitize(latent, [-1.5, 0.0, 1.0])

    def likelihood(w, b):
        tails = 1 / (1 + np.exp(-(x @ w)[:, None] + b[None, :]))
        edges = np.column_stack([np.ones(400), tails, np.zeros(400)])
        return np.log(np.maximum(edges[np.arange(400), grade] - edges[np.arange(400), grade + 1], 1e-12)).sum()

    rows = [(np.array([0, 1], np.int32), r) for r in x]
    model = ordinal.fit_ordinal(rows, grade.tolist(), 1, epochs=40, ridge=0.0)
    assert model.grades == [0, 1, 2, 3] and (np.diff(model.thresholds) > 0).all()
    found = likelihood(model.weights, model.thresholds)
    # steepest ascent with numeric gradients on (weights, first threshold, log gaps)
    z, step = np.zeros(5), 1e-3
    whole = lambda z: likelihood(z[:2], z[2] + np.concatenate(([0], np.cumsum(np.exp(z[3:])))))
    for _ in range(3000):
        g = np.array([(whole(z + 1e-5 * e) - whole(z - 1e-5 * e)) / 2e-5 for e in np.eye(5)])
        z = z + step * g
    assert found > whole(z) - 0.02 * abs(whole(z))
    score = x @ model.weights
    assert np.allclose(model.expected(score), sum(model.tails(score).T))


def test_segments_are_maximal():
    """Against the definition: grow from the best segment, then left and right of it."""

    def by_definition(s, a=0):
        best = max(((sum(s[i:j]), -(j - i), i, j) for i in range(len(s)) for j in range(i + 1, len(s) + 1)), default=None)
        if best is None or best[0] <= 0:
            return []
        _, _, i, j = best
        return by_definition(s[:i], a) + [(a + i, a + j, best[0])] + by_definition(s[j:], a + j)

    rng = random.Random(4)
    for _ in range(300):
        s = [rng.choice([-3, -2, -1, 1, 2, 5]) + rng.random() / 1000 for _ in range(rng.randint(0, 10))]
        got = sorted((a, b, round(x, 6)) for a, b, x in toxicity.maximal_segments(s))
        assert got == sorted((a, b, round(x, 6)) for a, b, x in by_definition(s))


def test_toxicity(spark):
    rng = random.Random(6)
    clean = [f"word{k}" for k in range(60)]
    rows, labels = [], []
    for k in range(300):
        t = [rng.choice(clean) for _ in range(30)]
        if k % 4 == 0:
            for _ in range(3):
                t.insert(rng.randrange(len(t)), rng.choice(["vilename", "vilely", "scumbag"]))
        rows.append((k, " ".join(t), "s"))
        labels.append((k, int(k % 4 == 0)))
    df = docs(spark, rows + [(900, None, None), (901, "", "s")])
    lab = spark.createDataFrame([x for x in labels if x[0] % 5], "doc_id long, toxic int")
    got = {r.doc_id: r.toxicity for r in toxicity.toxicity(df, lab).collect()}
    assert np.mean([(got[k].score >= 0.5) == (k % 4 == 0) for k in range(300) if k % 5 == 0]) > 0.95
    assert got[900].score < 0.5 and got[901].score == got[900].score
    assert any(got[0].passages)
    none = toxicity.fit(df, lab.filter("toxic = 1"))
    assert {r.toxicity.score < 0.5 for r in toxicity.score(df, none).collect()} == {True}


# -- 8 ---------------------------------------------------------------------------------------------


@pytest.mark.parametrize("chunk", [4096, 2])
def test_simhash(spark, chunk):
    rng = random.Random(7)
    vocabulary = [f"w{k}" for k in range(500)]
    rows = [r for r in ODD if r[0] is not None]
    for k in range(30):
        t = [rng.choice(vocabulary) for _ in range(150)]
        for j in range(3):
            u = list(t)
            u[rng.randrange(150)] = rng.choice(vocabulary)
            rows.append((100 + 10 * k + j, " ".join(u if j else t), "s"))

    def fingerprint(t):
        w = [x.lower() for x in words(t)]
        s = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([" ".join(w)] if w else [])
        h = [xxhash.xxh64_intdigest(x, 42) for x in s]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    fps = {i: fingerprint(t) for i, t, _ in rows}
    root = {i: i for i in fps}
    for a, b in itertools.combinations(sorted(fps), 2):
        if (fps[a] ^ fps[b]).bit_count() <= 3 and root[a] != root[b]:
            low, high = sorted((root[a], root[b]))
            root = {i: low if r == high else r for i, r in root.items()}
    got = simhash.near_groups(docs(spark, rows), chunk=chunk).select("doc_id", simhash.hex_fingerprint(F.col("fp")).alias("f"), "component").distinct().collect()
    assert {r.doc_id: (r.f, r.component) for r in got} == {i: (f"{fps[i]:016x}", root[i]) for i in fps}
    assert len(set(root.values())) < len(root) - 20


def test_wide_fingerprints_lose_nothing_in_hot_keys(spark):
    rng = random.Random(5)
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(40):
        own = [f"o{i}x{j}" for j in range(25)]
        for _ in range(2):
            t = base[:35] + own
            t[rng.randrange(35)] = f"n{rng.random()}"
            rows.append((len(rows), " ".join(t), "s"))
    rng.shuffle(rows)
    bands, distance = (2, 1), 20
    made = {k: (simhash.fingerprint(t, 1, 3)[:16], simhash.fingerprint(t, 1, 3)[16]) for k, t, _ in rows}
    root = {k: k for k in made}
    for a in made:
        for b in made:
            (f, m), (g, n) = made[a], made[b]
            if (int.from_bytes(f, "little") ^ int.from_bytes(g, "little")).bit_count() <= distance and ((m ^ n) & 3) != 3 and root[a] != root[b]:
                low, high = sorted((root[a], root[b]))
                root = {k: low if r == high else r for k, r in root.items()}
    got = simhash.near_groups(docs(spark, rows), words=1, count=2, distance=distance, bands=bands, chunk=4).collect()
    assert 10 < len(set(root.values())) < 75
    assert {r["doc_id"]: r["component"] for r in got} == root


@pytest.mark.parametrize("chunk", [4096, 8])
def test_similar_parts_are_those_of_exact_similarity(spark, chunk):
    """Pairs around the bound, short and long, a large group of near copies: as brute force has them."""
    import corpus_pipeline

    rng = random.Random(11)
    fresh = itertools.count()
    rows = []

    def add(t):
        rows.append((len(rows), " ".join(t), "s"))

    for n, cuts in ((20, 1), (60, 1), (60, 2), (300, 5), (300, 6), (300, 7), (300, 8)):
        for _ in range(12):
            t = [f"u{next(fresh)}" for _ in range(n)]
            add(t)
            for p in rng.sample(range(5, n - 5, 5), cuts):
                t[p] = f"u{next(fresh)}"
            add(t)
    body = [f"u{next(fresh)}" for _ in range(400)]
    for k in range(50):
        t = list(body)
        for p in rng.sample(range(400), 2 + k % 9):
            t[p] = f"u{next(fresh)}"
        add(t)

    def shingles(t):
        w = words(t)
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}

    sets = {i: shingles(t) for i, t, _ in rows}
    root = {i: i for i in sets}
    for a, b in itertools.combinations(sets, 2):
        both = len(sets[a] & sets[b])
        if both / (len(sets[a]) + len(sets[b]) - both) >= 0.8 and root[a] != root[b]:
            low, high = sorted((root[a], root[b]))
            root = {i: low if r == high else r for i, r in root.items()}
    df = docs(spark, rows).withColumn("tag", F.col("doc_id") * 3)
    got = {r["first"].key for r in simhash.similar_parts(df, "tag", chunk=chunk, **corpus_pipeline.NEAR).collect()}
    assert got == set(root.values())
    assert 100 < len(got) < len(rows)


def test_rows_of_a_large_group_below_the_bound_are_not_paired(spark, monkeypatch):
    """Copies of one text that differ by more than the bound: few pairs are made, no link is lost."""
    rng = random.Random(5)
    body, fresh, rows = [f"w{k}" for k in range(150)], itertools.count(), []
    for _ in range(300):
        t = list(body)
        for p in rng.sample(range(2, 148, 5), 7):
            t[p] = f"u{next(fresh)}"
        rows.append((len(rows), " ".join(t), "s"))
    twin = rows[7][1].split(" ")
    twin[0] = "other"
    rows.append((len(rows), " ".join(twin), "s"))
    made, plain = [], simhash.verified

    def counted(pairs, *args):
        made.append(pairs.count())
        return plain(pairs, *args)

    monkeypatch.setattr(simhash, "verified", counted)
    got = {r["first"].key for r in simhash.similar_parts(docs(spark, rows).withColumn("tag", F.col("doc_id")), "tag", chunk=8, words=5, similarity=0.8).collect()}
    assert got == set(range(300))
    assert len(made) == 2 and made[1] < len(rows)


@pytest.mark.parametrize("most", [1, 50, 1 << 40, (1 << 64) - 1])
def test_distinct_keys_are_those_of_numpy(most):
    from tjoin.llm import ngram

    rng = np.random.default_rng(3)
    for n in (0, 1, 2, 1000):
        keys = rng.integers(0, most, n, np.uint64, endpoint=True)
        for got, want in zip(ngram.distinct(keys), np.unique(keys, return_inverse=True), strict=True):
            assert got.tolist() == want.tolist()


def test_near_stage_keeps_one_row_of_each_part(spark):
    import corpus_pipeline

    one, two = " ".join(f"a{k}" for k in range(30)), " ".join(f"b{k}" for k in range(30))
    rows = [(None, one, "p"), (None, one, "q"), (7, two, "p"), (7, two, "q"), (8, one, "r"), (8, "other text here", "r"), (9, two + " more", "r")]
    got = corpus_pipeline.drop_near_duplicates(spark, docs(spark, rows), "").collect()
    assert sorted((r.doc_id, r.text) for r in got) == [(7, two), (8, one), (8, "other text here")]


def test_bands_meet_similar_texts():
    assert simhash.met_chance(0.8, (64, 20)) > 0.9 and simhash.met_chance(0.9, (64, 20)) > 0.999 and simhash.met_chance(0.2, (64, 20)) < 0.01


# -- 9 ---------------------------------------------------------------------------------------------


def test_mixing(spark):
    rng = random.Random(8)
    rows = ODD + [(200 + k, "w " * rng.randint(1, 40), rng.choice(["a", "b", "c", None])) for k in range(600)]
    df = docs(spark, rows)
    got = mixing.mix(df, mixing.word_count()).collect()
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix(df, mixing.word_count()).collect()))
    by = {}
    for r in got:
        by.setdefault(r.source, []).append(r)
    total = sum(r.size for r in got)
    assert abs(sum(g[0].target for g in by.values()) - total) < 1e-6 * total
    for g in by.values():
        assert g[0].source_size == sum(r.size for r in g) and g[0].target <= 3 * g[0].source_size + 1e-9
        assert abs(sum(r.taken for r in g) - g[0].target) <= max(r.size for r in g)
        assert all(r.taken <= 3 * r.size and (not r.size or r.taken % r.size == 0) for r in g)
    mixed = mixing.mix_documents(df, mixing.word_count())
    assert mixed.columns == df.columns and mixed.count() == sum(r.copies for r in got)


# -- 10 --------------------------------------------------------------------------------------------


def test_minimum_cut_is_minimal():
    rng = random.Random(9)
    for _ in range(200):
        n = rng.randint(1, 7)
        p = [rng.uniform(-2, 2) for _ in range(n)]
        e = [(a, b, rng.uniform(0, 1.5)) for a in range(n) for b in range(a) if rng.random() < 0.5]

        def cost(label, p=p, e=e):
            return sum(abs(x) for x, k in zip(p, label, strict=True) if (x > 0) != bool(k)) + sum(w for a, b, w in e if label[a] != label[b])

        assert abs(cost(html_cut.minimum_cut(p, e)) - min(cost(x) for x in itertools.product((0, 1), repeat=n))) < 1e-6


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body>
<header class="site"><a href="/">Site name</a></header><nav><ul><li><a href=x>Home</a><li><a href=y>About us</a></ul></nav>
<div class="cookie-notice">We use cookies. Accept them all, please, every one.</div><!-- <p>hidden</p> -->
<div id="main"><article><h1>A heading &amp; more</h1><p>First paragraph of the text, which is long enough to be&nbsp;read.<p>Second   one,
with a <a href=z>link</a> in it.<br>And a line &lt;after&gt;.</p><ul><li>An item of the article&#39;s list.</li></ul></article>
<aside class="sidebar"><p>Other things that you may like to read today.</p></aside>
<section id="comments"><p>Great article, thanks for writing it all down!</p></section></div>
<form><label>Mail</label><button>Subscribe</button></form><footer><p>&copy; Someone, all rights reserved in all lands.</p></footer></body></html>"""


def test_main_text(spark):
    want = "A heading & more\nFirst paragraph of the text, which is long enough to be read.\nSecond one, with a link in it. And a line <after>.\nAn item of the article's list."
    assert html_cut.main_text(PAGE) == want
    assert [html_cut.main_text(x) for x in (None, "", "<p", "<script>x", "<!-- a")] == [""] * 5
    whole = "<article><p>A sentence that is long enough to be content.</p>"
    assert html_cut.main_text(whole + '<p class="x') == html_cut.main_text(whole) == "A sentence that is long enough to be content."
    pages = spark.createDataFrame([(1, "u", PAGE, 3), (2, None, None, 4), (2, None, None, 4)], "page_id long, url string, html string, text int")
    got = html_cut.extract(pages)
    assert got.columns == ["page_id", "url", "text"] and sorted((r.page_id, r.text) for r in got.collect()) == [(1, want), (2, ""), (2, "")]


def test_cut_turns_the_classifier():
    """A sentence in a footer looks like content, a short item of an article like boilerplate: the ties turn both."""
    page = "<body><nav><a href=/>Home</a></nav><article><h2>Hi</h2><p>A long sentence that reads like an article, with words enough to be one.</p><ul><li>Eggs<li>Flour and milk</ul><p>Another sentence that ends the text, as they do.</p></article><footer><p>All rights of this very long sentence are reserved, in every land and on every sea.</p></footer></body>"
    found = {b.text: (price > 0, content) for b, price, content in html_cut.labels(page)}
    assert found["Eggs"] == (False, True) and found["Hi"][1]
    assert found["All rights of this very long sentence are reserved, in every land and on every sea."] == (True, False)
    assert html_cut.main_text(page).split("\n")[1:4] == ["A long sentence that reads like an article, with words enough to be one.", "Eggs", "Flour and milk"]
    comments = "<main><p>The text of the page, a sentence long enough to be read.</p><div class=comments><article><p>I like the text of this page, it was a very good read.</p></article></div></main>"
    assert html_cut.main_text(comments) == "The text of the page, a sentence long enough to be read."
    plain = "<div>Some plain text in a page without any telling markup, which is long.</div><div><a href=x>Link</a></div>"
    assert html_cut.main_text(plain) == "Some plain text in a page without any telling markup, which is long."


@pytest.mark.parametrize("part, last", [("<div>a word ", ""), ("<div>", "</p>"), ("<b>x", "</i>"), ("<svg>", ""), ("<p><body><h1>x", ""), ("<li>x", ""), ("<ul><li><a href=x>y", "")])
def test_pages_of_open_tags_take_linear_time(part, last):
    def seconds(n):
        page = part * n + last * n
        began = time.perf_counter()
        html_cut.main_text(page)
        return time.perf_counter() - began

    seconds(500)
    assert seconds(16_000) < 40 * seconds(1_000) + 0.5


# -- all of them on an empty table ------------------------------------------------------------------


def test_empty_tables(spark):
    none = docs(spark, [])
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert blocks.exact_groups(none).count() == 0
    assert ngram.score(none, F.lit(True)).count() == 0
    assert packing.pack_documents(none, mixing.word_count()).count() == 0
    assert line_chunks.dedup_lines(none).count() == 0
    assert tiff.read_pages(tiff.store(none)).count() == 0
    assert ordinal.score(none, ordinal.fit(none, labels)).count() == 0
    assert toxicity.toxicity(none, labels).count() == 0
    assert simhash.near_groups(none).count() == 0
    assert mixing.mix(none, mixing.word_count()).count() == 0
    assert html_cut.extract(spark.createDataFrame([], "page_id long, html string")).count() == 0
