"""Toxicity by maximum-scoring segments.

Tokens (words, and the first four and five letters of longer words, which catch
inflected and compounded forms) get log-odds between toxic and clean training
texts under an informative Dirichlet prior, from occurrences that differ in
their neighbours, so that copies of a text count once.  A linear scan lists every maximal-scoring segment of a text;
the best ones are turned into extreme-value probabilities (the chance that a
clean text of that length holds a segment as good), and a two-parameter logistic
link fitted on training texts turns the evidence into a score between 0 and 1.

Defined results: a null text counts as empty; a text without words gets the
score of no evidence; repeated rows are scored alike; an empty table gives an
empty table; labels given more than once for a document count as toxic if any
does; without labelled rows of both kinds every score is the prior 0.
"""

from __future__ import annotations

import json
import math
import re
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tjoin.llm.common import Scratch, arrow_schema, text_of

_TOKEN = re.compile(r"\w+")


#: Lengths of the word beginnings that are tokens as well; marked by a final star.
STEMS = (5, 4)


def tokens(text: str) -> list[str]:
    return _TOKEN.findall(text.lower())


def features(word: str) -> list[str]:
    """A word's tokens, from the most to the least specific."""
    return [word, *(word[:n] + "*" for n in STEMS if len(word) > n)]


def maximal_segments(scores) -> list[tuple[int, int, float]]:
    """All maximal-scoring segments ``(start, end, score)`` in one pass.

    A segment is maximal if no larger or overlapping one scores more.  Each open
    candidate keeps the running totals before and after it; a new positive item
    either stands alone or absorbs the candidates back to the last one whose left
    total is lower while its right total is not higher.
    """
    open_: list[list] = []  # start, end, total before, total after, link to the last lower left total
    total = 0.0
    for i, s in enumerate(scores):
        before, total = total, total + s
        if s <= 0:
            continue
        item = [i, i + 1, before, total, -1]
        while True:
            j = len(open_) - 1
            while j >= 0 and open_[j][2] >= item[2]:
                j = open_[j][4]
            if j < 0 or open_[j][3] >= item[3]:
                item[4] = j
                open_.append(item)
                break
            item[0], item[2] = open_[j][0], open_[j][2]
            del open_[j:]
    return [(a, b, after - before) for a, b, before, after, _ in open_]


def sparse_segments(at: np.ndarray, weight: np.ndarray, drift: float) -> list[tuple[int, int, float]]:
    """The same for a sequence that is ``-drift`` but for ``weight`` at the positions ``at``.

    Runs of background between the listed positions are one item each, so the
    cost follows the number of listed words, not the length of the text.
    """
    if not len(at):
        return []
    items, spans, last = [], [], 0
    for p, w in zip(at.tolist(), weight.tolist(), strict=True):
        if p > last:
            items.append(-drift * (p - last))
            spans.append((last, p))
        items.append(w)
        spans.append((p, p + 1))
        last = p + 1
    return [(spans[a][0], spans[b - 1][1], s) for a, b, s in maximal_segments(items)]


@dataclass
class ToxicityModel:
    weights: dict[str, float] = field(default_factory=dict)
    drift: float = 1.0
    decay: float = 1.0  # lambda of the extreme-value law
    scale: float = 1.0  # K of the extreme-value law
    intercept: float = -8.0
    slope: float = 0.0
    prior: float = 0.0

    def segments(self, text: str) -> tuple[int, list[tuple[int, int, float]]]:
        words = tokens(text)
        seen, memo = self.weights, self._memo
        if len(memo) > 500_000:
            memo.clear()
        for w in set(words).difference(memo):
            memo[w] = next((seen[f] for f in features(w) if f in seen), None)
        hits = [(i, x) for i, x in enumerate(map(memo.__getitem__, words)) if x is not None]
        if not hits:
            return len(words), []
        at, weight = zip(*hits, strict=True)
        return len(words), sparse_segments(np.array(at), np.array(weight), self.drift)

    def surprise(self, n_words: int, score: float) -> float:
        """-log10 of the chance that a clean text of that length reaches the score."""
        expected = self.scale * max(n_words, 1) * math.exp(-min(self.decay * score, 700.0))
        p = -math.expm1(-expected)
        return min(-math.log10(p), 300.0) if p > 0 else 300.0

    def evidence(self, n_words: int, found: list[tuple[int, int, float]]) -> float:
        """Of the best segment; further segments add what they show beyond the first."""
        best = sorted((s for *_, s in found), reverse=True)
        if not best:
            return 0.0
        first = self.surprise(n_words, best[0])
        return min(first + sum(max(0.0, self.surprise(n_words, s)) for s in best[1:]), 300.0)

    def probability(self, evidence: float) -> float:
        x = self.intercept + self.slope * evidence
        return 1 / (1 + math.exp(-x)) if x > -700 else 0.0

    def significant(self, n_words: int, found, level: float = 0.05):
        """Segments whose own chance under clean text is at most ``level``."""
        return [(a, b, s) for a, b, s in found if self.surprise(n_words, s) >= -math.log10(level)]

    def __post_init__(self):
        self._memo: dict[str, float | None] = {}

    def dumps(self) -> str:
        return json.dumps({k: v for k, v in self.__dict__.items() if k[0] != "_"})

    @staticmethod
    def loads(text: str) -> ToxicityModel:
        return ToxicityModel(**json.loads(text))


def log_odds(t: Column, c: Column, n_t: float, n_c: float, mass: float, floor: float) -> tuple[Column, Column]:
    """A token's log-odds ratio between classes and the root of its likelihood ratio.

    t, c: occurrences in each class of n_t and n_c.  The prior gives every token its
    share in both classes together, ``mass`` pseudo-counts in all, ``floor`` at least.
    """
    t, c = t.cast("double"), c.cast("double")
    a = F.greatest(F.lit(mass) * (t + c) / F.lit(n_t + n_c), F.lit(floor))
    delta = F.log((t + a) / (F.lit(n_t + mass) - t - a)) - F.log((c + a) / (F.lit(n_c + mass) - c - a))
    expected = (t + c) * F.lit(n_t / (n_t + n_c))
    ratio = F.when(t > 0, t * F.log(t / expected)).otherwise(0.0) + F.when(c > 0, c * F.log(c / (t + c - expected))).otherwise(0.0)
    return delta, F.signum(t - expected) * F.sqrt(2 * F.greatest(ratio, F.lit(0.0)))


def fit_decay(weights: dict[str, float], rate: dict[str, float], drift: float) -> float:
    """The positive root of E[exp(x * score)] = 1 for words of clean text, by bisection."""
    pairs = [(weights[w], rate.get(w, 0.0)) for w in weights]
    rest = max(1.0 - sum(p for _, p in pairs), 0.0)

    def excess(x: float) -> float:
        return sum(p * math.exp(min(x * s, 700.0)) for s, p in pairs) + rest * math.exp(-x * drift) - 1

    low, high = 0.0, 1.0
    while excess(high) < 0 and high < 64:
        low, high = high, high * 2
    for _ in range(60):
        mid = (low + high) / 2
        low, high = (mid, high) if excess(mid) < 0 else (low, mid)
    return max(high, 1e-3)


def fit_link(x: np.ndarray, y: np.ndarray, ridge: float = 1e-2, steps: int = 50) -> tuple[float, float]:
    """Logistic regression with one input, by damped Newton steps."""
    X = np.column_stack([np.ones(len(x)), x])
    b = np.zeros(2)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(X @ b, -30, 30)))
        g = X.T @ (y - p) - ridge * b
        h = X.T @ (X * (p * (1 - p) + 1e-9)[:, None]) + ridge * np.eye(2)
        step = np.linalg.solve(h, g)
        b += np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return float(b[0]), float(b[1])


def training_sample(docs: DataFrame, labels: DataFrame, label: str, max_rows: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Whole texts of at most ``max_rows`` labelled documents, the first by a hash of the key.

    The bound makes the label side small enough to broadcast whatever the input is.
    """
    picked = (
        labels.filter(F.col(key).isNotNull() & F.col(label).isNotNull())
        .groupBy(F.col(key).alias("_key"))
        .agg(F.max(F.col(label).cast("int")).alias("_label"))
        .orderBy(F.xxhash64(F.col("_key").cast("string")), "_key")
        .limit(max_rows)
    )
    return docs.select(F.col(key).alias("_key"), text_of(text).alias("_text")).join(F.broadcast(picked), "_key")


def occurrences(batches):
    """For mapInArrow over (_label, _text): (_label, w, at), the words of a text, each with a hash of itself and the words beside it."""
    for b in batches:
        for y, t in zip(b.column("_label").to_pylist(), b.column("_text"), strict=True):
            ws = tokens(t.as_py())
            around = [xxhash.xxh64_intdigest(" ".join(x).encode("utf-8", "surrogatepass")) for x in zip(["", *ws], ws, [*ws[1:], ""], strict=False)]
            seen = dict(zip(around, ws, strict=True))
            at = np.fromiter(seen, np.uint64, len(seen)).view(np.int64)
            yield pa.record_batch([pa.array([y] * len(seen), pa.int32()), pa.array(seen.values(), pa.string()), pa.array(at)], names=["_label", "w", "at"])


def fit(
    docs: DataFrame,
    labels: DataFrame,
    label: str = "toxic",
    max_training_rows: int = 20_000,
    prior_mass: float = 500.0,
    min_z: float = 5.0,
    prior_floor: float = 0.5,
    drift: float = 0.35,
) -> ToxicityModel:
    """Learn word weights, the extreme-value law and the link from labelled rows.

    max_training_rows bounds the labelled texts that are learnt from, and with them the model;
    a token needs a likelihood-ratio root of ``min_z``.
    """
    scratch = Scratch(docs.sparkSession, "toxicity")
    sample = scratch.write(training_sample(docs, labels, label, max_training_rows))
    # an occurrence with the words beside it: passages that copies repeat are one each
    once = sample.select("_label", "_text").mapInArrow(occurrences, T.StructType([T.StructField("_label", T.IntegerType()), T.StructField("w", T.StringType()), T.StructField("at", T.LongType())])).distinct()
    stems = [F.when(F.length("w") > n, F.concat(F.substring("w", 1, n), F.lit("*"))) for n in STEMS]
    toxic = F.sum("_label").cast("long")
    by_word = once.groupBy("w").agg(toxic.alias("t"), (F.count("*") - toxic).alias("c"))
    by_word = scratch.write(by_word)
    totals = by_word.agg(F.sum("t").alias("t"), F.sum("c").alias("c")).first()
    n_t, n_c = float(totals["t"] or 0), float(totals["c"] or 0)
    if not n_t or not n_c:
        return ToxicityModel()
    counts = by_word.select(F.explode(F.array_compact(F.array(F.col("w"), *stems))).alias("w"), "t", "c").groupBy("w").agg(F.sum("t").alias("t"), F.sum("c").alias("c"))
    delta, z = log_odds(F.col("t"), F.col("c"), n_t, n_c, prior_mass, prior_floor)
    kept = counts.select("w", "c", delta.alias("d"), z.alias("z")).filter((F.col("z") >= min_z) & (F.col("d") > drift)).collect()
    kept.sort(key=lambda r: r["w"])
    model = ToxicityModel(weights={r["w"]: r["d"] for r in kept}, drift=drift)
    model.decay = fit_decay(model.weights, {r["w"]: r["c"] / n_c for r in kept}, drift)

    packed = model.dumps()
    schema = T.StructType([T.StructField(c, t) for c, t in (("label", T.IntegerType()), ("n", T.LongType()), ("best", T.DoubleType()), ("found", T.ArrayType(T.DoubleType())))])
    into = arrow_schema(schema)

    def measure(batches):
        m = ToxicityModel.loads(packed)
        for b in batches:
            rows = [(y, *m.segments(t)) for y, t in zip(b.column("_label").to_pylist(), b.column("_text").to_pylist(), strict=True)]
            found = [[s for *_, s in r[2]] for r in rows]
            yield pa.record_batch([[r[0] for r in rows], [r[1] for r in rows], [max(f, default=0.0) for f in found], found], schema=into)

    measured = scratch.write(sample.select("_label", "_text").mapInArrow(measure, schema))
    clean = measured.filter("label = 0").select("n", "best").collect()  # numbers of a bounded sample
    mass = math.fsum(max(r["n"], 1) * math.exp(-min(model.decay * r["best"], 700.0)) for r in clean)
    model.scale = min(max(len(clean) / mass if mass else 1.0, 1e-6), 10.0)

    fitted = model.dumps()
    shown = T.StructType([T.StructField("label", T.IntegerType()), T.StructField("evidence", T.DoubleType())])

    def weigh(batches):
        m = ToxicityModel.loads(fitted)
        for b in batches:
            e = [m.evidence(n, [(0, 0, s) for s in f]) for n, f in zip(b.column("n").to_pylist(), b.column("found").to_pylist(), strict=True)]
            yield pa.record_batch([b.column("label"), pa.array(e, pa.float64())], schema=arrow_schema(shown))

    pairs = sorted((r["label"], r["evidence"]) for r in measured.select("label", "n", "found").mapInArrow(weigh, shown).collect())
    scratch.drop(sample, by_word, measured)
    x = np.array([e for _, e in pairs])
    y = np.array([float(label) for label, _ in pairs])
    model.prior = float(y.mean())
    model.intercept, model.slope = fit_link(x, y)
    return model


SCORED = T.StructType(
    [
        T.StructField("score", T.DoubleType()),
        T.StructField("n_words", T.LongType()),
        T.StructField("evidence", T.DoubleType()),
        T.StructField("passages", T.ArrayType(T.StructType([T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType()), T.StructField("score", T.DoubleType())]))),
    ]
)


def score(docs: DataFrame, model: ToxicityModel, text: str = "text", level: float = 0.05, name: str = "toxicity") -> DataFrame:
    """Add a struct column ``name``: score, n_words, evidence, significant passages (word spans).

    The model is bounded by the training sample, so it travels with the function.  A column
    that has the name already is replaced.
    """
    packed = model.dumps()
    keep = [c for c in docs.columns if c != name]
    schema = T.StructType([f for f in docs.schema.fields if f.name != name] + [T.StructField(name, SCORED)])
    into = arrow_schema(schema)

    def run(batches):
        m = ToxicityModel.loads(packed)
        for b in batches:
            out = []
            for t in b.column(text).to_pylist():
                n, found = m.segments(t or "")
                e = m.evidence(n, found)
                out.append({"score": m.probability(e), "n_words": n, "evidence": e, "passages": [{"start": x, "end": y, "score": s} for x, y, s in m.significant(n, found, level)]})
            yield pa.RecordBatch.from_arrays([*(b.column(c).cast(into.field(c).type) for c in keep), pa.array(out, type=into.field(name).type)], schema=into)

    return docs.select(*[F.col(f"`{c}`") for c in keep]).mapInArrow(run, schema)


def toxicity(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """Fit on the labelled documents of ``docs`` and score every document."""
    return score(docs, fit(docs, labels, **options))
