"""Quality by ordinal cumulative-link regression on graded ratings.

Texts are hashed into a fixed number of features: words, word shapes, and a few
binned statistics of the whole text.  One weight vector is shared by all grades; K-1
ordered thresholds split the line into grades: P(grade > k) = sigmoid(score - b_k).
The expected grade and the tail probability of a wanted grade serve for selection.

The fit runs on a bounded sample of labelled rows, the first ``max_training_rows`` by
a hash of the key; scoring covers every row.

Defined results: a null text counts as empty, an empty text has the statistics' features
only; a rating given more than once counts by its largest; with fewer than two grades among
the ratings every document gets the lowest grade seen (0 if none); repeated rows are
scored alike; an empty table gives an empty table.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tjoin.llm.common import arrow_schema, free_name, struct_of, text_of

_RUN = re.compile(r"[A-ZÀ-ÖØ-Þ]+|[a-zß-öø-ÿ]+|\d+|[^\w\s]+|\w+")
_SHAPES = str.maketrans({**{c: "A" for c in map(chr, range(65, 91))}, **{c: "a" for c in map(chr, range(97, 123))}, **{c: "0" for c in "0123456789"}})


def _shape(word: str) -> str:
    """Letter case, digits and marks of a word, runs shortened."""
    s = "".join("A" if c.isupper() else "a" if c.isalpha() else "0" if c.isdigit() else c for c in word)
    return re.sub(r"(.)\1+", r"\1", s)


def _bin(name: str, x: float, steps: int = 8) -> str:
    return f"#{name}={min(int(x * steps), steps)}"


def text_statistics(text: str, words: list[str]) -> list[str]:
    """Names of the binned statistics' features."""
    n, m = len(text), len(words)
    lines = text.split("\n")
    letters = sum(map(str.isalpha, text))
    marks = sum(1 for w in words if len(w) > 1 and not w[-1].isalnum() and w[-1] not in ".,;:!?")
    return [
        f"#words={min(m.bit_length(), 14)}",
        _bin("letters", letters / max(n, 1), 16),
        _bin("upper", sum(map(str.isupper, text)) / max(letters, 1)),
        _bin("distinct", len(set(words)) / max(m, 1)),
        _bin("lines", len(set(lines)) / max(len(lines), 1)),
        _bin("marks", marks / max(m, 1), 16),
        _bin("ended", sum(1 for w in words if w[-1] in ".!?") / max(m, 1), 16),
        _bin("bang", sum(1 for w in words if w.endswith("!!")) / max(m, 1)),
        _bin("bar", sum(1 for w in words if w == "|") / max(m, 1)),
        _bin("follow", sum(a == b for a, b in zip(words, words[1:])) / max(m, 1)),
        f"#length={min(int(sum(map(len, words)) / max(m, 1)), 16)}",
    ]


class Hasher:
    """Sparse features of a text: statistics, then relative counts of words and shapes."""

    def __init__(self, bits: int):
        self.mask, self._memo = (1 << bits) - 1, {}

    def _slot(self, name: str) -> int:
        return zlib.crc32(name.encode("utf-8", "surrogatepass")) & self.mask

    def __call__(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        words = text.split()
        out: dict[int, float] = {}
        for name in text_statistics(text, words):
            out[self._slot(name)] = out.get(self._slot(name), 0.0) + 1.0
        memo = self._memo
        if len(memo) > 300_000:
            memo.clear()
        n = max(len(words), 1)
        for w, c in Counter(words).items():
            slots = memo.get(w)
            if slots is None:
                slots = memo[w] = (self._slot(w.lower()), self._slot("^" + _shape(w)))
            out[slots[0]] = out.get(slots[0], 0.0) + c / n
            out[slots[1]] = out.get(slots[1], 0.0) + c / n
        return np.fromiter(out, np.int32, len(out)), np.fromiter(out.values(), np.float32, len(out))


@dataclass
class OrdinalModel:
    grades: list[int]
    weights: np.ndarray
    thresholds: np.ndarray
    bits: int

    def tails(self, score: np.ndarray) -> np.ndarray:
        """P(grade > grades[k]) for every k but the last; rows x (K-1), falling along a row."""
        return 1 / (1 + np.exp(-np.clip(score[:, None] - self.thresholds[None, :], -40, 40)))

    def expected(self, score: np.ndarray) -> np.ndarray:
        steps = np.diff(np.array(self.grades, float))
        return self.grades[0] + self.tails(score) @ steps


def fit_ordinal(rows: list[tuple[np.ndarray, np.ndarray]], grade: list[int], bits: int, epochs: int = 12, rate: float = 0.5, ridge: float = 1e-6, seed: int = 7) -> OrdinalModel:
    """Adaptive-gradient descent on the cumulative-link likelihood.

    Thresholds are a first value and positive gaps, so they stay ordered.
    """
    grades = sorted(set(grade)) or [0]
    k = len(grades) - 1
    w = np.zeros(1 << bits)
    if not k:
        return OrdinalModel(grades, w, np.empty(0), bits)
    y = np.searchsorted(grades, grade)
    shares = np.array([(y > j).mean() for j in range(k)])
    b = -np.log(np.clip(shares, 1e-3, 1 - 1e-3) / (1 - np.clip(shares, 1e-3, 1 - 1e-3)))
    first, gaps = float(b[0]), np.log(np.maximum(np.diff(b), 1e-2))
    seen, seen_b = np.full(len(w), 1e-2), np.full(k, 1e-2)
    sigmoid = lambda x: 1 / (1 + math.exp(-min(max(x, -40.0), 40.0)))
    rng = np.random.default_rng(seed)
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            at, x = rows[i]
            s = float(w[at] @ x)
            b = first + np.concatenate(([0.0], np.cumsum(np.exp(gaps))))
            # P(y) = F(s - b[y-1]) - F(s - b[y])
            up = sigmoid(s - b[y[i] - 1]) if y[i] > 0 else 1.0
            down = sigmoid(s - b[y[i]]) if y[i] < k else 0.0
            p = max(up - down, 1e-12)
            du, dd = up * (1 - up) / p, down * (1 - down) / p
            g = du - dd  # of the log-likelihood, by the score
            grad = g * x - ridge * w[at]
            seen[at] += grad * grad
            w[at] += rate * grad / np.sqrt(seen[at])
            gb = np.zeros(k)
            if y[i] > 0:
                gb[y[i] - 1] -= du
            if y[i] < k:
                gb[y[i]] += dd
            along = np.concatenate(([gb.sum()], [gb[j + 1 :].sum() * math.exp(gaps[j]) for j in range(k - 1)]))
            seen_b += along * along
            step = 0.1 * rate * along / np.sqrt(seen_b)
            first += float(step[0])
            gaps = gaps + step[1:]
    b = first + np.concatenate(([0.0], np.cumsum(np.exp(gaps))))
    return OrdinalModel(grades, w, b, bits)


def fit(docs: DataFrame, ratings: DataFrame, rating: str = "quality", key: str = "doc_id", text: str = "text", max_training_rows: int = 6000, bits: int = 17) -> OrdinalModel:
    """Features are made on the executors; the sample's bound keeps what the driver gets small."""
    picked = (
        ratings.filter(F.col(key).isNotNull() & F.col(rating).isNotNull())
        .groupBy(F.col(key).alias("_key"))
        .agg(F.max(F.col(rating).cast("int")).alias("_grade"))
        .orderBy(F.xxhash64(F.col("_key").cast("string")), "_key")
        .limit(max_training_rows)
    )
    sample = docs.select(F.col(key).alias("_key"), text_of(text).alias("_text")).join(F.broadcast(picked), "_key").select("_grade", "_text")
    into = pa.schema([("grade", pa.int32()), ("at", pa.binary()), ("x", pa.binary())])

    def featurise(batches):
        hasher = Hasher(bits)
        for b in batches:
            made = [hasher(t) for t in b.column("_text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("_grade"), pa.array([a.tobytes() for a, _ in made], pa.binary()), pa.array([x.tobytes() for _, x in made], pa.binary())], schema=into)

    got = sample.mapInArrow(featurise, struct_of("grade int, at binary, x binary")).collect()
    got.sort(key=lambda r: (bytes(r["at"]), bytes(r["x"]), r["grade"]))
    rows = [(np.frombuffer(r["at"], np.int32), np.frombuffer(r["x"], np.float32)) for r in got]
    return fit_ordinal(rows, [r["grade"] for r in got], bits)


SCORED = "expected_grade double, tail double, keep boolean"


def score(docs: DataFrame, model: OrdinalModel, wanted: int | None = None, at_least: float = 0.5, text: str = "text") -> DataFrame:
    """Add expected_grade, tail = P(grade >= wanted; the highest by default) and keep = tail >= at_least.

    A new column whose name the table has already gets underscores behind it.
    """
    top = model.grades[-1] if wanted is None else wanted
    column = sum(g < top for g in model.grades) - 1
    kept = docs.schema.fields
    schema = T.StructType([*kept, *(T.StructField(free_name(docs, f.name), f.dataType) for f in struct_of(SCORED).fields)])
    source = free_name(docs, "scored_text")
    into = arrow_schema(schema)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # of a fixed size, 2**bits weights

    def run(batches):
        m = shared.value
        hasher = Hasher(m.bits)
        for b in batches:
            s = np.array([float(m.weights[a] @ x) for a, x in map(hasher, (t or "" for t in b.column(source).to_pylist()))])
            if len(m.thresholds) and len(s):
                tail = np.ones(len(s)) if column < 0 else m.tails(s)[:, min(column, len(m.thresholds) - 1)] * (top <= m.grades[-1])
                expected = m.expected(s)
            else:
                tail, expected = np.full(len(s), float(top <= m.grades[0])), np.full(len(s), float(m.grades[0]))
            columns = [b.column(f.name).cast(into.field(f.name).type) for f in kept]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(expected, pa.float64()), pa.array(tail, pa.float64()), pa.array(tail >= at_least)], schema=into)

    return docs.select(*[F.col(f"`{f.name}`") for f in kept], text_of(text).alias(source)).mapInArrow(run, schema)
