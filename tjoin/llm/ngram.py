"""Language-model scoring with an Elias-Fano n-gram trie.

Words get integer ids.  N-grams of order two and more are held in a trie of compact
levels: word ids, made monotone by the rank of their parent, and the pointers to
children are Elias-Fano sequences; smoothed probabilities and the weights of shorter
contexts take one byte each.  A lookup reads the pointers of a context, decodes that
stretch of the next level and no more, and takes the successor within it.

Nothing of corpus size is sent to the driver or to every executor.  Texts are
handled in batches.  A batch's distinct words are dealt to word shards, which name
them; its distinct n-grams are dealt by their first two words, once each, with their
training counts.  A shard merges what it gets into its part of the trie, in memory
maps, looks up all n-grams asked of it in one ordered pass, and answers every batch in
the batch's order, two bytes an n-gram.  A batch sends one message to each shard that
it has something for, so messages are never more than its distinct n-grams;
``batch_bytes`` and ``shard_tokens`` may be raised with the executors' memory to
have fewer.  Continuations of a pair of very frequent words are split over shards by
their third word.

Probabilities: words by add-one counts; pairs by Dirichlet smoothing towards words;
longer n-grams by absolute discounting, where a context's weight for the shorter one
follows from the number of its children.  Split pairs, which are frequent, are smoothed
by Dirichlet as well, as no one shard sees all their children.

Defined results: a null text counts as empty, its only token is the end; repeated
rows are scored alike; rows with a null key are scored too; with no training text all
words are unknown and equally likely; an empty table gives an empty table.
"""

from __future__ import annotations

import mmap
import struct

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tjoin.llm.common import Scratch, arrow_schema, free_shuffles, give_back, struct_of

END = b""  # no word is empty
#: Partitions that shards are dealt to at most.
MOST_PARTITIONS = 100_000


def tokenise(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z) words between white space, then the end."""
    return [*(text or "").encode("utf-8", "surrogatepass").lower().split(), END]


class EliasFano:
    """A non-decreasing sequence in about 2 + log2(universe / length) bits an item."""

    BLOCK = 512  # bytes of the high part between two entries of the directory

    def __init__(self, n: int, low_bits: int, low: np.ndarray, high: np.ndarray):
        self.n, self.low_bits, self.low, self.high = n, low_bits, low, high
        self._before: np.ndarray | None = None

    @staticmethod
    def encode(values: np.ndarray) -> EliasFano:
        v = np.ascontiguousarray(values, np.uint64)
        n = len(v)
        if not n:
            return EliasFano(0, 0, np.empty(0, np.uint8), np.empty(0, np.uint8))
        bits = max(int(int(v[-1]) // n).bit_length() - 1, 0)
        low = np.empty(0, np.uint8)
        if bits:
            size = (bits + 7) // 8
            tail = v & np.uint64((1 << bits) - 1)
            planes = [np.packbits(((tail >> np.uint64(b)) & np.uint64(1)).astype(np.uint8)) for b in range(8 * (size - 1), bits)]
            whole = [(tail >> np.uint64(8 * k)).astype(np.uint8) for k in range(size - 1)]
            low = np.concatenate(whole + planes)
        at = (v >> np.uint64(bits)).astype(np.int64) + np.arange(n)
        high = np.zeros(int(at[-1]) + 1, np.uint8)
        high[at] = 1
        return EliasFano(n, bits, low, np.packbits(high))

    def slice(self, i: int, j: int) -> np.ndarray:
        """Items i to j - 1; nothing else is decoded."""
        i, j = max(i, 0), min(j, self.n)
        if i >= j:
            return np.empty(0, np.uint64)
        if self._before is None:  # items before each block of the high part
            ones = np.add.reduceat(np.bitwise_count(self.high).astype(np.int64), np.arange(0, len(self.high), self.BLOCK))
            self._before = np.concatenate(([0], np.cumsum(ones)))
        first = int(np.searchsorted(self._before, i, "right")) - 1
        last = int(np.searchsorted(self._before, j, "left"))
        skipped = int(self._before[first])
        ones = np.flatnonzero(np.unpackbits(np.asarray(self.high[first * self.BLOCK : last * self.BLOCK])))[i - skipped : j - skipped]
        out = (ones + 8 * first * self.BLOCK - np.arange(i, j)).astype(np.uint64) << np.uint64(self.low_bits)
        bits, n, at = self.low_bits, self.n, 0
        if bits:
            size = (bits + 7) // 8
            for k in range(size - 1):
                out |= np.asarray(self.low[at + i : at + j]).astype(np.uint64) << np.uint64(8 * k)
                at += n
            for b in range(8 * (size - 1), bits):
                plane = np.unpackbits(np.asarray(self.low[at + i // 8 : at + (j + 7) // 8]))[i % 8 : i % 8 + j - i]
                out |= plane.astype(np.uint64) << np.uint64(b)
                at += (n + 7) // 8
        return out

    def values(self) -> np.ndarray:
        return self.slice(0, self.n)

    def parts(self) -> list[bytes]:
        return [struct.pack("<QB", self.n, self.low_bits), self.low.tobytes(), self.high.tobytes()]

    @staticmethod
    def of(parts: list) -> EliasFano:
        n, bits = struct.unpack("<QB", bytes(parts[0]))
        return EliasFano(n, bits, np.frombuffer(parts[1], np.uint8), np.frombuffer(parts[2], np.uint8))


def _joined(parts: list[bytes]) -> bytes:
    return struct.pack(f"<I{len(parts)}Q", len(parts), *map(len, parts)) + b"".join(parts)


def _parts(data) -> list[memoryview]:
    view = memoryview(data)
    (n,) = struct.unpack_from("<I", view)
    at, out = 4 + 8 * n, []
    for size in struct.unpack_from(f"<{n}Q", view, 4):
        out.append(view[at : at + size])
        at += size
    return out


def _planes(values: np.ndarray) -> bytes:
    """Numbers as compressed byte planes: small numbers leave the high planes empty."""
    v = np.ascontiguousarray(values, "<u8")
    size = max((int(v.max(initial=0)).bit_length() + 7) // 8, 1)
    planes = np.ascontiguousarray(v.view(np.uint8).reshape(-1, 8)[:, :size].T).tobytes()
    return struct.pack("<QB", len(v), size) + pa.Codec("zstd", 3).compress(planes, asbytes=True)


def _unplanes(data) -> np.ndarray:
    n, size = struct.unpack_from("<QB", data)
    out = np.zeros((n, 8), np.uint8)
    if n:
        out[:, :size] = np.frombuffer(pa.Codec("zstd").decompress(bytes(data[9:]), n * size, asbytes=True), np.uint8).reshape(size, n).T
    return out.view("<u8").ravel()


def _squeezed(raw: bytes) -> bytes:
    return struct.pack("<Q", len(raw)) + pa.Codec("zstd", 1).compress(raw, asbytes=True)


def _unsqueezed(data) -> bytes:
    (n,) = struct.unpack_from("<Q", data)
    return pa.Codec("zstd").decompress(bytes(data[8:]), n, asbytes=True)


class CountCode:
    """One byte for a count: small counts exactly, larger ones by a fixed ratio."""

    EXACT = 64

    def __init__(self, total: int):
        self.ratio = max(total / self.EXACT, 1.0 + 1e-9) ** (1 / (255 - self.EXACT))
        self.book = np.concatenate([np.arange(self.EXACT + 1), self.EXACT * self.ratio ** np.arange(1, 256 - self.EXACT)])

    def code(self, counts: np.ndarray) -> np.ndarray:
        c = counts.astype(np.float64)
        far = self.EXACT + np.rint(np.log(np.maximum(c, self.EXACT) / self.EXACT) / np.log(self.ratio))
        return np.where(c <= self.EXACT, c, np.minimum(far, 255)).astype(np.uint8)


class RatioCode:
    """One byte for a probability in (0, 1]: its logarithm in equal steps; 0 stands for none."""

    def __init__(self, least: float):
        self.floor = np.log(least)
        self.book = np.concatenate([[0.0], np.exp(self.floor * (1 - np.arange(255) / 254))])

    def code(self, p: np.ndarray) -> np.ndarray:
        steps = np.rint(254 * (1 - np.log(np.maximum(p, 1e-300)) / self.floor))
        return np.where(p > 0, 1 + np.clip(steps, 0, 254), 0).astype(np.uint8)


class Trie:
    """Levels over n-grams of ids below ``width``, from pairs on.

    first: ids of the words that begin a pair.  Level k holds (rank of the parent) * width +
    (last id) of its n-grams; pointers[k] holds where the children of each item of the level
    before start.  A node has the code of its smoothed probability (pairs, and children of
    split pairs, their count) and, where it has children, of the weight of the shorter context.
    """

    #: N-grams looked up at a time.
    STRETCH = 1 << 15

    def __init__(self, width: int, first: EliasFano, pointers: list[EliasFano], levels: list[EliasFano], codes: list, weights: list):
        self.width, self.first, self.pointers, self.levels, self.codes, self.weights = width, first, pointers, levels, codes, weights

    @staticmethod
    def build(width: int, keys: list[np.ndarray], counts: list[np.ndarray], total: int, discount: float, split: np.ndarray | None = None) -> Trie:
        """keys[0]: first * width + second; keys[k]: rank of the parent * width + last; each sorted."""
        w, ef, ratio = np.uint64(width), EliasFano.encode, RatioCode(least_ratio(total))
        head = keys[0] // w
        first, start = np.unique(head, return_index=True)
        pairs = np.searchsorted(first, head).astype(np.uint64) * w + keys[0] % w
        pointers, levels = [ef(np.append(start, len(pairs)))], [ef(pairs)]
        codes, weights = [CountCode(total).code(counts[0])], []
        split = np.zeros(len(pairs), bool) if split is None else split
        for k in range(1, len(keys)):
            of = (keys[k] // w).astype(np.int64)
            child = np.searchsorted(of, np.arange(len(keys[k - 1]) + 1))
            whole = np.maximum(counts[k - 1], 1).astype(np.float64)
            code = ratio.code(np.maximum(counts[k] - discount, 0) / whole[of])
            if k == 1 and split.any():
                code = np.where(split[of], CountCode(total).code(counts[k]), code)
            pointers.append(ef(child))
            levels.append(ef(keys[k]))
            codes.append(code)
            weights.append(ratio.code(discount * np.diff(child) / whole))
        return Trie(width, ef(first), pointers, levels, codes, weights)

    def find_first(self, ids: np.ndarray) -> np.ndarray:
        """Rank of each sorted id among the words that begin a pair, -1 where it does not."""
        return self._within(self.first, ids.astype(np.uint64), np.zeros(len(ids), np.int64), np.full(len(ids), self.first.n))

    def find(self, level: int, parent: np.ndarray, last: np.ndarray) -> np.ndarray:
        """Index of each n-gram in its level, -1 where it is missing; asked in the order of (parent, last).

        parent: index in the level before (for pairs, the rank of the first word), -1 for none.
        """
        out = np.full(len(parent), -1)
        there = np.flatnonzero(parent >= 0)
        for k in range(0, len(there), self.STRETCH):
            some = there[k : k + self.STRETCH]
            p = parent[some]
            ends = self.pointers[level].slice(int(p[0]), int(p[-1]) + 2).astype(np.int64)
            at = p - p[0]
            out[some] = self._within(self.levels[level], p.astype(np.uint64) * np.uint64(self.width) + last[some], ends[at], ends[at + 1])
        return out

    def _within(self, level: EliasFano, keys: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """The successor of each sorted key in its range of the level, if it is the key itself."""
        out = np.full(len(keys), -1)
        for k in range(0, len(keys), self.STRETCH):
            s = slice(k, k + self.STRETCH)
            low = int(start[s][0])
            values = level.slice(low, int(end[s][-1]))
            if len(values):
                i = np.searchsorted(values, keys[s])
                hit = (values[np.minimum(i, len(values) - 1)] == keys[s]) & (i + low >= start[s]) & (i + low < end[s])
                out[s] = np.where(hit, i + low, -1)
        return out

    def dumps(self) -> bytes:
        sequences = [self.first, *self.pointers, *self.levels]
        flat = [struct.pack("<QI", self.width, len(self.levels)), *(x for e in sequences for x in e.parts())]
        return _joined([*flat, *(bytes(c) for c in self.codes), *(bytes(c) for c in self.weights)])

    @staticmethod
    def loads(data) -> Trie:
        """From any buffer, a mapped file for one; nothing is copied or decoded."""
        got = _parts(data)
        width, n = struct.unpack("<QI", got[0])
        ef = [EliasFano.of(got[1 + 3 * k : 4 + 3 * k]) for k in range(2 * n + 1)]
        rest = [np.frombuffer(x, np.uint8) for x in got[4 + 6 * n :]]
        return Trie(width, ef[0], ef[1 : n + 1], ef[n + 1 :], rest[:n], rest[n:])

    def mapped(self) -> Trie:
        """The same in an anonymous memory map; no file is written."""
        data = self.dumps()
        room = mmap.mmap(-1, len(data))
        room.write(data)
        return Trie.loads(room)


def least_ratio(total: int) -> float:
    """The smallest probability that a trie over ``total`` tokens stores."""
    return 0.1 / (total + 1)


# -- batches -------------------------------------------------------------------------------------


def _batches(batch_bytes: int):
    """For mapInArrow: a row (batch, tokens, blob) of some texts: who they are, their words, their word numbers."""
    into = arrow_schema(struct_of("batch long, tokens long, blob binary"))

    def emit(number: int, keys: list, train: list[bool], ids: list[np.ndarray], words: dict[bytes, int]):
        lengths = np.array([len(x) for x in ids], np.int64)
        flat = np.concatenate(ids)
        learns = np.repeat(np.array(train, bool), lengths)
        counts = np.bincount(flat[learns], minlength=len(words))
        sink = pa.BufferOutputStream()
        meta = pa.record_batch([pa.array(keys), pa.array(train), pa.array(lengths)], names=["key", "train", "n"])
        with pa.ipc.new_stream(sink, meta.schema) as w:
            w.write_batch(meta)
        blob = _joined([sink.getvalue().to_pybytes(), _squeezed(b" ".join(words)), _planes(counts), _planes(flat)])
        return pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip((number, len(flat), blob), into, strict=True)], schema=into)

    def run(batches):
        number = TaskContext.get().partitionId() << 32
        keys, train, ids, words, size = [], [], [], {END: 0}, 0
        for b in batches:
            for key, learn, scalar in zip(b.column("key").to_pylist(), b.column("train").to_pylist(), b.column("text"), strict=True):
                text = scalar.as_py()  # one text at a time
                got = tokenise(text)
                ids.append(np.array([words.setdefault(t, len(words)) for t in got], np.uint32))
                keys.append(key)
                train.append(bool(learn))
                size += len(text or "") + 16
                if size >= batch_bytes:
                    yield emit(number, keys, train, ids, words)
                    number += 1
                    keys, train, ids, words, size = [], [], [], {END: 0}, 0
                    give_back()
            b = None
        if keys:
            yield emit(number, keys, train, ids, words)
        keys, train, ids, words = [], [], [], {}
        give_back()

    return run


def _dealt_words(blob, shards: int) -> tuple[list[bytes], np.ndarray, dict[int, list[int]]]:
    """A batch's words, their training counts, and the numbers of the words of each shard."""
    got = _parts(blob)
    words = _unsqueezed(got[1]).split(b" ")
    of: dict[int, list[int]] = {}
    for i, w in enumerate(words):
        of.setdefault(xxhash.xxh64_intdigest(w) % shards, []).append(i)
    return words, _unplanes(got[2]), of


def _named(shard: int, asked: list[bytes]) -> tuple[list[bytes], int, int]:
    """A word shard's work: ranks from 1 on (0: in no training text) and counts for each message; words, tokens."""
    sums: dict[bytes, int] = {}
    lists = []
    for data in asked:
        got = _parts(data)
        words = _unsqueezed(got[0]).split(b" ")
        lists.append(words)
        for w, c in zip(words, _unplanes(got[1]).tolist(), strict=True):
            sums[w] = sums.get(w, 0) + c
    rank = {w: i for i, w in enumerate(sorted(w for w, c in sums.items() if c), 1)}
    out = [_joined([_planes(np.array([rank.get(w, 0) for w in words], np.uint64)), _planes(np.array([sums[w] for w in words], np.uint64))]) for words in lists]
    return out, len(rank), sum(sums.values())


def _mix(*parts) -> np.ndarray:
    with np.errstate(over="ignore"):
        z = np.uint64(0)
        for p in parts:
            z = (z ^ p) * np.uint64(0x9E3779B97F4A7C15)
            z = z ^ (z >> np.uint64(32))
    return z


def distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The sorted distinct keys and the place of each key among them, as np.unique gives them.

    Where a key and its place fit into 64 bits they are sorted as one number, several times as fast as by index.
    """
    bits = max(len(keys) - 1, 0).bit_length()
    if len(keys) < 2 or int(keys.max()).bit_length() + bits > 64:
        return np.unique(keys, return_inverse=True)
    both = keys.astype(np.uint64) << np.uint64(bits) | np.arange(len(keys), dtype=np.uint64)
    both.sort()
    at = (both & np.uint64((1 << bits) - 1)).astype(np.int64)
    both >>= np.uint64(bits)
    new = np.ones(len(both), bool)
    new[1:] = both[1:] != both[:-1]
    of = np.empty(len(both), np.int64)
    of[at] = np.cumsum(new) - 1
    return both[new], of


class Grams:
    """The distinct n-grams of one order in a batch: keys (context * width + last id), counts, and the tokens where they end.

    The context is an index among the n-grams of the order before; for pairs it is the first word's id.
    """

    def __init__(self, keys: np.ndarray, width: int, at: np.ndarray, of: np.ndarray, learns: np.ndarray | None):
        self.keys, self.width, self.at, self.of = keys, np.uint64(width), at.astype(np.int32), of.astype(np.int32)
        self.count = None if learns is None else np.bincount(of, learns[at], len(keys)).astype(np.int32)

    def context(self, which=slice(None)) -> np.ndarray:
        return (self.keys[which] // self.width).astype(np.int64)

    def last(self, which=slice(None)) -> np.ndarray:
        return self.keys[which] % self.width


class Batch:
    """A batch's texts with global ids, and its distinct n-grams in a fixed order, dealt to shards.

    ``counted``: with the training counts, which only the asking side needs.
    """

    def __init__(self, blob, width: int, shards: int, order: int, hot_tokens: int, counted: bool):
        meta, ids, counts, flat = _parts(blob)
        with pa.ipc.open_stream(meta) as r:
            self.meta = r.read_all()
        self.lengths = self.meta.column("n").to_numpy()
        local = _unplanes(flat).astype(np.int32)
        t, self.c1 = _unplanes(ids)[local], _unplanes(counts)[local].astype(np.int64)
        del local
        self.starts = np.concatenate(([0], np.cumsum(self.lengths)[:-1])).astype(np.int64)
        learns = np.repeat(np.array(self.meta.column("train").to_pylist(), bool), self.lengths) if counted else None
        w, known = np.uint64(width), t != np.uint64(width - 1)
        self.inner = np.ones(len(t), bool)
        self.inner[self.starts] = False  # tokens that follow another
        self.grams: list[Grams] = []
        self.ends: list[np.ndarray] = []  # the n-gram of each order that ends at a token
        for n in range(2, order + 1):
            before = np.roll(known, 1) if n == 2 else np.roll(self.ends[-1], 1) >= 0
            at = np.flatnonzero(self.inner & known & before)
            context = t[at - 1] if n == 2 else self.ends[-1][at - 1].astype(np.uint64)
            keys, of = distinct(context * w + t[at])
            self.grams.append(Grams(keys, width, at, of, learns))
            ends = np.full(len(t), -1, np.int32)
            ends[at] = of
            self.ends.append(ends)
            del keys, of, at, context
        del t, known
        pairs = self.grams[0]
        rare = np.empty(len(pairs.keys), np.int64)
        rare[pairs.of] = np.minimum(self.c1[pairs.at - 1], self.c1[pairs.at])
        slices = rare // hot_tokens + 1  # no pair is more frequent than its rarer word
        self.split = slices > 1
        self.shard = [(_mix(pairs.keys // w, pairs.last()) % np.uint64(shards)).astype(np.int32)]
        for k, g in enumerate(self.grams[1:]):
            c = g.context()
            own = self.shard[-1][c]
            if k == 0 and self.split.any():
                away = np.flatnonzero(self.split[c])
                c = c[away]
                part = _mix(pairs.keys[c] // w, pairs.last(c), np.uint64(1) + g.last(away) % slices[c].astype(np.uint64)) % np.uint64(shards)
                own[away] = part.astype(np.int32)
            self.shard.append(own)
        n = max(len(pairs.keys), 1)
        nodes = self.shard[0].astype(np.int64) * n + np.arange(len(pairs.keys))
        if order > 2 and self.split.any():
            c = self.grams[1].context()
            away = self.split[c]
            nodes = np.unique(np.concatenate([nodes, self.shard[1][away].astype(np.int64) * n + c[away]]))
        else:
            nodes.sort()
        self._nodes, self._of = (nodes % n).astype(np.int32), (nodes // n).astype(np.int32)
        self._orders = [np.argsort(s, kind="stable").astype(np.int32) for s in self.shard[1:]]

    def parts(self):
        """(shard, pairs, longer n-grams by order) of every shard that gets something, as indexes in order."""
        shards, heads = np.unique(self._of, return_index=True)
        tails = np.append(heads[1:], len(self._of))
        cuts = [(np.searchsorted(s[o], shards), np.searchsorted(s[o], shards, "right")) for s, o in zip(self.shard[1:], self._orders, strict=True)]
        for k, (s, a, b) in enumerate(zip(shards.tolist(), heads.tolist(), tails.tolist(), strict=True)):
            yield s, self._nodes[a:b], [o[x[k] : y[k]] for o, (x, y) in zip(self._orders, cuts, strict=True)]

    def request(self, shard: int, pairs: np.ndarray, longer: list[np.ndarray]) -> bytes:
        g = self.grams[0]
        own = np.where(self.shard[0][pairs] == shard, g.count[pairs], 0)
        out = [np.packbits(self.split[pairs]).tobytes(), *EliasFano.encode(g.keys[pairs]).parts(), _planes(own)]
        above = pairs
        for g, j in zip(self.grams[1:], longer, strict=True):
            rank = np.searchsorted(above, g.context(j)).astype(np.uint64)
            out += [*EliasFano.encode(rank * g.width + g.last(j)).parts(), _planes(g.count[j])]
            above = j
        return _joined(out)


# -- shards --------------------------------------------------------------------------------------


def _answer(requests: list[bytes], width: int, order: int, total: int, discount: float) -> list[bytes]:
    """A shard's work: merge the counts into a trie, look up every n-gram asked, two codes each."""
    w, asked = np.uint64(width), []
    for data in requests:
        got = _parts(data)
        levels = [(EliasFano.of(got[1 + 4 * k : 4 + 4 * k]), _unplanes(got[4 + 4 * k]).astype(np.int64)) for k in range(order - 1)]
        asked.append((np.unpackbits(np.frombuffer(got[0], np.uint8))[: levels[0][0].n].astype(bool), levels))
    union, counts, inverse = [], [], []
    above: list[np.ndarray] = []
    for k in range(order - 1):
        flat = [levels[k][0].values() for _, levels in asked]
        if k:
            flat = [above[r][(v // w).astype(np.int64)].astype(np.uint64) * w + v % w for r, v in enumerate(flat)]
        sizes = np.cumsum([len(v) for v in flat])[:-1]
        keys, of = distinct(np.concatenate(flat))
        del flat
        union.append(keys)
        counts.append(np.bincount(of, np.concatenate([levels[k][1] for _, levels in asked]), len(keys)).astype(np.int64))
        of = of.astype(np.int32)
        above = np.split(of, sizes)
        inverse.append(above)
    split = np.zeros(len(union[0]), bool)
    for (flags, _), of in zip(asked, inverse[0], strict=True):
        split[of[flags]] = True
    keep = [(counts[0] > 0) | split, *(c > 0 for c in counts[1:])]
    keys = [union[0][keep[0]]]
    for k in range(1, order - 1):
        rank = (np.cumsum(keep[k - 1]) - 1).astype(np.uint64)
        u = union[k][keep[k]]
        keys.append(rank[(u // w).astype(np.int64)] * w + u % w)
    trie = Trie.build(width, keys, [c[x] for c, x in zip(counts, keep, strict=True)], total, discount, split[keep[0]]).mapped()
    del keys, counts, keep
    first, of = np.unique(union[0] // w, return_inverse=True)
    at = trie.find(0, trie.find_first(first)[of], union[0] % w)
    codes, weights = [], []
    for k in range(order - 1):
        if k:
            at = trie.find(k, at[(union[k] // w).astype(np.int64)], union[k] % w)
        codes.append(np.append(trie.codes[k], np.uint8(0))[at])
        if k < order - 2:
            weights.append(np.append(trie.weights[k], np.uint8(0))[at])
    del union, trie
    return [_squeezed(b"".join([c[of[r]].tobytes() for c, of in zip(codes, inverse, strict=True)] + [x[of[r]].tobytes() for x, of in zip(weights, inverse, strict=False)])) for r in range(len(asked))]


def _scores(batch: Batch, replies: dict[int, bytes], n_words: int, total: int, mu2: float) -> dict[str, np.ndarray]:
    """Per text of a batch: tokens, known tokens, log10 probability by words and by the trie."""
    codes = [np.zeros(len(g.keys), np.uint8) for g in batch.grams]
    weights = [np.zeros(len(g.keys), np.uint8) for g in batch.grams[:-1]]
    for s, pairs, longer in batch.parts():
        got, at = np.frombuffer(_unsqueezed(replies[s]), np.uint8), 0
        places = [pairs, *longer]
        own = batch.shard[0][pairs] == s  # a split pair's code comes from its own shard
        for k, i in enumerate(places):
            codes[k][i[own] if not k else i] = got[at : at + len(i)][own] if not k else got[at : at + len(i)]
            at += len(i)
        for k, i in enumerate(places[:-1]):
            weights[k][i[own] if not k else i] = got[at : at + len(i)][own] if not k else got[at : at + len(i)]
            at += len(i)
    ratio, number = RatioCode(least_ratio(total)).book, CountCode(total).book
    c1 = batch.c1.astype(np.float64)
    p1 = (c1 + 1) / (total + n_words + 1)
    p = p1.copy()
    at = np.flatnonzero(batch.inner)
    p[at] *= mu2 / (c1[at - 1] + mu2)
    g, seen2 = batch.grams[0], number[codes[0]]
    p[g.at] += seen2[g.of] / (c1[g.at - 1] + mu2)
    for k, g in enumerate(batch.grams[1:], 1):
        at = np.flatnonzero(batch.inner & (np.roll(batch.ends[k - 1], 1) >= 0))
        context = batch.ends[k - 1][at - 1]
        weight = np.where(weights[k - 1] > 0, ratio[weights[k - 1]], 1.0)
        extra = ratio[codes[k]]
        if k == 1:
            weight = np.where(batch.split, mu2 / (seen2 + mu2), weight)
            parent = g.context()
            extra = np.where(batch.split[parent], number[codes[k]] / (seen2[parent] + mu2), extra)
        p[at] *= weight[context]
        p[g.at] += extra[g.of]
    add = lambda x: np.add.reduceat(x, batch.starts)
    return {"n_tokens": batch.lengths, "n_known": add((c1 > 0).astype(np.int64)), "base_score": add(np.log10(p1)), "score": add(np.log10(np.minimum(p, 1.0)))}


def score(
    docs: DataFrame,
    train: Column,
    key: str = "doc_id",
    text: str = "text",
    order: int = 4,
    mu2: float = 3000.0,
    discount: float = 0.85,
    batch_bytes: int = 8 << 20,
    shard_tokens: int = 1 << 20,
    hot_tokens: int | None = None,
) -> DataFrame:
    """(key, n_tokens, n_known, train_tokens, base_score, score) of every text.

    The model learns from the rows where ``train`` holds and scores all rows.
    order: words in the longest n-gram, three at least; batch_bytes: text in a batch (a longer
    text is a batch of its own); shard_tokens: tokens of the corpus for each shard of the trie,
    so shards grow in number, not in size; hot_tokens: a pair of words that both occur more often
    is split (by default, as many as a shard has).
    """
    if order < 3:
        raise ValueError("the order is three at least")
    spark = docs.sparkSession
    scratch = Scratch(spark, "ngram")
    key_type = docs.schema[key].dataType
    hot = hot_tokens or shard_tokens
    source = docs.select(F.col(f"`{key}`").alias("key"), F.coalesce(train, F.lit(False)).alias("train"), F.col(f"`{text}`").cast("string").alias("text"))
    made = scratch.write(source.mapInArrow(_batches(batch_bytes), struct_of("batch long, tokens long, blob binary")))
    seen = made.agg(F.sum("tokens").alias("tokens"), F.count("*").alias("n")).first()
    shards = max(1, -(-(seen["tokens"] or 0) // shard_tokens))
    n_batches = max(1, seen["n"])

    message = "shard int, batch long, blob binary"
    into = arrow_schema(struct_of(message))

    def row(shard: int, number: int, blob: bytes) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([shard], pa.int32()), pa.array([number], pa.int64()), pa.array([blob], pa.binary())], schema=into)

    def ask_words(batches):
        for b in batches:
            for number, blob in zip(b.column("batch").to_pylist(), b.column("blob"), strict=True):
                words, counts, of = _dealt_words(blob.as_buffer(), shards)
                for s, i in of.items():
                    yield row(s, number, _joined([_squeezed(b" ".join([words[k] for k in i])), _planes(counts[i])]))
                words = counts = of = None
                give_back()

    names_schema = struct_of(message + ", n_words long, total long")
    names_into = arrow_schema(names_schema)

    def name_words(shard: tuple[pa.Scalar, ...], asked: pa.Table) -> pa.Table:
        s = shard[0].as_py()
        out, n, total = _named(s, asked.column("blob").to_pylist())
        give_back()
        numbers = [*asked.column("batch").to_pylist(), None]
        k = len(numbers)
        return pa.table([pa.array(x, f.type) for x, f in zip(([s] * k, numbers, [*out, None], [0] * (k - 1) + [n], [0] * (k - 1) + [total]), names_into, strict=True)], schema=names_into)

    def placed(messages: DataFrame) -> DataFrame:
        """A shard to a partition, or a few where there are very many; a hash would put several into some."""
        return messages.repartitionById(min(shards, MOST_PARTITIONS), F.col("shard"))

    dealt = placed(made.select("batch", "blob").mapInArrow(ask_words, struct_of(message)))
    names = scratch.write(dealt.groupBy("shard").applyInArrow(name_words, names_schema))
    del dealt
    free_shuffles(spark)
    stats = names.filter("batch IS NULL").agg(F.sum("n_words").alias("n"), F.sum("total").alias("c"), F.max("n_words").alias("most")).first()
    n_words, total = stats["n"] or 0, stats["c"] or 0
    width = (stats["most"] or 0) * shards + 1  # the last id stands for words that no training text has

    work_schema = struct_of("batch long, blob binary")
    work_into = arrow_schema(work_schema)

    def with_ids(number: tuple[pa.Scalar, ...], texts: pa.Table, replies: pa.Table) -> pa.Table:
        """A batch's words replaced by their ids and counts."""
        blob = texts.column("blob")[0].as_buffer()
        words, _, of = _dealt_words(blob, shards)
        ids, counts = np.full(len(words), width - 1, np.uint64), np.zeros(len(words), np.uint64)
        for s, data in zip(replies.column("shard").to_pylist(), replies.column("blob").to_pylist(), strict=True):
            rank, c = map(_unplanes, _parts(data))
            i = np.array(of[s])
            ids[i] = np.where(rank > 0, (rank - np.uint64(1)) * np.uint64(shards) + np.uint64(s), np.uint64(width - 1))
            counts[i] = c
        got = _parts(blob)
        out = _joined([bytes(got[0]), _planes(ids), _planes(counts), bytes(got[3])])
        words = of = got = None
        give_back()
        return pa.table([pa.array([number[0].as_py()], pa.int64()), pa.array([out], pa.binary())], schema=work_into)

    by_batch = lambda df: df.repartition(n_batches, "batch").groupBy("batch")
    work = scratch.write(by_batch(made.select("batch", "blob")).cogroup(by_batch(names.filter("batch IS NOT NULL").select("shard", "batch", "blob"))).applyInArrow(with_ids, work_schema))
    scratch.drop(made, names)
    del made, names
    free_shuffles(spark)

    def opened(blob, counted: bool) -> Batch:
        return Batch(blob, width, shards, order, hot, counted)

    def ask(batches):
        for b in batches:
            for number, blob in zip(b.column("batch").to_pylist(), b.column("blob"), strict=True):
                batch = opened(blob.as_buffer(), True)
                for s, p, longer in batch.parts():
                    yield row(s, number, batch.request(s, p, longer))
                batch = p = longer = None  # before the next is opened
                give_back()

    def reply(shard: tuple[pa.Scalar, ...], asked: pa.Table) -> pa.Table:
        made = _answer(asked.column("blob").to_pylist(), width, order, total, discount)
        give_back()
        return pa.table([asked.column("shard"), asked.column("batch"), pa.array(made, pa.binary())], schema=into)

    dealt = placed(work.mapInArrow(ask, struct_of(message)))
    answers = scratch.write(dealt.groupBy("shard").applyInArrow(reply, struct_of(message)))
    del dealt
    free_shuffles(spark)

    out_schema = struct_of("n_tokens long, n_known long, train_tokens long, base_score double, score double").add(key, key_type)
    out_into = arrow_schema(out_schema)

    def finish(number: tuple[pa.Scalar, ...], texts: pa.Table, replies: pa.Table) -> pa.Table:
        got = dict(zip(replies.column("shard").to_pylist(), replies.column("blob").to_pylist(), strict=True))
        batch = opened(texts.column("blob")[0].as_buffer(), False)
        s = _scores(batch, got, n_words, total, mu2)
        s["train_tokens"] = np.full(len(batch.lengths), total)
        columns = [pa.array(s[f.name], f.type) for f in out_into if f.name != key]
        out = pa.table([*columns, batch.meta.column("key").cast(out_into.field(key).type)], schema=out_into)
        batch = s = columns = None
        give_back()
        return out

    return by_batch(work).cogroup(by_batch(answers)).applyInArrow(finish, out_schema)
