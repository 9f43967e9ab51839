"""SimHash near-duplicates: pigeonhole blocks, then Hamming distance.

A text's fingerprint has a bit set where over half of its shingle hashes have
it.  Fingerprints are split into blocks; a close pair must agree on enough blocks
to share a key, so keys are the block combinations that the pigeonhole principle
names.  Rows meet by key, and pairs within a key are verified by the Hamming
distance of the whole fingerprints.

Work is on distinct fingerprints, so exact copies cost one row.  A key's rows are
compared in bounded chunks and give at most one link a row (a spanning star of
each linked part), never all pairs.  Keys with more rows than a chunk are handled
by variants in time linear in their rows: u and w differ in at most three bits
exactly if a value lies within one bit of u and two of w.  Where fingerprints are wide,
such a key is cut into blocks and every two blocks are compared.

Defined results: a null text counts as empty; a text without words has the
fingerprint zero, which links like any other; a text with fewer words than a
shingle is one shingle; ties at half count as unset; rows with a null key take
part and count as larger than any key; an empty table gives an empty table.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tjoin.llm.common import Scratch, arrow_schema, struct_of

#: Odd multipliers (fixed values) that draw further words from a shingle's hash.
_MIX = (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB)


def shingle_hashes(text: str, words: int, seed: int = 42) -> np.ndarray:
    """XXH64 of each shingle of ``words`` lower-cased words, repeats included."""
    found = text.encode("utf-8", "surrogatepass").lower().split()
    if not found:
        return np.empty(0, np.uint64)
    whole = b" ".join(found)
    digest = xxhash.xxh64_intdigest
    if len(found) <= words:
        return np.array([digest(whole, seed)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, found), np.int64, len(found)) + 1) - 1
    starts = np.concatenate(([0], ends[: -words] + 1))
    return np.array([digest(whole[a:b], seed) for a, b in zip(starts.tolist(), ends[words - 1 :].tolist(), strict=True)], np.uint64)


def words_from(hashes: np.ndarray, count: int) -> np.ndarray:
    """``count`` 64-bit words from each hash along a new axis before the last, the first the hash itself."""
    step = np.array([_MIX[0] * k & (2**64 - 1) for k in range(count)], np.uint64)[:, None]
    with np.errstate(over="ignore"):
        z = hashes[..., None, :] + step
        z ^= z >> np.uint64(30)
        z *= np.uint64(_MIX[1])
        z ^= z >> np.uint64(27)
        z *= np.uint64(_MIX[2])
        z ^= z >> np.uint64(31)
    z[..., 0, :] = hashes
    return z


def majority(rows: np.ndarray, least: np.ndarray) -> np.ndarray:
    """For each row of 64-bit words the word of the bits that at least ``least`` of them have.

    Bits are added up in columns: three words of one weight make one of it and a carry, so
    every step works on whole words of all rows at once.
    """
    planes = []
    while rows.shape[1]:
        carries = []
        while rows.shape[1] > 1:
            t = max(rows.shape[1] // 3, 1)
            x, y = rows[:, :t], rows[:, t : 2 * t]
            z, rest = rows[:, 2 * t : 3 * t], rows[:, 3 * t :]
            half = x ^ y
            if z.shape[1]:
                carries.append((x & y) | (z & half))
                half ^= z
            else:
                carries.append(x & y)
            rows = np.concatenate([half, rest], axis=1) if rest.shape[1] else half
        planes.append(rows[:, 0])
        rows = np.concatenate(carries, axis=1) if carries else rows[:, :0]
    whole = np.uint64(2**64 - 1)
    above, level = np.zeros(len(least), np.uint64), np.full(len(least), whole)
    for j in range(max(len(planes), int(least.max(initial=0)).bit_length()) - 1, -1, -1):
        c = planes[j] if j < len(planes) else np.zeros(len(least), np.uint64)
        wanted = np.where(least >> j & 1, whole, np.uint64(0))
        above |= level & c & ~wanted
        level &= ~(c ^ wanted)
    return above | level


#: Words that are added up at a time.
BLOCK_WORDS = 1 << 17


def bits_of(hashes: list[np.ndarray], count: int) -> list[bytes]:
    """``count`` little-endian words for each text: the bits that over half of its shingles' words have.

    Texts of about one length are worked off together, filled up with zeros; words of a very long
    text one after another.
    """
    out: list[bytes] = [b""] * len(hashes)
    order = sorted(range(len(hashes)), key=lambda i: len(hashes[i]))
    at = 0
    while at < len(order):
        end, longest = at + 1, len(hashes[order[at]])
        while end < len(order) and (end + 1 - at) * count * len(hashes[order[end]]) <= BLOCK_WORDS:
            longest = len(hashes[order[end]])
            end += 1
        some = [hashes[i] for i in order[at:end]]
        sizes = np.array([len(h) for h in some])
        filled = np.zeros((len(some), longest), np.uint64)
        for row, h in zip(filled, some, strict=True):
            row[: len(h)] = h
        within = np.arange(longest) < sizes[:, None]
        made = np.empty((len(some), count), "<u8")
        step = max(1, BLOCK_WORDS // max(len(some) * longest, 1))
        every = words_from(filled, count) if step >= count else None
        for k in range(0, count, step):
            part = every if every is not None else np.stack([word_from(filled, j) for j in range(k, min(k + step, count))], axis=1)
            part = np.where(within[:, None, :], part, np.uint64(0))
            rows = part.reshape(len(some) * part.shape[1], longest)
            made[:, k : k + part.shape[1]] = majority(rows, np.repeat(sizes // 2 + 1, part.shape[1])).reshape(len(some), -1)
        for i, row in zip(order[at:end], made, strict=True):
            out[i] = row.tobytes()
        at = end
    return out


def word_from(hashes: np.ndarray, k: int) -> np.ndarray:
    """The k-th of ``words_from`` alone."""
    if not k:
        return hashes
    with np.errstate(over="ignore"):
        z = hashes + np.uint64(_MIX[0] * k & (2**64 - 1))
        z = (z ^ (z >> np.uint64(30))) * np.uint64(_MIX[1])
        z = (z ^ (z >> np.uint64(27))) * np.uint64(_MIX[2])
    return z ^ (z >> np.uint64(31))


def fingerprint(text: str | None, words: int = 3, count: int = 1) -> bytes:
    """``count`` little-endian 64-bit words."""
    return bits_of([shingle_hashes(text or "", words)], count)[0]


#: Texts whose shingles are held at a time.
TEXTS_AT_ONCE = 256


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", words: int = 3, count: int = 1, more: int = 0) -> DataFrame:
    """(key, fp binary, more binary): the fingerprint of every row, and ``more`` further words."""
    schema = struct_of("fp binary, more binary").add("key", docs.schema[key].dataType)
    into = arrow_schema(schema)

    def run(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, TEXTS_AT_ONCE):
                b = whole.slice(at, TEXTS_AT_ONCE)
                made = bits_of([shingle_hashes(t or "", words) for t in b.column("t").to_pylist()], count + more)
                parts = [pa.array([m[: 8 * count] for m in made], pa.binary()), pa.array([m[8 * count :] for m in made], pa.binary())]
                yield pa.RecordBatch.from_arrays([*parts, b.column("key").cast(into.field("key").type)], schema=into)

    return docs.select(F.col(f"`{key}`").alias("key"), F.col(f"`{text}`").cast("string").alias("t")).mapInArrow(run, schema)


def pigeonhole(bits: int, distance: int, blocks: int) -> list[int]:
    """Masks of the block combinations of which a pair within ``distance`` agrees on one at least."""
    edges = [round(i * bits / blocks) for i in range(blocks + 1)]
    masks = [((1 << (b - a)) - 1) << a for a, b in zip(edges, edges[1:])]
    return [sum(masks[i] for i in kept) for kept in combinations(range(blocks), blocks - distance)]


def link_few(fps: list[bytes], distance: int) -> list[int]:
    """Root of each of a few fingerprints: the first of its linked part."""
    values = [int.from_bytes(f, "little") for f in fps]
    root = list(range(len(values)))
    for i, a in enumerate(values):
        for j in range(i):
            if root[i] != root[j] and (a ^ values[j]).bit_count() <= distance:
                low, high = sorted((root[i], root[j]))
                root = [low if r == high else r for r in root]
    return root


def link_chunk(fps: np.ndarray, distance: int, tile: int = 256) -> np.ndarray:
    """Roots of the parts linked within ``distance``; fps: rows x words.

    A part is grown from its first row: rows just reached are compared with the rows not
    reached yet.  Every pair is settled, but a dense part is reached in a step or two, so its
    cost is near its size, not the square of it.
    """
    n = len(fps)
    root = np.arange(n)
    left = np.arange(n)
    while len(left) > 1:
        start, left = left[0], left[1:]
        front = np.array([start])
        while len(front) and len(left):
            reached = np.zeros(len(left), bool)
            for k in range(0, len(front), tile):
                open_ = np.flatnonzero(~reached)
                if not len(open_):
                    break
                a, b = fps[front[k : k + tile]], fps[left[open_]]
                far = np.zeros((len(a), len(b)), np.uint16)
                for w in range(fps.shape[1]):
                    far += np.bitwise_count(a[:, w, None] ^ b[None, :, w])
                reached[open_[(far <= distance).any(0)]] = True
            front = left[reached]
            left = left[~reached]
            root[front] = start
    return root


EDGE = "a binary, b binary, hot boolean"


def bucket_links(distance: int, width: int, chunk: int):
    """A function for mapInArrow over rows (k, fp) sorted by k: links of each key.

    Chunks of one key are linked within themselves; the first rows of the parts
    seen so far go along into the next chunk.  If a key goes on beyond one chunk
    its rows are also marked hot, for an exact way (variants or blocks).
    """
    into = arrow_schema(struct_of(EDGE))

    def run(batches):
        held, at, spilled = [], None, False
        out: list[tuple[bytes, bytes, bool]] = []

        def close(more: bool):
            nonlocal held, spilled
            if len(held) > 1:
                if len(held) <= 8:
                    root = link_few(held, distance)
                else:
                    root = link_chunk(np.frombuffer(b"".join(held), np.uint64).reshape(len(held), width), distance).tolist()
                out.extend((held[r], held[i], False) for i, r in enumerate(root) if r != i)
                if more or spilled:
                    out.extend((h, h, True) for h in held)
                    spilled = True
                held = [held[r] for r in sorted(set(root))][: chunk // 2] if more else []
            if not more:
                held, spilled = [], False

        for b in batches:
            for k, fp in zip(b.column("k").to_pylist(), b.column("fp").to_pylist(), strict=True):
                if k != at:
                    close(False)
                    at = k
                elif len(held) >= chunk:
                    close(True)
                held.append(fp)
            if len(out) >= 4096:
                yield pa.RecordBatch.from_pylist([dict(zip(("a", "b", "hot"), e, strict=True)) for e in out], schema=into)
                out.clear()
        close(False)
        if out:
            yield pa.RecordBatch.from_pylist([dict(zip(("a", "b", "hot"), e, strict=True)) for e in out], schema=into)

    return run


def hot_blocks(buckets: DataFrame, chunk: int, row: str = "fp") -> DataFrame:
    """Rows of the keys that have over ``chunk`` rows, in groups (k, i, j) of two blocks of a key.

    Every two rows of a key meet in one group at least, whatever its size, and a group has
    about ``chunk`` rows.  Blocks are dealt by a hash of ``row``.
    """
    sizes = buckets.groupBy("k").agg(F.count("*").alias("n")).filter(F.col("n") > chunk)
    sizes = sizes.select("k", F.ceil(F.col("n") * 2 / chunk).cast("int").alias("n"))
    # hot keys are few (rows / chunk at most), so their rows need not be shuffled by key again
    mine = buckets.join(F.broadcast(sizes), "k").withColumn("i", F.pmod(F.xxhash64(F.lit(11), row), F.col("n")).cast("int"))
    dealt = mine.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("n") - 1))).filter("o <> i")
    return dealt.select(*buckets.columns, F.least("i", "o").alias("i"), F.greatest("i", "o").alias("j"))


def variant_links(hot: DataFrame) -> DataFrame:
    """Links (a, b) of all 64-bit fingerprints in ``hot`` within three bits, linear in its rows.

    Every fingerprint is sent to the values within two bits of it.  Where one of
    those sent is within one bit, all that were sent there are linked to it; a value
    has at most 2081 rows within two bits, so its group is bounded.
    """
    ones = [1 << i for i in range(64)]
    near = np.array([0, *ones], np.uint64)
    twos = np.array([a | b for a, b in combinations(ones, 2)], np.uint64)
    schema = struct_of("v long, fp binary, near boolean")
    into = arrow_schema(schema)

    def spread(batches):
        flips, is_near = np.concatenate([near, twos]), np.arange(len(near) + len(twos)) < len(near)
        for b in batches:
            for fp in b.column("fp").to_pylist():
                v = (np.frombuffer(fp, np.uint64)[0] ^ flips).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(v), pa.array([fp] * len(v), pa.binary()), pa.array(is_near)], schema=into)

    sent = hot.mapInArrow(spread, schema)
    # a value with no row within one bit, or with one row only, links nothing
    met = sent.groupBy("v").agg(F.min(F.when(F.col("near"), F.col("fp"))).alias("a"), F.collect_set("fp").alias("all"))
    met = met.filter(F.col("a").isNotNull() & (F.size("all") > 1))
    return met.select("a", F.explode("all").alias("b")).filter("a <> b")


def components(edges: DataFrame, scratch: Scratch, max_rounds: int = 60) -> DataFrame:
    """(node, root): the smallest node that links reach, for every node of an edge (a, b).

    Alternates two local rules, each a grouped minimum: every larger neighbour is
    attached to a node's smallest neighbour, then every smaller one is.  Both keep the
    parts, never add edges, and end in stars; rounds grow with the logarithm of a part.
    Each round is written, so lost executors cost a round at most.
    """
    edges = scratch.write(edges.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())

    def digest(table: DataFrame):
        """Rows and an order-free sum of their hashes: equal for equal sets of edges."""
        return table.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.sum(F.xxhash64("v", "u").cast("decimal(38,0)"))).first()

    before = digest(edges)
    for _ in range(max_rounds):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = scratch.write(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")))
        large = scratch.write(both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct())
        low2 = scratch.write(large.groupBy("u").agg(F.min("v").alias("m")))
        joined = large.join(low2, "u")
        small = joined.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low2.select("u", F.col("m").alias("v"))).filter("u <> v")
        small = scratch.write(small.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
        now = digest(small)
        scratch.drop(low, large, low2, edges)
        edges = small
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"parts did not settle in {max_rounds} rounds")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))


def _bucket_rows(fps: DataFrame, masks: list[int]) -> DataFrame:
    """(k, fp) from (fp, of): a row for each mask; k is the masked ``of`` with the mask's number."""
    schema = struct_of("k binary, fp binary")
    into = arrow_schema(schema)
    plain = [m.to_bytes((m.bit_length() + 7) // 8, "little") for m in masks]

    def run(batches):
        for b in batches:
            rows = b.column("of").to_pylist()
            if not rows:
                continue
            a = np.frombuffer(b"".join(rows), np.uint8).reshape(len(rows), -1)
            for t, m in enumerate(plain):
                mask = np.frombuffer(m, np.uint8)
                used = np.flatnonzero(mask)
                part = (a[:, used] & mask[used]).tobytes()
                size, tag = len(used), t.to_bytes(2, "big")
                keys = [tag + part[i : i + size] for i in range(0, len(part), size)]
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.binary()), b.column("fp")], schema=into)

    return fps.mapInArrow(run, schema)


def near_groups(
    docs: DataFrame,
    key: str = "doc_id",
    text: str = "text",
    words: int = 3,
    count: int = 1,
    distance: int = 3,
    bands: tuple[int, int] | None = None,
    chunk: int = 4096,
) -> DataFrame:
    """(key, fp, component): fingerprints of ``count`` words, linked within ``distance`` bits.

    With one word and a distance of up to three (the defaults) no link is lost: the
    fingerprint is split into twice as many blocks as bits may differ, and keys are all
    halves of them.  For larger distances ``bands = (n, width)`` takes the blocks, n of that
    many bits, from further words of the same shingles; a pair is then met with a
    chance that grows with its similarity (see ``met_chance``).
    component is the smallest key that links reach.
    """
    scratch = Scratch(docs.sparkSession, "simhash")
    further = -(-bands[0] * bands[1] // 64) if bands else 0
    rows = scratch.write(fingerprints(docs, key, text, words, count, further))
    distinct = scratch.write(rows.groupBy("fp").agg(F.min("key").alias("first"), F.min("more").alias("more")))
    if bands:
        masks = [((1 << bands[1]) - 1) << (i * bands[1]) for i in range(bands[0])]
        buckets = _bucket_rows(distinct.select("fp", F.col("more").alias("of")), masks)
    else:
        buckets = _bucket_rows(distinct.select("fp", F.col("fp").alias("of")), pigeonhole(64 * count, distance, 2 * distance if distance else 1))
    dealt = buckets.repartition("k").sortWithinPartitions("k", "fp")
    links = scratch.write(dealt.mapInArrow(bucket_links(distance, count, chunk), struct_of(EDGE)))
    edges = links.filter(~F.col("hot")).select("a", "b")
    if not bands and count == 1 and distance <= 3:
        hot = scratch.write(links.filter("hot").select(F.col("a").alias("fp")).distinct())
        if hot.limit(1).count():
            edges = edges.unionByName(scratch.write(variant_links(hot).distinct()))
    elif links.filter("hot").limit(1).count():
        met = hot_blocks(buckets, chunk).select(F.concat("k", *[F.encode(F.lpad(F.col(c).cast("string"), 10, "0"), "UTF-8") for c in ("i", "j")]).alias("k"), "fp")
        # a group is linked whole: its size is bounded by the number of blocks already
        met = met.repartition("k").sortWithinPartitions("k", "fp").mapInArrow(bucket_links(distance, count, 1 << 62), struct_of(EDGE))
        edges = edges.unionByName(scratch.write(met.select("a", "b").distinct()))
    parts = components(edges, scratch)
    first = distinct.alias("d").join(parts.alias("p"), F.col("d.fp") == F.col("p.node"), "left").select("d.fp", F.coalesce("p.root", "d.fp").alias("root"), "d.first")
    first = scratch.write(first)
    least = scratch.write(first.groupBy("root").agg(F.min("first").alias("component")))
    of = scratch.write(first.join(least, "root").select("fp", "component"))
    return rows.join(of, "fp").select(F.col("key").alias(key), "fp", "component")


def met_chance(similarity: float, bands: tuple[int, int]) -> float:
    """The chance that two texts of a Jaccard similarity share a band."""
    same = 1 - np.arccos(2 * similarity / (1 + similarity)) / np.pi
    return float(1 - (1 - same ** bands[1]) ** bands[0])


def hex_fingerprint(fp: Column) -> Column:
    """16 lowercase hex digits of a one-word fingerprint, high digit first."""
    return F.lower(F.concat(*[F.hex(F.substring(fp, i, 1)) for i in range(8, 0, -1)]))


def similarity_bits(similarity: float, count: int) -> int:
    """Bits that may differ at a Jaccard similarity: angle of the cosine 2s/(1+s), over pi, of all bits."""
    return int(np.floor(np.arccos(2 * similarity / (1 + similarity)) / np.pi * 64 * count))


# -- near duplicates by exact similarity ----------------------------------------------------------------

#: Words of the bit sketch that candidates are met by, of which the first two are compared as well.
SKETCH_WORDS = 32
#: Bands of 16 bits in the sketch.
SKETCH_BANDS = 4 * SKETCH_WORDS
#: Differing bits of the first 128 that a candidate may have: at a similarity of 0.8 about 19 differ
#: (24 for sets of a few shingles), with a deviation of 4 to 5; unrelated texts differ in 64.
SKETCH_DISTANCE = 44
PAIR = "a long, b long, big boolean, k long"


def shingle_set(text: str | None, words: int) -> np.ndarray:
    """Sorted distinct shingle hashes."""
    return np.unique(shingle_hashes(text or "", words))


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    """Exact similarity of two sorted shingle sets; two empty ones are equal."""
    both = np.concatenate((a, b))
    both.sort()
    both = int(np.count_nonzero(both[1:] == both[:-1]))
    return both / (len(a) + len(b) - both) if len(a) + len(b) else 1.0


def sketches(docs: DataFrame, tag: str, key: str, text: str, words: int) -> DataFrame:
    """(tag, key, digest, bits): the digest of a row's shingle set and its bits."""
    schema = struct_of("tag long, digest binary, bits binary").add("key", docs.schema[key].dataType)
    into = arrow_schema(schema)

    def run(batches):
        for whole in batches:
            for at in range(0, whole.num_rows, TEXTS_AT_ONCE):
                b = whole.slice(at, TEXTS_AT_ONCE)
                found = [shingle_set(t, words) for t in b.column("t").to_pylist()]
                digests = [xxhash.xxh128_digest(x.tobytes()) for x in found]
                yield pa.RecordBatch.from_arrays([b.column("tag"), pa.array(digests, pa.binary()), pa.array(bits_of(found, SKETCH_WORDS), pa.binary()), b.column("key").cast(into.field("key").type)], schema=into)

    return docs.select(F.col(tag).alias("tag"), F.col(key).alias("key"), F.col(text).cast("string").alias("t")).mapInArrow(run, schema)


def band_rows(sets: DataFrame) -> DataFrame:
    """(k, id, f, g) from (id, bits): a row for each band; f and g are the first 128 bits."""
    schema = struct_of("k long, id long, f long, g long")
    into = arrow_schema(schema)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                b = batch.slice(at, 1024)
                bits = np.frombuffer(b"".join(b.column("bits").to_pylist()), np.uint16).reshape(b.num_rows, SKETCH_BANDS)
                k = bits.astype(np.int64) + (np.arange(SKETCH_BANDS, dtype=np.int64) << 16)
                fg = np.ascontiguousarray(bits[:, :8]).view(np.int64)
                ids = b.column("id").to_numpy(zero_copy_only=False)
                yield pa.RecordBatch.from_arrays([pa.array(k.ravel()), *(pa.array(np.repeat(c, SKETCH_BANDS)) for c in (ids, fg[:, 0], fg[:, 1]))], schema=into)

    return sets.mapInArrow(run, schema)


def _near(f: np.ndarray, g: np.ndarray, i, j) -> np.ndarray:
    # of signed numbers, bitwise_count counts the bits of the absolute value
    return np.bitwise_count((f[i] ^ f[j]).astype(np.uint64)).astype(np.uint16) + np.bitwise_count((g[i] ^ g[j]).astype(np.uint64)) <= SKETCH_DISTANCE


def link_tree(f: np.ndarray, g: np.ndarray) -> list[tuple[int, int]]:
    """Close pairs (i, j) that join each linked part: a row's first close row reached before it."""
    out: list[tuple[int, int]] = []
    left = np.arange(len(f))
    while len(left) > 1:
        front, left = [int(left[0])], left[1:]
        while front and len(left):
            i = front.pop()
            close = _near(f, g, i, left)
            reached = left[close].tolist()
            out.extend((i, j) for j in reached)
            front.extend(reached)
            left = left[~close]
    return out


#: One band in so many gives trees: they only spare ``rest_pairs`` work, which settles all rows of such keys.
TREE_BANDS = 8


def close_pairs(chunk: int, most: int = 2):
    """A function for mapInArrow over rows (k, id, f, g) sorted by k: candidate pairs of each key.

    A key with few close pairs (``most`` a row) gives them all.  Any other gives one row marked big and, in one
    band of ``TREE_BANDS``, a tree of close pairs for each chunk of its rows: ``rest_pairs`` settles what is left of it.
    """
    into = arrow_schema(struct_of(PAIR))

    def batch_of(a, b, big, k):
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(big, pa.bool_()), pa.array(k, pa.int64())], schema=into)

    def trees(k, ids, f, g):
        some = range(0, len(ids), chunk) if (k >> 16) % TREE_BANDS == 0 else ()
        pairs = [(ids[i + at], ids[j + at]) for at in some for i, j in link_tree(f[at : at + chunk], g[at : at + chunk])]
        return batch_of([p[0] for p in pairs] + [0], [p[1] for p in pairs] + [0], [False] * len(pairs) + [True], [k] * (len(pairs) + 1))

    def settle(k, ids, f, g):
        """Whole keys."""
        if len(k) < 2:
            return
        starts = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))
        size = np.diff(np.append(starts, len(k)))
        group = np.repeat(np.arange(len(starts)), size)
        heavy = size > chunk
        count = np.zeros(len(starts), np.int64)
        a, b = [], []
        small = np.flatnonzero(~heavy[group])
        rest = size[group] - (np.arange(len(k)) - starts[group])  # rows of the key from here on
        for d in range(1, int(size[~heavy].max(initial=1))):
            small = small[rest[small] > d]
            small = small[~heavy[group[small]]]
            i = small[_near(f, g, small, small + d)]
            count += np.bincount(group[i], minlength=len(starts))
            heavy |= count > most * size
            a.append(i)
            b.append(i + d)
        if a:
            i, j = np.concatenate(a), np.concatenate(b)
            keep = ~heavy[group[i]]
            i, j = i[keep], j[keep]
            if len(i):
                yield batch_of(ids[i], ids[j], np.zeros(len(i), bool), k[i])
        for n in np.flatnonzero(heavy).tolist():
            s = slice(starts[n], starts[n] + size[n])
            yield trees(int(k[starts[n]]), ids[s], f[s], g[s])

    def run(batches):
        held = None
        for batch in batches:
            now = [batch.column(c).to_numpy(zero_copy_only=False) for c in ("k", "id", "f", "g")]
            if held is not None:
                now = [np.concatenate(x) for x in zip(held, now, strict=True)]
            if not len(now[0]):
                continue
            last = int(np.searchsorted(now[0], now[0][-1]))
            yield from settle(*(c[:last] for c in now))
            held = [c[last:] for c in now]
            if len(held[0]) > 4 * chunk:
                # what a very large key has so far: its trees; the mark has all its pairs settled later
                yield trees(int(held[0][0]), *held[1:])
                held = [c[-1:] for c in held]
        if held is not None:
            yield from settle(*held)

    return run


#: Counts of shingles are kept for this many remainders of their hashes, whatever the data is.
PREFIX_BUCKETS = 1 << 18


def least_shared(size, similarity: float):
    """Shingles that a set of ``size`` shares at least with one that similar; the other has no fewer either."""
    return np.ceil(np.asarray(size) * similarity - 1e-9).astype(np.int64)


#: Bits of a set's parity.
PARITY_BITS = 512


def parity(found: np.ndarray) -> bytes:
    """For each remainder of the hashes whether an odd number has it: two sets differ in as many shingles at least as in bits."""
    odd = np.bincount((found // PREFIX_BUCKETS % PARITY_BITS).astype(np.int64), minlength=PARITY_BITS) & 1
    return np.packbits(odd.astype(np.uint8)).tobytes()


def prefix_rows(docs: DataFrame, rest: DataFrame, tag: str, text: str, words: int, similarity: float, scratch: Scratch) -> DataFrame:
    """(k, id, size, root, bits) from (id, root): the shingles by which a row meets every row that similar; size is its set's, bits its parity.

    Two sets in one order of all shingles that share m of n have one in common among the first n - m + 1 of that one.
    The order is by how many rows have a shingle, rare ones first, so rows of a large group that differ by
    more than the bound meet in few of them.  Counts are of remainders of hashes: any order is right.
    """
    texts = scratch.write(docs.select(F.col(tag).alias("id"), F.col(text).cast("string").alias("t")).join(rest, "id"))
    counted, out = struct_of("bucket long, n long"), struct_of("k long, id long, size long, root long, bits binary")
    into_counted, into = arrow_schema(counted), arrow_schema(out)

    def count(batches):
        held = np.zeros(PREFIX_BUCKETS, np.int64)
        for b in batches:
            for t in b.column("t").to_pylist():
                np.add.at(held, (shingle_set(t, words) % PREFIX_BUCKETS).astype(np.int64), 1)
        at = np.flatnonzero(held)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(held[at])], schema=into_counted)

    found = texts.select("t").mapInArrow(count, counted).groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()
    rows = np.zeros(PREFIX_BUCKETS, np.int64)
    rows[found.column("bucket").to_numpy()] = found.column("n").to_numpy()
    shared = docs.sparkSession.sparkContext.broadcast(rows)

    def first(batches):
        many = shared.value
        for b in batches:
            made, bits = [[np.empty(0, np.int64)] * 4], []
            for i, t, root in zip(b.column("id").to_pylist(), b.column("t").to_pylist(), b.column("root").to_pylist(), strict=True):
                found = shingle_set(t, words)
                n = many[(found % PREFIX_BUCKETS).astype(np.int64)]
                kept = np.lexsort((found, n))[: len(found) - int(least_shared(len(found), similarity)) + 1]
                k = found[kept[n[kept] > 1]].view(np.int64)  # a shingle of one row meets nothing
                made.append([k, *(np.full(len(k), x, np.int64) for x in (i, len(found), root))])
                bits += [parity(found)] * len(k)
            yield pa.RecordBatch.from_arrays([*(pa.array(np.concatenate(x)) for x in zip(*made, strict=True)), pa.array(bits, pa.binary())], schema=into)

    met = scratch.write(texts.select("id", "t", "root").mapInArrow(first, out))
    scratch.drop(texts)
    return met


def rest_pairs(similarity: float):
    """A function for mapInArrow over rows (k, i, j, id, size, root, bits) sorted by (k, i, j): pairs of a group in different parts.

    Sets whose sizes differ too much for the similarity are no pair, nor are those whose parities do: sets of a and b
    shingles that are s alike differ in (a + b) (1 - s) / (1 + s) at most.
    """
    into = arrow_schema(struct_of("a long, b long"))
    names = ("k", "i", "j", "id", "size", "root")
    apart = (1 - similarity) / (1 + similarity)

    def settle(k, i, j, ids, size, root, bits):
        cut = np.flatnonzero((k[1:] != k[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])) + 1
        needs = least_shared(size, similarity)
        for s in np.split(np.arange(len(k)), cut):
            _, part, many = np.unique(root[s], return_inverse=True, return_counts=True)
            if len(many) < 2:
                continue
            # the largest part's rows come last: they are compared with all others by then
            s = s[np.argsort(many[part] * len(many) + part, kind="stable")]
            for at in range(len(s) - int(many.max())):
                one, others = s[at], s[at + 1 :]
                others = others[(root[others] != root[one]) & (size[others] >= needs[one]) & (needs[others] <= size[one])]
                others = others[np.bitwise_count(bits[others] ^ bits[one]).sum(1) <= apart * (size[others] + size[one]) + 1e-9]
                if len(others):
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(others), ids[one])), pa.array(ids[others])], schema=into)

    def run(batches):
        held = None
        for batch in batches:
            now = [batch.column(c).to_numpy(zero_copy_only=False) for c in names]
            now.append(np.frombuffer(b"".join(batch.column("bits").to_pylist()), np.uint64).reshape(-1, PARITY_BITS // 64))
            if held is not None:
                now = [np.concatenate(x) for x in zip(held, now, strict=True)]
            if not len(now[0]):
                continue
            same = (now[0] == now[0][-1]) & (now[1] == now[1][-1]) & (now[2] == now[2][-1])
            last = int(np.flatnonzero(same)[0])
            if last:
                yield from settle(*(c[:last] for c in now))
            held = [c[last:] for c in now]
        if held is not None and len(held[0]):
            yield from settle(*held)

    return run


#: Shingles (8 bytes each) of sets that a task of verification keeps.
SHINGLES_HELD = 1 << 22


def verified(pairs: DataFrame, docs: DataFrame, tag: str, text: str, words: int, similarity: float, scratch: Scratch) -> DataFrame:
    """The pairs (a, b) of row tags whose shingle sets are at least that similar."""
    into = arrow_schema(struct_of("a long, b long"))

    def run(batches):
        held: dict[int, np.ndarray] = {}  # sets of rows met lately: those of a large group meet many others
        size = 0

        def set_of(row: int, t) -> np.ndarray:
            nonlocal size
            found = held.get(row)
            if found is None:
                found = shingle_set(t.as_py(), words)
                if size + len(found) > SHINGLES_HELD:
                    held.clear()
                    size = 0
                held[row] = found
                size += len(found)
            return found

        for batch in batches:
            rows = zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), batch.column("t"), batch.column("u"), strict=True)
            keep = [jaccard(set_of(a, t), set_of(b, u)) >= similarity for a, b, t, u in rows]
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(c).filter(mask) for c in ("a", "b")], schema=into)

    need = pairs.select(F.col("a").alias(tag)).union(pairs.select(F.col("b").alias(tag))).distinct()
    texts = scratch.write(docs.select(tag, F.col(text).cast("string").alias("t")).join(need, tag, "left_semi"))
    met = pairs.join(texts.select(F.col(tag).alias("b"), F.col("t").alias("u")), "b").join(texts.select(F.col(tag).alias("a"), "t"), "a")
    out = scratch.write(met.select("a", "b", "t", "u").mapInArrow(run, struct_of("a long, b long")))
    scratch.drop(texts)
    return out


def similar_parts(docs: DataFrame, tag: str, key: str = "doc_id", text: str = "text", words: int = 5, similarity: float = 0.8, chunk: int = 4096) -> DataFrame:
    """(root, first): for each part of texts linked by an exact similarity, its first row as a struct (no_key, key, digest, tag).

    Rows are told apart by ``tag``, a unique long.  Bands of the bits only find candidates;
    each is verified on the shingle sets, and no part of a key is left out.
    """
    scratch = Scratch(docs.sparkSession, "similar")
    rows = sketches(docs, tag, key, text, words)
    place = F.struct(F.col("key").isNull().alias("no_key"), "key", "digest", "tag")
    sets = scratch.write(rows.groupBy("digest").agg(F.min(place).alias("first"), F.min("bits").alias("bits")).select(F.col("first.tag").alias("id"), "first", "bits"))
    buckets = band_rows(sets.select("id", "bits"))
    found = scratch.write(buckets.repartition("k").sortWithinPartitions("k", "id").mapInArrow(close_pairs(chunk), struct_of(PAIR)))
    pairs = scratch.write(found.filter(~F.col("big") & (F.col("a") != F.col("b"))).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    edges = verified(pairs, docs, tag, text, words, similarity, scratch)
    parts = scratch.write(components(edges, scratch))
    big = scratch.write(found.filter("big").select("k").distinct())
    if big.limit(1).count():
        mine = buckets.join(big, "k", "left_semi").select("k", "id").join(parts.withColumnRenamed("node", "id"), "id", "left").withColumn("root", F.coalesce("root", "id"))
        mine = scratch.write(mine)
        # keys whose rows are all in one part have nothing left to settle
        several = lambda rows: rows.groupBy("k").agg(F.min("root").alias("x"), F.max("root").alias("y")).filter("x <> y")
        rest = mine.join(several(mine).select("k"), "k", "left_semi").select("id", "root").distinct()
        met = prefix_rows(docs, rest, tag, text, words, similarity, scratch)
        met = scratch.write(met.join(several(met).select("k"), "k", "left_semi"))
        large = hot_blocks(met, chunk, "id")
        small = met.join(met.groupBy("k").count().filter(F.col("count") <= chunk).select("k"), "k", "left_semi")
        dealt = large.unionByName(small.withColumns({"i": F.lit(0), "j": F.lit(0)})).select("k", "i", "j", "id", "size", "root", "bits")
        more = dealt.repartition("k", "i", "j").sortWithinPartitions("k", "i", "j").mapInArrow(rest_pairs(similarity), struct_of("a long, b long"))
        more = scratch.write(more.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct().join(pairs, ["a", "b"], "left_anti"))
        edges = edges.unionByName(verified(more, docs, tag, text, words, similarity, scratch))
        parts = scratch.write(components(edges, scratch))
        scratch.drop(mine, met, more)
    scratch.drop(found, big, pairs)
    of = sets.join(parts, F.col("id") == F.col("node"), "left").select(F.coalesce("root", "id").alias("root"), "first")
    return scratch.write(of.groupBy("root").agg(F.min("first").alias("first")))
