"""TIFF pages: a reader and a writer, and media columns built on them.

The reader walks the chain of image directories in either byte order, takes
strips or tiles, decodes none, PackBits, LZW and deflate, undoes the horizontal
and floating-point predictors, and gives one row per page.  The writer makes
baseline files from 8-bit samples.

Defined results: null media give no page and a row with an error; a damaged page
gives a row with its error and no pixels, other pages of the file are still
read; a chain that loops is stopped at the directory seen before.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tjoin.llm.common import arrow_schema, free_name, struct_of

# Fixed values of the format: field types and their bytes, tags, compression codes.
TYPE_BYTES = {1: 1, 2: 1, 3: 2, 4: 4, 5: 8, 6: 1, 7: 1, 8: 2, 9: 4, 10: 8, 11: 4, 12: 8}
TYPE_CODE = {1: "B", 3: "H", 4: "I", 6: "b", 8: "h", 9: "i", 11: "f", 12: "d"}
WIDTH, HEIGHT, BITS, COMPRESSION, PHOTOMETRIC = 256, 257, 258, 259, 262
STRIP_OFFSETS, SAMPLES, ROWS_PER_STRIP, STRIP_BYTES, PLANAR = 273, 277, 278, 279, 284
PREDICTOR, TILE_WIDTH, TILE_HEIGHT, TILE_OFFSETS, TILE_BYTES, SAMPLE_FORMAT = 317, 322, 323, 324, 325, 339
NONE, LZW, DEFLATE, PACKBITS, OLD_DEFLATE = 1, 5, 8, 32773, 32946
NAMES = {NONE: "none", LZW: "lzw", DEFLATE: "deflate", PACKBITS: "packbits", OLD_DEFLATE: "deflate"}


class TiffError(ValueError):
    """The file breaks the format or uses a part of it that is not supported."""


def unpack_bits(data: bytes, size: int) -> bytes:
    out, i = bytearray(), 0
    while i < len(data) and len(out) < size:
        n = data[i]
        i += 1
        if n < 128:
            out += data[i : i + n + 1]
            i += n + 1
        elif n > 128:
            out += data[i : i + 1] * (257 - n)
            i += 1
    return bytes(out[:size])


def pack_bits(data: bytes) -> bytes:
    out, i, n = bytearray(), 0, len(data)
    while i < n:
        run = 1
        while run < 128 and i + run < n and data[i + run] == data[i]:
            run += 1
        if run >= 3:
            out += bytes((257 - run, data[i]))
            i += run
            continue
        start = i
        while i < n and i - start < 128 and not (i + 2 < n and data[i] == data[i + 1] == data[i + 2]):
            i += 1
        out += bytes((i - start - 1,)) + data[start:i]
    return bytes(out)


def lzw_decode(data: bytes, size: int) -> bytes:
    """Codes of 9 to 12 bits, high bit first; the width grows one code early."""
    table = [bytes((i,)) for i in range(256)] + [b"", b""]
    out, width, hold, bits, last = bytearray(), 9, 0, 0, None
    for byte in data:
        hold, bits = (hold << 8) | byte, bits + 8
        if bits < width:
            continue
        bits -= width
        code, hold = hold >> bits, hold & ((1 << bits) - 1)
        if code == 257:
            break
        if code == 256:
            del table[258:]
            width, last = 9, None
            continue
        if last is None:
            entry = table[code] if code < 256 else None
        elif code < len(table):
            entry = table[code]
            table.append(last + entry[:1])
        elif code == len(table):
            entry = last + last[:1]
            table.append(entry)
        else:
            entry = None
        if entry is None:
            raise TiffError("code outside the table")
        out += entry
        last = entry
        if len(table) >= (1 << width) - 1 and width < 12:
            width += 1
        if len(out) >= size:
            break
    return bytes(out[:size])


def lzw_encode(data: bytes) -> bytes:
    codes: list[tuple[int, int]] = [(256, 9)]
    table, width, held = {bytes((i,)): i for i in range(256)}, 9, b""
    free = 258
    for i in range(len(data)):
        longer = held + data[i : i + 1]
        if longer in table:
            held = longer
            continue
        codes.append((table[held], width))
        table[longer] = free
        free += 1
        if free >= (1 << width) and width < 12:
            width += 1
        if free >= 4094:
            codes.append((256, width))
            table, width, free = {bytes((j,)): j for j in range(256)}, 9, 258
        held = data[i : i + 1]
    if held:
        codes.append((table[held], width))
        free += 1
        if free >= (1 << width) and width < 12:
            width += 1
    codes.append((257, width))
    hold = bits = 0
    out = bytearray()
    for code, w in codes:
        hold, bits = (hold << w) | code, bits + w
        while bits >= 8:
            bits -= 8
            out.append(hold >> bits)
            hold &= (1 << bits) - 1
    if bits:
        out.append((hold << (8 - bits)) & 255)
    return bytes(out)


def _inflate(data: bytes, size: int) -> bytes:
    try:
        return zlib.decompressobj().decompress(data, size)
    except zlib.error as e:
        raise TiffError(f"deflate: {e}") from e


DECODERS = {NONE: lambda d, n: d[:n], PACKBITS: unpack_bits, LZW: lzw_decode, DEFLATE: _inflate, OLD_DEFLATE: _inflate}
ENCODERS = {"none": (NONE, lambda d: d), "packbits": (PACKBITS, pack_bits), "lzw": (LZW, lzw_encode), "deflate": (DEFLATE, lambda d: zlib.compress(d, 3))}


@dataclass
class Page:
    index: int
    width: int = 0
    height: int = 0
    samples: int = 0
    bits: int = 0
    compression: str = ""
    layout: str = ""
    pixels: bytes | None = None  # rows of interleaved samples, little-endian
    error: str | None = None


def directories(data: bytes):
    """(byte order, {tag: values}) of each image directory, following the chain."""
    if len(data) < 8 or data[:2] not in (b"II", b"MM"):
        raise TiffError("no byte-order mark")
    order = "<" if data[:2] == b"II" else ">"
    magic, at = struct.unpack_from(order + "HI", data, 2)
    if magic != 42:
        raise TiffError("wrong magic number")
    seen: set[int] = set()
    while at and at not in seen:
        seen.add(at)
        try:
            (n,) = struct.unpack_from(order + "H", data, at)
            tags = {}
            for k in range(n):
                tag, kind, count = struct.unpack_from(order + "HHI", data, at + 2 + 12 * k)
                size = TYPE_BYTES.get(kind, 0) * count
                where = at + 10 + 12 * k
                if size > 4:
                    (where,) = struct.unpack_from(order + "I", data, where)
                if kind in TYPE_CODE and where + size <= len(data):
                    tags[tag] = struct.unpack_from(f"{order}{count}{TYPE_CODE[kind]}", data, where)
            (following,) = struct.unpack_from(order + "I", data, at + 2 + 12 * n)
        except struct.error as e:
            raise TiffError(f"directory cut off: {e}") from e
        yield order, tags
        at = following


def _undo_predictor(block: np.ndarray, kind: int, floating: bool, order: str) -> np.ndarray:
    """block: rows x columns x samples in the file's type."""
    if kind == 1:
        return block
    if kind == 2 and not floating:
        return np.cumsum(block, axis=1, dtype=block.dtype.newbyteorder("="))
    if kind == 3 and floating:
        rows, columns, samples = block.shape
        size = block.dtype.itemsize
        raw = np.frombuffer(block.tobytes(), np.uint8).reshape(rows, size, columns * samples)
        flat = raw.reshape(rows, -1).reshape(rows, -1, samples)
        summed = np.cumsum(flat, axis=1, dtype=np.uint8).reshape(rows, size, columns * samples)
        return np.ascontiguousarray(summed.transpose(0, 2, 1)).view(f">f{size}").reshape(rows, columns, samples)
    raise TiffError(f"predictor {kind}")


def read_page(data: bytes, order: str, tags: dict, index: int) -> Page:
    page = Page(index)
    try:
        page.width, page.height = int(tags[WIDTH][0]), int(tags[HEIGHT][0])
        page.samples = int(tags.get(SAMPLES, (1,))[0])
        bits = set(tags.get(BITS, (1,)))
        page.bits = int(next(iter(bits)))
        code = int(tags.get(COMPRESSION, (NONE,))[0])
        page.compression = NAMES.get(code, str(code))
        if len(bits) > 1 or page.bits not in (1, 8, 16, 32, 64) or code not in DECODERS:
            raise TiffError(f"bits {sorted(bits)}, compression {code}")
        form = int(tags.get(SAMPLE_FORMAT, (1,))[0])
        predictor = int(tags.get(PREDICTOR, (1,))[0])
        planar = int(tags.get(PLANAR, (1,))[0]) == 2 and page.samples > 1
        if page.bits == 1 and (page.samples != 1 or predictor != 1):
            raise TiffError("bilevel page with samples or predictor")
        dtype = np.dtype("u1") if page.bits <= 8 else np.dtype(f"{order}{'f' if form == 3 else 'i' if form == 2 else 'u'}{page.bits // 8}")
        tiled = TILE_OFFSETS in tags
        page.layout = "tiles" if tiled else "strips"
        if tiled:
            bw, bh, offsets, counts = int(tags[TILE_WIDTH][0]), int(tags[TILE_HEIGHT][0]), tags[TILE_OFFSETS], tags[TILE_BYTES]
        else:
            bw, bh = page.width, min(int(tags.get(ROWS_PER_STRIP, (page.height,))[0]), max(page.height, 1))
            offsets = tags[STRIP_OFFSETS]
            counts = tags.get(STRIP_BYTES) or (len(data) - offsets[0],)
        across, down = -(-page.width // bw), -(-page.height // bh)
        planes = page.samples if planar else 1
        each = 1 if planar else page.samples
        if len(offsets) < across * down * planes or len(counts) < len(offsets):
            raise TiffError("too few strips or tiles")
        image = np.zeros((page.height, page.width, page.samples), dtype.newbyteorder("<"))
        for k in range(across * down * planes):
            plane, place = divmod(k, across * down)
            row, column = (place // across) * bh, (place % across) * bw
            rows = bh if tiled else min(bh, page.height - row)
            line = -(-bw // 8) if page.bits == 1 else bw * each * dtype.itemsize
            raw = DECODERS[code](data[offsets[k] : offsets[k] + counts[k]], rows * line)
            if len(raw) < rows * line:
                raise TiffError("strip or tile cut off")
            if page.bits == 1:
                block = np.unpackbits(np.frombuffer(raw, np.uint8).reshape(rows, line), axis=1)[:, :bw, None]
            else:
                block = _undo_predictor(np.frombuffer(raw, dtype).reshape(rows, bw, each), predictor, form == 3, order)
            h, w = min(rows, page.height - row), min(bw, page.width - column)
            image[row : row + h, column : column + w, plane : plane + each] = block[:h, :w]
        page.pixels = image.tobytes()
    except (TiffError, KeyError, IndexError, ValueError, struct.error) as e:
        page.error = f"{type(e).__name__}: {e}"
    return page


def pages(data: bytes | None):
    """Every page of a file, in the order of the chain."""
    index = 0
    try:
        for order, tags in directories(data or b""):
            yield read_page(data, order, tags, index)
            index += 1
    except TiffError as e:
        yield Page(index, error=f"TiffError: {e}")


def write_tiff(images: list[np.ndarray], compression: str = "deflate", predictor: bool = False, strip_rows: int = 512, tile: tuple[int, int] | None = None) -> bytes:
    """A little-endian file of 8-bit pages, each rows x columns x samples, in strips or (height, width) tiles."""
    code, encode = ENCODERS[compression]
    out = bytearray(b"II*\0\0\0\0\0")
    link = 4
    for image in images:
        rows, columns, samples = image.shape
        if tile:
            th, tw = tile
            full = np.zeros((-(-rows // th) * th, -(-columns // tw) * tw, samples), np.uint8)
            full[:rows, :columns] = image
            blocks = [full[y : y + th, x : x + tw] for y in range(0, len(full), th) for x in range(0, full.shape[1], tw)]
        else:
            blocks = [image[y : y + strip_rows] for y in range(0, rows, strip_rows)]
        offsets, counts = [], []
        for block in blocks:
            if predictor:
                block = np.concatenate([block[:, :1], np.diff(block, axis=1)], axis=1)
            coded = encode(block.tobytes())
            offsets.append(len(out))
            counts.append(len(coded))
            out += coded + b"\0" * (len(coded) % 2)
        short, long = 3, 4
        fields = [(WIDTH, long, [columns]), (HEIGHT, long, [rows]), (BITS, short, [8] * samples), (COMPRESSION, short, [code]), (PHOTOMETRIC, short, [2 if samples == 3 else 1])]
        fields += [(SAMPLES, short, [samples]), (PLANAR, short, [1]), (PREDICTOR, short, [2 if predictor else 1])]
        if tile:
            fields += [(TILE_WIDTH, long, [tile[1]]), (TILE_HEIGHT, long, [tile[0]]), (TILE_OFFSETS, long, offsets), (TILE_BYTES, long, counts)]
        else:
            fields += [(STRIP_OFFSETS, long, offsets), (ROWS_PER_STRIP, long, [strip_rows]), (STRIP_BYTES, long, counts)]
        entries = []
        for tag, kind, values in sorted(fields):
            packed = struct.pack(f"<{len(values)}{TYPE_CODE[kind]}", *values)
            if len(packed) > 4:
                entries.append((tag, kind, len(values), struct.pack("<I", len(out))))
                out += packed + b"\0" * (len(packed) % 2)
            else:
                entries.append((tag, kind, len(values), packed.ljust(4, b"\0")))
        struct.pack_into("<I", out, link, len(out))
        out += struct.pack("<H", len(entries)) + b"".join(struct.pack("<HHI", *e[:3]) + e[3] for e in entries)
        link = len(out)
        out += b"\0\0\0\0"
    return bytes(out)


#: Bytes of a payload row: 64 pixels of three 8-bit samples.
ROW_BYTES = 192


def payload_image(data: bytes, fill: int = 32) -> np.ndarray:
    """Bytes as pixels, padded with ``fill`` to whole rows, one row at least."""
    size = max(-(-len(data) // ROW_BYTES), 1) * ROW_BYTES
    return np.frombuffer(data.ljust(size, bytes((fill,))), np.uint8).reshape(-1, ROW_BYTES // 3, 3)


def store(docs: DataFrame, content: str = "text", media: str = "media", compression: str = "deflate", predictor: bool = False) -> DataFrame:
    """Add a binary column with the content's bytes (null: empty) as a one-page TIFF file."""
    kept = [f for f in docs.schema.fields if f.name != media]
    schema = T.StructType([*kept, T.StructField(media, T.BinaryType())])
    into = arrow_schema(schema)
    source = free_name(docs, "content")

    def run(batches):
        for b in batches:
            coded = [write_tiff([payload_image(x or b"")], compression, predictor) for x in b.column(source).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(b.column(f.name).cast(into.field(f.name).type) for f in kept), pa.array(coded, pa.binary())], schema=into)

    return docs.select(*[F.col(f"`{f.name}`") for f in kept], F.col(f"`{content}`").cast("binary").alias(source)).mapInArrow(run, schema)


PAGE_FIELDS = "page int, width int, height int, samples int, bits int, compression string, layout string, pixels binary, error string"


def read_pages(files: DataFrame, media: str = "media", features=None, feature_schema: T.StructType | None = None, pixels: bool = True) -> DataFrame:
    """One row per page: the other columns, the page's fields, and what ``features`` returns.

    features: a function (file bytes, Page) -> tuple for ``feature_schema``, run where
    the page is decoded so that pixels need not travel; set ``pixels=False`` then.
    A new field whose name the table has already gets underscores behind it.
    """
    kept = [f for f in files.schema.fields if f.name != media]
    rest = files.drop(media)
    new = [T.StructField(free_name(rest, f.name), f.dataType) for f in [*struct_of(PAGE_FIELDS).fields, *(feature_schema.fields if feature_schema else [])]]
    n_fields = len(struct_of(PAGE_FIELDS).fields)
    extra = new[n_fields:]
    schema = T.StructType([*kept, *new])
    into = arrow_schema(schema)
    names = [f.name for f in new[:n_fields]]

    def run(batches):
        for b in batches:
            at, made, more = [], {n: [] for n in names}, [[] for _ in extra]
            for i, data in enumerate(b.column(media).to_pylist()):
                for p in pages(data):
                    at.append(i)
                    for n, v in zip(names, (p.index, p.width, p.height, p.samples, p.bits, p.compression, p.layout, p.pixels if pixels else None, p.error), strict=True):
                        made[n].append(v)
                    if features:
                        for column, v in zip(more, features(data, p), strict=True):
                            column.append(v)
            take = pa.array(at, pa.int64())
            columns = [b.column(f.name).take(take).cast(into.field(f.name).type) for f in kept] + [pa.array(made[n], into.field(n).type) for n in names]
            columns += [pa.array(v, into.field(f.name).type) for f, v in zip(extra, more, strict=True)]
            yield pa.RecordBatch.from_arrays(columns, schema=into)

    return files.select(*[F.col(f"`{f.name}`") for f in kept], F.col(f"`{media}`")).mapInArrow(run, schema)


DIGEST = struct_of("payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def digest(data: bytes | None, page: Page) -> tuple:
    """Of a page's decoded bytes and its file: sizes, digests, and a short content feature."""
    raw = page.pixels or b""
    a = np.frombuffer(raw, np.uint8)
    counts = np.bincount(a, minlength=256)
    share = counts[counts > 0] / max(len(a), 1)
    entropy = float(-(share * np.log2(share)).sum()) if len(share) else 0.0
    feature = f"{page.width}x{page.height}x{page.samples};mean={counts @ np.arange(256) / max(len(a), 1):.4f};entropy={entropy:.4f};distinct={len(share)}"
    return len(raw), hashlib.sha256(raw).hexdigest(), zlib.crc32(raw[-16:]), len(data or b""), hashlib.sha256(data or b"").hexdigest(), feature
