"""TIFF media columns.

``decode`` walks a file's image directories and gives one page for each: strips or tiles, PackBits, LZW,
deflate or no compression, the horizontal predictor, 8- or 16-bit samples, chunky or planar, either
byte order. ``encode`` stores bytes as 8-bit samples, several pages for long payloads.

Cases: null media gives one row with page null and an error; a damaged file gives the pages before
the damage and one row with an error, whose sizes are checked against the file before anything is allocated; null text counts as empty, whose payload is one row of blanks;
repeated rows repeat their result; an empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roamzone.llm.common import id_text, slices

# Fixed values of the format: compression numbers, tags, field types (letter and size by number).
RAW, LZW, DEFLATE, OLD_DEFLATE, PACKBITS = 1, 5, 8, 32946, 32773
WIDTH, HEIGHT, BITS, COMPRESSION, PHOTOMETRIC, STRIP_AT, SAMPLES, ROWS_PER_STRIP, STRIP_BYTES, PLANAR, PREDICTOR, TILE_WIDTH, TILE_HEIGHT, TILE_AT, TILE_BYTES = 256, 257, 258, 259, 262, 273, 277, 278, 279, 284, 317, 322, 323, 324, 325
FIELD = {1: "B", 2: "c", 3: "H", 4: "I", 5: "II", 6: "b", 7: "B", 8: "h", 9: "i", 10: "ii", 11: "f", 12: "d"}
CLEAR, END = 256, 257
NAMES = {RAW: "raw", LZW: "lzw", DEFLATE: "deflate", OLD_DEFLATE: "deflate", PACKBITS: "packbits"}
#: No codec here makes more bytes of one: 12-bit codes for strings of up to 3,838 bytes.
MOST_EXPANSION = 2600
RUN = re.compile(rb"(.)\1{2,127}", re.DOTALL)


def pack_bits(row: bytes) -> bytes:
    out, at = bytearray(), 0

    def literal(begin: int, end: int) -> None:
        for k in range(begin, end, 128):
            part = row[k : min(k + 128, end)]
            out.append(len(part) - 1)
            out.extend(part)

    for run in RUN.finditer(row):
        literal(at, run.start())
        at = run.end()
        out.append(257 - (at - run.start()))
        out.extend(run[1])
    literal(at, len(row))
    return bytes(out)


def unpack_bits(data: bytes, size: int) -> bytes:
    out, at = bytearray(), 0
    while len(out) < size and at < len(data):
        n = data[at]
        if n < 128:
            out += data[at + 1 : at + 2 + n]
            at += n + 2
        elif n > 128:
            out += data[at + 1 : at + 2] * (257 - n)
            at += 2
        else:
            at += 1
    return bytes(out)


def lzw(data: bytes) -> bytes:
    codes, widths = [CLEAR], [9]
    table: dict[int, int] = {}
    free, width, prefix = 258, 9, -1
    for byte in data:
        if prefix < 0:
            prefix = byte
            continue
        key = prefix << 8 | byte
        code = table.get(key)
        if code is not None:
            prefix = code
            continue
        codes.append(prefix)
        widths.append(width)
        table[key] = free
        free += 1
        if free == 4094:
            codes.append(CLEAR)
            widths.append(12)
            table.clear()
            free, width = 258, 9
        elif free + 1 > 1 << width:
            width += 1
        prefix = byte
    if prefix >= 0:
        codes.append(prefix)
        widths.append(width)
        free += 1
        if free + 1 > 1 << width and width < 12:
            width += 1
    codes.append(END)
    widths.append(width)
    bits = np.unpackbits(np.array(codes, ">u2").view(np.uint8).reshape(-1, 2), axis=1)
    return np.packbits(bits[np.arange(16) >= 16 - np.array(widths)[:, None]]).tobytes()


def unlzw(data: bytes, size: int) -> bytes:
    first = [bytes([i]) for i in range(256)] + [b"", b""]
    table, out, held, n_held, width, last = first.copy(), [], 0, 0, 9, b""
    made = 0
    for byte in data:
        held = held << 8 | byte
        n_held += 8
        if n_held < width:
            continue
        n_held -= width
        code = held >> n_held
        held &= (1 << n_held) - 1
        if code == CLEAR:
            table, width, last = first.copy(), 9, b""
            continue
        if code == END:
            break
        if not last:
            last = table[code]
        else:
            entry = table[code] if code < len(table) else last + last[:1]
            table.append(last + entry[:1])
            last = entry
            if len(table) + 1 >= 1 << width and width < 12:
                width += 1
        out.append(last)
        made += len(last)
        if made >= size:
            break
    return b"".join(out)


def squeeze(data: bytes, compression: int, row_bytes: int) -> bytes:
    if compression == LZW:
        return lzw(data)
    if compression == PACKBITS:
        return b"".join(pack_bits(data[k : k + row_bytes]) for k in range(0, len(data), row_bytes))
    return zlib.compress(data, 1) if compression == DEFLATE else data


def expand(data: bytes, compression: int, size: int) -> bytes:
    if compression == LZW:
        return unlzw(data, size)
    if compression == PACKBITS:
        return unpack_bits(data, size)
    if compression in (DEFLATE, OLD_DEFLATE):
        return zlib.decompressobj().decompress(data, size)
    if compression == RAW:
        return data
    raise ValueError(f"compression {compression} is not supported")


def encode(samples: np.ndarray, compression: int = DEFLATE, tile: tuple[int, int] | None = None, strip_rows: int = 64, page_rows: int = 1024, predictor: int = 1) -> bytes:
    """A little-endian file of 8-bit grey rows; ``tile`` is (height, width), multiples of 16."""
    out = bytearray(b"II*\0\0\0\0\0")
    link = 4
    width = samples.shape[1]
    for top in range(0, len(samples), page_rows):
        page = samples[top : top + page_rows]
        if tile:
            high, wide = tile
            chunks = [(page[r : r + high, c : c + wide], high, wide) for r in range(0, len(page), high) for c in range(0, width, wide)]
        else:
            chunks = [(page[r : r + strip_rows], len(page[r : r + strip_rows]), width) for r in range(0, len(page), strip_rows)]
        places, sizes = [], []
        for part, high, wide in chunks:
            if part.shape != (high, wide):
                part = np.pad(part, ((0, high - part.shape[0]), (0, wide - part.shape[1])))
            if predictor == 2:
                part = np.diff(part, axis=1, prepend=np.uint8(0))
            data = squeeze(part.tobytes(), compression, wide)
            places.append(len(out))
            sizes.append(len(data))
            out += data
        fields = [(WIDTH, 4, [width]), (HEIGHT, 4, [len(page)]), (BITS, 3, [8]), (COMPRESSION, 3, [compression]), (PHOTOMETRIC, 3, [1]), (SAMPLES, 3, [1]), (PREDICTOR, 3, [predictor])]
        fields += [(TILE_WIDTH, 4, [tile[1]]), (TILE_HEIGHT, 4, [tile[0]]), (TILE_AT, 4, places), (TILE_BYTES, 4, sizes)] if tile else [(STRIP_AT, 4, places), (ROWS_PER_STRIP, 4, [strip_rows]), (STRIP_BYTES, 4, sizes)]
        entries = b""
        for tag, kind, values in sorted(fields):
            raw = struct.pack(f"<{len(values)}{FIELD[kind]}", *values)
            if len(raw) > 4:
                at = len(out)
                out += raw
                raw = struct.pack("<I", at)
            entries += struct.pack("<HHI", tag, kind, len(values)) + raw.ljust(4, b"\0")
        out += b"\0" * (len(out) % 2)
        struct.pack_into("<I", out, link, len(out))
        out += struct.pack("<H", len(fields)) + entries
        link = len(out)
        out += b"\0\0\0\0"
    return bytes(out)


@dataclass
class Page:
    width: int
    height: int
    channels: int
    bits: int
    compression: str
    tiled: bool
    samples: np.ndarray  # height x width x channels


def directories(data: bytes) -> Iterator[tuple[str, dict[int, tuple]]]:
    """Byte order and fields of each image directory in chain order; a chain that turns back ends."""
    order = {b"II": "<", b"MM": ">"}.get(data[:2])
    if not order or struct.unpack_from(order + "H", data, 2)[0] != 42:
        raise ValueError("not a TIFF file")
    at, met = struct.unpack_from(order + "I", data, 4)[0], set()
    while at and at not in met:
        met.add(at)
        fields = {}
        n = struct.unpack_from(order + "H", data, at)[0]
        for k in range(n):
            tag, kind, count = struct.unpack_from(order + "HHI", data, at + 2 + 12 * k)
            if kind not in FIELD:
                continue
            form = f"{order}{count}{FIELD[kind]}" if len(FIELD[kind]) == 1 else f"{order}{count * 2}{FIELD[kind][0]}"
            size = struct.calcsize(form)
            place = at + 10 + 12 * k if size <= 4 else struct.unpack_from(order + "I", data, at + 10 + 12 * k)[0]
            fields[tag] = struct.unpack_from(form, data, place)
        yield order, fields
        at = struct.unpack_from(order + "I", data, at + 2 + 12 * n)[0]


def decode(data: bytes) -> Iterator[Page]:
    for order, f in directories(data):
        width, height = f[WIDTH][0], f[HEIGHT][0]
        channels, bits = f.get(SAMPLES, (1,))[0], f.get(BITS, (1,))[0]
        compression, predictor = f.get(COMPRESSION, (RAW,))[0], f.get(PREDICTOR, (1,))[0]
        planar = f.get(PLANAR, (1,))[0] == 2 and channels > 1
        if bits not in (8, 16) or predictor not in (1, 2):
            raise ValueError(f"{bits} bits with predictor {predictor} are not supported")
        kind = np.dtype(np.uint8 if bits == 8 else order + "u2")
        tiled = TILE_AT in f
        if tiled:
            wide, high, places, sizes = f[TILE_WIDTH][0], f[TILE_HEIGHT][0], f[TILE_AT], f[TILE_BYTES]
        else:
            wide, high, places, sizes = width, min(f.get(ROWS_PER_STRIP, (height,))[0], height), f[STRIP_AT], f[STRIP_BYTES]
        if min(width, height, channels, wide, high) < 1:
            raise ValueError("a side of the image or of its parts is zero")
        across, down = -(-width // wide), -(-height // high)
        depth = 1 if planar else channels
        if len(places) != across * down * (channels if planar else 1):
            raise ValueError(f"{len(places)} parts do not make up the image")
        held = sum(max(0, min(size, len(data) - place)) for place, size in zip(places, sizes, strict=True))
        if width * height * channels * kind.itemsize > held * MOST_EXPANSION:
            raise ValueError(f"{held} bytes cannot hold {width} x {height} samples")
        out = np.zeros((height, width, channels), kind.newbyteorder("="))
        for k, (place, size) in enumerate(zip(places, sizes, strict=True)):
            plane, cell = divmod(k, across * down)
            top, left = cell // across * high, cell % across * wide
            rows = high if tiled else min(high, height - top)
            part = np.frombuffer(expand(data[place : place + size], compression, rows * wide * depth * kind.itemsize), kind, rows * wide * depth).reshape(rows, wide, depth)
            if predictor == 2:
                part = np.cumsum(part, axis=1, dtype=kind.newbyteorder("="))
            part = part[: height - top, : width - left]
            out[top : top + part.shape[0], left : left + part.shape[1], plane : plane + 1 if planar else channels] = part
        yield Page(width, height, channels, bits, NAMES[compression], tiled, out)


def payload(text: bytes, unit: int = 192) -> bytes:
    """The bytes with blanks up to a positive multiple of the unit."""
    return text.ljust(max(unit, -(-len(text) // unit) * unit), b" ")


def store(content: bytes, width: int = 192) -> bytes:
    """A payload as a file; its checksum picks codec (a third of the payloads each) and layout, so equal payloads
    give equal files."""
    layout, pick = divmod(zlib.crc32(content), 3)
    codec = (LZW, PACKBITS, DEFLATE)[pick]
    samples = np.frombuffer(content, np.uint8).reshape(-1, width)
    return encode(samples, codec, tile=(64, 96) if layout % 2 else None, page_rows=256, predictor=1 if codec == PACKBITS else 2)


def feature(pages: list[Page]) -> str:
    """Shape, codec, mean and a 64-bit hash of brightness differences over a grid over all pages, stacked."""
    whole = np.concatenate([p.samples[:, :, 0] for p in pages])
    high, wide = whole.shape
    rows = np.arange(min(8, high)) * high // min(8, high)
    columns = np.arange(min(9, wide)) * wide // min(9, wide)
    sums = np.add.reduceat(np.add.reduceat(whole, rows, axis=0, dtype=np.int64), columns, axis=1)
    means = sums / np.diff(columns, append=wide)
    bits = np.packbits((means[:, 1:] > means[:, :-1]).ravel()).tobytes().hex()
    kinds = f"{pages[0].compression}-{'tiles' if pages[0].tiled else 'strips'}"
    return f"{len(pages)}x{pages[0].width}x{sum(p.height for p in pages)}:{kinds}:{sums.sum() / whole.size:.3f}:{bits}"


def stored(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, media: each whole text as a TIFF file."""

    def run(batches):
        for batch in slices(batches, "text"):
            raw = [x.encode() for x in batch.column(1).to_pylist()]
            media = pa.array([store(payload(x)) for x in raw], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(list(map(len, raw)), pa.int64()), media], ["doc_id", "n_bytes", "media"])

    return id_text(docs, id_col, text_col).withColumn("text", F.coalesce("text", F.lit(""))).mapInArrow(run, "doc_id long, n_bytes long, media binary")


PAGE = "key long, page int, width int, height int, channels int, bits int, compression string, tiled boolean, samples binary, error string"
FACTS = "n_bytes long, media_bytes long, media_sha256 string"
TYPES = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "boolean": pa.bool_(), "binary": pa.binary()}


def arrow_schema(ddl: str) -> pa.Schema:
    return pa.schema([(name, TYPES[kind]) for name, kind in map(str.split, ddl.split(", "))])


def page_rows(media: DataFrame, id_col: str = "doc_id", media_col: str = "media", facts: bool = False) -> DataFrame:
    """One row per page: key, page, width, height, channels, bits, compression, tiled, samples, error.

    The pages of a file follow each other. With ``facts`` rows have n_bytes of the media table and the file's size and digest as well.
    """
    kinds = arrow_schema(PAGE + f", {FACTS}" * facts)

    def rows(key: int | None, content: bytes | None) -> Iterator[tuple]:
        k = 0
        try:
            if content is None:
                raise ValueError("no media")
            for page in decode(content):
                yield key, k, page.width, page.height, page.channels, page.bits, page.compression, page.tiled, page.samples.tobytes(), None
                k += 1
            if not k:
                raise ValueError("no page")
        except (ValueError, KeyError, IndexError, TypeError, ArithmeticError, MemoryError, struct.error, zlib.error) as problem:
            yield key, None if content is None else k, None, None, None, None, None, None, None, f"{type(problem).__name__}: {problem}"

    def batch_of(found: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip(zip(*found, strict=True), kinds, strict=True)], schema=kinds)

    def run(batches):
        for batch in slices(batches, "media"):
            found, held = [], 0
            for key, content, *n in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                more = (n[0], len(content or b""), hashlib.sha256(content or b"").hexdigest()) if facts else ()
                for row in rows(key, content):
                    found.append(row + more)
                    held += len(row[8] or b"")
                    if held > 8 << 20:
                        yield batch_of(found)
                        found, held = [], 0
            if found:
                yield batch_of(found)

    columns = [F.col(id_col).cast("long").alias("key"), F.col(media_col).alias("media"), *([F.col("n_bytes")] if facts else [])]
    return media.select(*columns).mapInArrow(run, PAGE + f", {FACTS}" * facts)


def read_back(media: DataFrame) -> DataFrame:
    """Digests of what the stored files hold, from their page rows: payload, its last 16 bytes, the file and its
    feature. A stored file that cannot be read is an error."""
    schema = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
    kinds = arrow_schema(schema)

    def summary(rows: list[dict]) -> tuple:
        pages = [Page(r["width"], r["height"], r["channels"], r["bits"], r["compression"], r["tiled"], np.frombuffer(r["samples"], np.uint8).reshape(r["height"], r["width"], r["channels"])) for r in rows]
        data, r = b"".join(x["samples"] for x in rows), rows[0]
        return r["key"], r["n_bytes"], len(data), hashlib.sha256(data).hexdigest(), zlib.crc32(data[-16:]), r["media_bytes"], r["media_sha256"], feature(pages)

    def run(batches):
        held: list[dict] = []
        for batch in slices(batches, "samples"):
            out = []
            for row in batch.to_pylist():
                if row["error"]:
                    raise ValueError(f"document {row['key']}: {row['error']}")
                if held and row["page"] == 0:
                    out.append(summary(held))
                    held = []
                held.append(row)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], schema=kinds)
        if held:
            yield pa.RecordBatch.from_arrays([pa.array([c], t.type) for c, t in zip(summary(held), kinds, strict=True)], schema=kinds)

    return page_rows(media, facts=True).mapInArrow(run, schema)
