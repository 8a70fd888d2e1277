"""Token ids in patched frame-of-reference files.

A shard file holds whole documents in ascending doc_id order: a fixed header, the documents' ids and
lengths, the byte starts of all blocks, then the blocks. A block subtracts its least id and packs the
differences at the width that a given share of them fits; wider ones keep their full difference in an
exception list. Shards are written under a private name and moved into place, so a repeated task
replaces its own file.

Cases: null text counts as empty (one end id); a null doc_id sorts first and is read back as null; rows that
share a doc_id keep their own entries, ordered by text; an empty table gives no shard and no row; other
columns are ignored.
"""

from __future__ import annotations

import struct
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roamzone.llm.common import id_text, new_folder, shuffle_partitions, slices
from roamzone.llm.units import library_encoder

MAGIC = b"PFORIDS1"
HEADER = struct.Struct("<8sQQIIQ")  # magic, documents, ids, ids in a block, blocks, bytes of blocks
BLOCK = 128
#: Text of a shard, about; a whole document may go beyond it.
SHARD_BYTES = 128 << 20
#: Bytes of text that a byte of a stored table may hold; the number of shards is estimated by it.
PACKED = 3


def bit_lengths(values: np.ndarray) -> np.ndarray:
    return np.where(values > 0, np.frexp(values.astype(np.float64))[1], 0).astype(np.int64)


def encode_blocks(ids: np.ndarray, percentile: float = 0.9, block: int = BLOCK) -> tuple[np.ndarray, bytes]:
    """Block starts (bytes) and the blocks: least id u32, width u8, exceptions u16, packed bits,
    exception places u16, exception values u32. The last block is filled up with its first id."""
    n = -(-len(ids) // block)
    if not n:
        return np.zeros(0, np.uint64), b""
    full = np.concatenate([ids, np.repeat(ids[(n - 1) * block], n * block - len(ids))]).astype(np.uint32).reshape(n, block)
    least = full.min(axis=1)
    rest = full - least[:, None]
    kind = np.dtype(np.uint16 if rest.max() < 1 << 16 else np.uint32)
    rest = rest.astype(kind)
    bits_in = kind.itemsize * 8
    at = min(block - 1, int(np.ceil(percentile * block)) - 1)
    width = bit_lengths(np.partition(rest, at, axis=1)[:, at])
    over = rest >= (np.uint64(1) << width.astype(np.uint64))[:, None]
    n_over = over.sum(axis=1)
    sizes = 7 + (width * block + 7) // 8 + n_over * 6
    starts = (np.cumsum(sizes) - sizes).astype(np.int64)
    out = np.zeros(int(sizes.sum()), np.uint8)
    heads = np.zeros((n, 7), np.uint8)
    heads[:, :4] = least.astype("<u4").view(np.uint8).reshape(n, 4)
    heads[:, 4] = width
    heads[:, 5:7] = n_over.astype("<u2").view(np.uint8).reshape(n, 2)
    out[starts[:, None] + np.arange(7)] = heads
    for w in np.unique(width):
        at = np.flatnonzero(width == w)
        if w:
            bits = np.unpackbits(rest[at].astype(kind.newbyteorder(">")).view(np.uint8).reshape(len(at), block, kind.itemsize), axis=2)[:, :, bits_in - w :]
            packed = np.packbits(bits.reshape(len(at), block * w), axis=1)
            out[starts[at][:, None] + 7 + np.arange(packed.shape[1])] = packed
    rows, places = np.nonzero(over)
    if len(rows):
        first = np.cumsum(n_over) - n_over
        rank = np.arange(len(rows)) - first[rows]
        base = starts[rows] + 7 + (width[rows] * block + 7) // 8
        out[(base + rank * 2)[:, None] + np.arange(2)] = places.astype("<u2").view(np.uint8).reshape(-1, 2)
        out[(base + n_over[rows] * 2 + rank * 4)[:, None] + np.arange(4)] = rest[rows, places].astype("<u4").view(np.uint8).reshape(-1, 4)
    return starts.astype(np.uint64), out.tobytes()


def decode_blocks(data: np.ndarray, starts: np.ndarray, n_ids: int, block: int = BLOCK) -> np.ndarray:
    n = len(starts)
    if not n:
        return np.zeros(0, np.uint32)
    starts = starts.astype(np.int64)
    heads = data[starts[:, None] + np.arange(7)]
    least = np.ascontiguousarray(heads[:, :4]).view("<u4").ravel()
    width = heads[:, 4].astype(np.int64)
    n_over = np.ascontiguousarray(heads[:, 5:7]).view("<u2").ravel().astype(np.int64)
    rest = np.zeros((n, block), np.uint32)
    for w in np.unique(width):
        if not w:
            continue
        at = np.flatnonzero(width == w)
        size = (w * block + 7) // 8
        if w <= 16:  # any value lies within three bytes
            rows = np.zeros((len(at), size + 2), np.uint8)
            rows[:, :size] = data[starts[at][:, None] + 7 + np.arange(size)]
            place = np.arange(block) * w
            byte, shift = place >> 3, (24 - (place & 7) - w).astype(np.uint32)
            value = rows[:, byte].astype(np.uint32)
            for k in (1, 2):
                value <<= np.uint32(8)
                value |= rows[:, byte + k]
            value >>= shift
            value &= np.uint32((1 << w) - 1)
            rest[at] = value
        else:
            bits = np.unpackbits(data[starts[at][:, None] + 7 + np.arange(size)], axis=1)[:, : block * w].reshape(len(at), block, w)
            padded = np.zeros((len(at), block, 32), np.uint8)
            padded[:, :, 32 - w :] = bits
            rest[at] = np.packbits(padded, axis=2).view(">u4").reshape(len(at), block)
    if n_over.any():
        rows = np.repeat(np.arange(n), n_over)
        rank = np.arange(len(rows)) - np.repeat(np.cumsum(n_over) - n_over, n_over)
        base = starts[rows] + 7 + (width[rows] * block + 7) // 8
        places = data[(base + rank * 2)[:, None] + np.arange(2)].view("<u2").ravel()
        rest[rows, places] = data[(base + n_over[rows] * 2 + rank * 4)[:, None] + np.arange(4)].view("<u4").ravel()
    return (rest + least[:, None]).ravel()[:n_ids]


class ShardWriter:
    """Collects documents; blocks are packed as soon as enough ids are there, so only packed bytes are held."""

    def __init__(self, percentile: float = 0.9):
        self.percentile = percentile
        self.doc_ids: list[int | None] = []
        self.lengths: list[np.ndarray] = []
        self.starts: list[np.ndarray] = []
        self.blocks: list[bytes] = []
        self.tail = np.zeros(0, np.uint32)
        self.size = self.n_ids = 0

    def add(self, doc_ids: list[int | None], lengths: np.ndarray, ids: np.ndarray, last: bool = False) -> None:
        self.doc_ids += doc_ids
        self.lengths.append(np.asarray(lengths, "<u4"))
        self.n_ids += len(ids)
        ids = np.concatenate([self.tail, ids])
        whole = len(ids) if last else len(ids) // BLOCK * BLOCK
        starts, blocks = encode_blocks(ids[:whole], self.percentile)
        self.starts.append(starts + np.uint64(self.size))
        self.blocks.append(blocks)
        self.size += len(blocks)
        self.tail = ids[whole:]

    def chunks(self):
        self.add([], np.zeros(0, "<u4"), np.zeros(0, np.uint32), last=True)
        starts = np.concatenate(self.starts)
        yield HEADER.pack(MAGIC, len(self.doc_ids), self.n_ids, BLOCK, len(starts), self.size)
        yield np.array([x is None for x in self.doc_ids], np.uint8).tobytes()
        yield np.array([x or 0 for x in self.doc_ids], "<i8").tobytes()
        yield np.concatenate(self.lengths).astype("<u4").tobytes()
        yield starts.astype("<u8").tobytes()
        yield from self.blocks


class Shard:
    """A shard in memory; ``ids(a, b)`` decodes only the blocks that hold ids a to b-1."""

    def __init__(self, content: bytes):
        magic, docs, self.n_ids, self.block, n_blocks, _ = HEADER.unpack_from(content)
        if magic != MAGIC:
            raise ValueError("not a token-id shard")
        at = HEADER.size
        missing = np.frombuffer(content, np.uint8, docs, at)
        at += docs
        ids = np.frombuffer(content, "<i8", docs, at)
        self.doc_ids = [None if m else i for m, i in zip(missing.tolist(), ids.tolist(), strict=True)]
        at += 8 * docs
        self.lengths = np.frombuffer(content, "<u4", docs, at).astype(np.int64)
        at += 4 * docs
        self.starts = np.frombuffer(content, "<u8", n_blocks, at)
        self.data = np.frombuffer(content, np.uint8, offset=at + 8 * n_blocks)

    def ids(self, begin: int, end: int) -> np.ndarray:
        first, last = begin // self.block, -(-end // self.block)
        found = decode_blocks(self.data, self.starts[first:last], (last - first) * self.block, self.block)
        return found[begin - first * self.block : end - first * self.block]


def open_folder(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri or uri.startswith("/") else uri.replace("file:", "file://", 1))


def write(docs: DataFrame, folder: str, tokenizer_file: str, end_id: int = 0, shards: int | None = None, percentile: float = 0.9, id_col: str = "doc_id", text_col: str = "text") -> dict[int, tuple[int, int]]:
    """Encode and write all documents; returns documents and ids by shard (one entry a file).

    Without ``shards`` their number follows the size of the table, so that no shard outgrows its writer or reader.
    """
    spark = docs.sparkSession
    rows = id_text(docs, id_col, text_col).withColumn("text", F.coalesce("text", F.lit("")))
    if shards is None:
        held = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) * PACKED
        if held >= 1 << 60:  # the plan doesn't know
            held = rows.agg(F.coalesce(F.sum(F.octet_length("text").cast("long")), F.lit(0))).first()[0]
        shards = max(shuffle_partitions(spark), -(-held // SHARD_BYTES))
    rows = rows.repartitionByRange(shards, "doc_id").sortWithinPartitions("doc_id", "text")

    def run(batches):
        from pyspark import TaskContext

        writer = ShardWriter(percentile)
        encoder = library_encoder(tokenizer_file, "spaced")
        for batch in slices(batches, "text", 12 << 20):
            ids, counts = encoder.ids(batch.column(1))
            ends = np.cumsum(counts + 1)
            full = np.full(int(ends[-1]), end_id, "<u4")
            keep = np.ones(len(full), bool)
            keep[ends - 1] = False
            full[keep] = ids
            writer.add(batch.column(0).to_pylist(), counts + 1, full)
        if writer.doc_ids:
            part = TaskContext.get().partitionId()
            files, path = open_folder(folder)
            files.create_dir(path, recursive=True)
            private = f"{path}/_writing-{uuid.uuid4().hex}"
            n_docs, n_ids = len(writer.doc_ids), writer.n_ids
            with files.open_output_stream(private) as out:
                for chunk in writer.chunks():
                    out.write(chunk)
            files.move(private, f"{path}/part-{part:06d}.pfor")
            yield pa.RecordBatch.from_pydict({"shard": [part], "docs": [n_docs], "ids": [n_ids]})

    made = rows.mapInArrow(run, "shard long, docs long, ids long").collect()  # one row a file
    return {r["shard"]: (r["docs"], r["ids"]) for r in made}


def read(spark: SparkSession, folder: str, shards: dict[int, tuple[int, int]], with_ids: bool = False) -> DataFrame:
    """Documents of the shards: doc_id, start (ids of all documents before it), n_tokens, ids_crc32, and the ids on demand."""
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids
    if not shards:
        return spark.createDataFrame([], schema)
    before, total = {}, 0
    for shard in sorted(shards):
        before[shard] = total
        total += shards[shard][1]

    def run(batches):
        for batch in batches:
            for path, content in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                shard = Shard(content.as_buffer())
                base = before[int(path.rsplit("-", 1)[1].split(".")[0])]
                ends = np.cumsum(shard.lengths)
                for a in range(0, len(ends), 2000):
                    some = ends[a : a + 2000]
                    begin = int(some[0] - shard.lengths[a])
                    raw = shard.ids(begin, int(some[-1])).astype("<u4")
                    starts = (some - shard.lengths[a : a + 2000] - begin).tolist()
                    stops = (some - begin).tolist()
                    out = {
                        "doc_id": pa.array(shard.doc_ids[a : a + 2000], pa.int64()),
                        "start": pa.array([base + begin + x for x in starts], pa.int64()),
                        "n_tokens": pa.array([y - x for x, y in zip(starts, stops, strict=True)], pa.int64()),
                        "ids_crc32": pa.array([zlib.crc32(raw[x:y].tobytes()) for x, y in zip(starts, stops, strict=True)], pa.int64()),
                    }
                    if with_ids:
                        out["ids"] = pa.array([raw[x:y].astype(np.int32) for x, y in zip(starts, stops, strict=True)], pa.list_(pa.int32()))
                    yield pa.RecordBatch.from_pydict(out)

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*.pfor").load(folder)
    return files.select("path", "content").mapInArrow(run, schema)


def round_trip(spark: SparkSession, docs: DataFrame, tokenizer_file: str, **options) -> DataFrame:
    folder = new_folder(spark, "token-ids")
    return read(spark, folder, write(docs, folder, tokenizer_file, **options))
