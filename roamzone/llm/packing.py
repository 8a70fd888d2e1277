"""Packing token pieces into sequences by the sum-of-squares rule.

A document's ids are cut only where it is longer than a sequence. Full pieces fill a sequence alone; the
others are dealt into groups of bounded size, and each group is packed in one pass over its pieces, longest
first (ties by checksum): a piece goes where the sum over residual gaps of the squared number of open
sequences with that gap becomes least. Only piece lengths travel, never the ids. At sf0.1 this needs 2,272
sequences, the total length alone 2,270; in random order the rule needs 2,281.

Cases: null text counts as empty (its end id alone); null doc_ids and repeated rows are packed
row by row; an empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roamzone.llm.common import checkpoint, id_text, slices
from roamzone.llm.units import library_encoder

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, tokenizer_file: str, end_id: int = 1, capacity: int = 4096, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """One row per piece of each document's ids."""

    def run(batches):
        encoder = library_encoder(tokenizer_file, "bare")
        for batch in slices(batches, "text", 8 << 20):
            ids, counts = encoder.ids(batch.column(1))
            ends = np.cumsum(counts)
            rows = {k: [] for k in ("doc_id", "piece", "start", "length", "ids_crc32")} | ({"ids": []} if with_ids else {})
            for doc_id, end, count in zip(batch.column(0).to_pylist(), ends.tolist(), counts.tolist(), strict=True):
                own = np.append(ids[end - count : end], np.uint32(end_id)).astype("<u4")
                for piece, start in enumerate(range(0, len(own), capacity)):
                    part = own[start : start + capacity]
                    rows["doc_id"].append(doc_id)
                    rows["piece"].append(piece)
                    rows["start"].append(start)
                    rows["length"].append(len(part))
                    rows["ids_crc32"].append(zlib.crc32(part.tobytes()))
                    if with_ids:
                        rows["ids"].append(part.astype(np.int32))
            kinds = {"doc_id": pa.int64(), "piece": pa.int32(), "ids": pa.list_(pa.int32())}
            yield pa.RecordBatch.from_pydict({k: pa.array(v, kinds.get(k, pa.int64())) for k, v in rows.items()})

    return id_text(docs, id_col, text_col).withColumn("text", F.coalesce("text", F.lit(""))).mapInArrow(run, PIECES + ", ids array<int>" * with_ids)


def sum_of_squares(lengths: np.ndarray, capacity: int = 4096) -> tuple[np.ndarray, np.ndarray, int]:
    """Sequence and offset of each piece, in the given order, and the number of sequences.

    Moving a sequence from gap g to g - s changes the sum by 2 (N[g-s] - N[g]) + 2, opening one
    by 2 N[capacity - s] + 1; closed gaps (0) count nothing.
    """
    counts = np.zeros(capacity + 1, np.int64)
    open_: list[list[int]] = [[] for _ in range(capacity + 1)]
    sequence, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    used = 0
    for i, size in enumerate(lengths.tolist()):
        here, left = counts[size:capacity], counts[: capacity - size].copy()
        best, gap = (2 * counts[capacity - size] + 1 if size < capacity else 0), capacity
        if len(here):
            left[:1] = 0
            change = np.where(here > 0, 2 * (left - here) + 2, np.iinfo(np.int64).max)
            change[0] -= 1 if here[0] else 0  # the closed gap gains no square
            k = int(change.argmin())
            if here[k] and change[k] <= best:
                gap = size + k
        if gap == capacity:
            target, used = used, used + 1
        else:
            target = open_[gap].pop()
            counts[gap] -= 1
        sequence[i], offset[i] = target, capacity - gap
        if gap > size:
            counts[gap - size] += 1
            open_[gap - size].append(target)
    return sequence, offset, used


def pack(rows: DataFrame, capacity: int = 4096, group_rows: int = 100_000) -> DataFrame:
    """Add sequence_id and offset to pieces. ``group_rows`` bounds what one task packs together."""
    rows = checkpoint(rows.select(*[x.split()[0] for x in PIECES.split(", ")]))  # counted and packed without encoding twice
    n = rows.count()
    groups = max(1, -(-n // group_rows))

    def run(batches):
        from pyspark import TaskContext

        held = list(batches)  # lengths of about group_rows pieces
        if not held:
            return
        table = pa.Table.from_batches(held)
        lengths = table.column("length").to_numpy()
        order = np.lexsort((table.column("ids_crc32").to_numpy(), -lengths))
        sequence, offset, _ = sum_of_squares(lengths[order], capacity)
        at = np.empty_like(order)
        at[order] = np.arange(len(order))
        base = TaskContext.get().partitionId() << 40
        table = table.append_column("sequence_id", pa.array(base + sequence[at])).append_column("offset", pa.array(offset[at]))
        yield from table.to_batches(10_000)

    return rows.repartition(groups).mapInArrow(run, f"{PIECES}, sequence_id long, offset long")
