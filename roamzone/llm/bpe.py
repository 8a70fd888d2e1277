"""Byte-level BPE by ranks, encoding and decoding.

A pre-token's bytes are the leaves of a segment tree whose nodes hold the leftmost least rank of the
pairs that start below them. The root names the next merge; it changes the leaves of the merged pair
and of its live neighbours, each in logarithmic time. Many pre-tokens of like length are merged
side by side, one tree a row; long ones get a tree of their own of any size.

Cases: null text counts as empty (no ids); rows are encoded one by one, so repeated rows repeat their
result; an empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roamzone.llm.common import id_text, slices
from roamzone.llm.units import Ragged, UnitEncoder

NONE = np.int64(1 << 40)


class Ranks:
    """A rank file: bytes by rank, and the rank that a pair of tokens merges into."""

    def __init__(self, file: str, pattern: str):
        import regex

        with open(file, "rb") as lines:
            self.ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        self.find = regex.compile(pattern).findall
        self.tokens: list[bytes] = [b""] * (max(self.ranks.values()) + 1)
        for token, rank in self.ranks.items():
            self.tokens[rank] = token
        self.single = np.array([self.ranks[bytes([i])] for i in range(256)], np.int64)
        pairs = {}
        for token, rank in self.ranks.items():
            for cut in range(1, len(token)):
                left, right = self.ranks.get(token[:cut]), self.ranks.get(token[cut:])
                if left is not None and right is not None:
                    pairs[left << 32 | right] = rank
        keys = np.fromiter(pairs, np.int64, len(pairs))
        order = np.argsort(keys)
        self.pair_keys = np.append(keys[order], np.iinfo(np.int64).max)
        self.pair_ranks = np.append(np.fromiter(pairs.values(), np.int64, len(pairs))[order], NONE)
        from roamzone import _tokenizer_assets

        # this pattern never joins across a blank before a word, so texts may be cut there
        self.units = UnitEncoder(self.encode_units, spaced=True) if pattern == _tokenizer_assets.PATTERN else None

    def pair_rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys = left << 32 | right
        at = np.searchsorted(self.pair_keys, keys)
        return np.where(self.pair_keys[at] == keys, self.pair_ranks[at], NONE)

    def merge_rows(self, rows: list[bytes]) -> list[bytes]:
        """Ids of pre-tokens that share one tree size. A node's key is rank * size + position, so the
        least key is the leftmost least rank."""
        n, longest = len(rows), max(map(len, rows))
        size = 1 << max(1, (longest - 1).bit_length())
        lengths = np.fromiter(map(len, rows), np.int64, n)
        raw = np.zeros((n, size), np.uint8)
        raw[np.arange(size) < lengths[:, None]] = np.frombuffer(b"".join(rows), np.uint8)
        ids = self.single[raw]
        place = np.arange(size)
        after = np.where(place + 1 < lengths[:, None], place + 1, -1)
        before = np.broadcast_to(place - 1, (n, size)).copy()
        none = NONE * size
        tree = np.full((n, 2 * size), none, np.int64)
        live = place + 1 < lengths[:, None]
        r, c = np.nonzero(live)
        rank = self.pair_rank(ids[r, c], ids[r, c + 1])
        tree[r, size + c] = np.where(rank < NONE, rank * size + c, none)
        for at in range(size - 1, 0, -1):
            np.minimum(tree[:, 2 * at], tree[:, 2 * at + 1], out=tree[:, at])

        def put(r: np.ndarray, c: np.ndarray, key: np.ndarray) -> None:
            node = size + c
            tree[r, node] = key
            while node[0] > 1:
                node = node >> 1
                tree[r, node] = np.minimum(tree[r, 2 * node], tree[r, 2 * node + 1])

        def pair_key(r: np.ndarray, c: np.ndarray) -> np.ndarray:
            """Key of the pair that starts at c; none where nothing follows."""
            nxt = after[r, c]
            rank = self.pair_rank(ids[r, c], ids[r, nxt])
            return np.where((nxt >= 0) & (rank < NONE), rank * size + c, none)

        r = np.arange(n)
        while len(r := r[tree[r, 1] < none]):
            key = tree[r, 1]
            c = key % size
            gone = after[r, c]
            ids[r, c] = key // size
            nxt = after[r, gone]
            after[r, c] = nxt
            has = nxt >= 0
            before[r[has], nxt[has]] = c[has]
            after[r, gone] = -2
            put(r, gone, np.full(len(r), none))
            put(r, c, pair_key(r, c))
            prev = before[r, c]
            has = prev >= 0
            if has.any():
                put(r[has], prev[has], pair_key(r[has], prev[has]))
        keep = (after > -2) & (place < lengths[:, None])
        flat = ids[keep].astype("<u4").tobytes()
        ends = np.cumsum(keep.sum(axis=1) * 4).tolist()
        return [flat[a:b] for a, b in zip([0, *ends[:-1]], ends, strict=True)]

    def encode_parts(self, parts: list[str]) -> list[bytes]:
        """Packed ids of distinct pre-tokens."""
        out: list[bytes] = [b""] * len(parts)
        by_size: dict[int, list[tuple[int, bytes]]] = {}
        for i, part in enumerate(parts):
            raw = part.encode()
            rank = self.ranks.get(raw)
            if rank is not None:
                out[i] = rank.to_bytes(4, "little")
            elif raw:
                by_size.setdefault((len(raw) - 1).bit_length(), []).append((i, raw))
        for bits, some in by_size.items():
            step = max(1, (1 << 18) >> bits)
            for k in range(0, len(some), step):
                chunk = some[k : k + step]
                for (i, _), ids in zip(chunk, self.merge_rows([raw for _, raw in chunk]), strict=True):
                    out[i] = ids
        return out

    def encode_units(self, units: list[str]) -> list[bytes]:
        """Packed ids of distinct stretches of text, each cut into pre-tokens by the pattern."""
        cut = [[u] if u[1:].isalpha() and u[:1] == " " and u.isascii() else self.find(u) for u in units]
        parts = list(set(chain.from_iterable(cut)))
        ids = dict(zip(parts, self.encode_parts(parts), strict=True))
        return [ids[x[0]] if len(x) == 1 else b"".join([ids[p] for p in x]) for x in cut]

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids of all texts, and the number of ids of each."""
        if self.units:
            return self.units.ids(texts)
        rows = Ragged.of(self.encode_units(texts.to_pylist()))
        return rows.flat, rows.counts

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.tokens.__getitem__, ids))


_ranks: dict[tuple[str, str], Ranks] = {}


def ranks(file: str, pattern: str) -> Ranks:
    if (file, pattern) not in _ranks:
        _ranks[file, pattern] = Ranks(file, pattern)
    return _ranks[file, pattern]


def encode(docs: DataFrame, file: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids: the token ids of each text."""

    def run(batches):
        coder = ranks(file, pattern)
        for batch in slices(batches, "text", 8 << 20):
            ids, counts = coder.encode(batch.column(1))
            lengths = np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)
            flat = pa.array(ids.astype(np.int32), pa.int32())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(pa.array(lengths), flat)], ["doc_id", "ids"])

    return id_text(docs, id_col, text_col).withColumn("text", F.coalesce("text", F.lit(""))).mapInArrow(run, "doc_id long, ids array<int>")


def decode(coded: DataFrame, file: str, pattern: str) -> DataFrame:
    """doc_id, ids, content: the bytes that the ids stand for."""

    def run(batches):
        coder = ranks(file, pattern)
        for batch in batches:
            for k in range(0, batch.num_rows, 500):
                part = batch.slice(k, 500)
                content = pa.array([coder.decode(x) for x in part.column(1).to_pylist()], pa.binary())
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), content], ["doc_id", "ids", "content"])

    return coded.mapInArrow(run, "doc_id long, ids array<int>, content binary")


def digests(docs: DataFrame, file: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode, decode what was encoded, and keep only digests; both steps in one pass over Arrow batches."""

    def run(batches):
        coder = ranks(file, pattern)
        decimal = [str(i).encode() for i in range(len(coder.tokens))].__getitem__
        for batch in slices(batches, "text", 8 << 20):
            ids, counts = coder.encode(batch.column(1))
            ends = np.cumsum(counts).tolist()
            coded = [ids[b - n : b].tolist() for b, n in zip(ends, counts.tolist(), strict=True)]
            yield pa.RecordBatch.from_pydict(
                {
                    "doc_id": batch.column(0),
                    "n_tokens": pa.array(list(map(len, coded)), pa.int64()),
                    "ids_sha256": [hashlib.sha256(b",".join(map(decimal, x))).hexdigest() for x in coded],
                    "decoded_sha256": [hashlib.sha256(coder.decode(x)).hexdigest() for x in coded],
                }
            )

    return id_text(docs, id_col, text_col).withColumn("text", F.coalesce("text", F.lit(""))).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
