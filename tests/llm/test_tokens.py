import base64
import hashlib
import random
import zlib

import numpy as np
from roamzone import _tokenizer_assets as P
import pyarrow as pa
import pytest
import tiktoken
from tokenizers import Tokenizer

from roamzone.llm import bpe, packing, tokenfile
from roamzone.llm.common import new_folder
from roamzone.llm.units import library_encoder

ALPHABET = ["a", "b", " ", " ", "\n", "\t", "'s", "'", ".", ",", "1", "²", "é", " ", "　", "\x1c", "\x85", "é", "Σ", "\r\n", "<|endoftext|>", "<|EndOfText|>", "<|startoftext|>", "İ", "_", "word", "!!", ",.", "中"]


def odd_texts(n, seed=1):
    rng = random.Random(seed)
    return ["".join(rng.choice(ALPHABET) for _ in range(rng.randint(0, 40))) for _ in range(n)]


@pytest.mark.parametrize("file,kind", [("byte_bpe_50k.json", "spaced"), ("word_bpe_49k.json", "bare")])
def test_units_equal_the_library(file, kind):
    texts = ["", *odd_texts(3000)]
    library = Tokenizer.from_file(P.path(file))
    ids, counts = library_encoder(P.path(file), kind).ids(pa.array(texts))
    ends = np.cumsum(counts)
    for text, end, n, want in zip(texts, ends, counts, library.encode_batch(texts, add_special_tokens=False), strict=True):
        assert ids[end - n : end].tolist() == want.ids, repr(text)


def test_bpe_equals_tiktoken():
    file = P.path("byte_bpe_multi_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(file, "rb"))}
    library = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    texts = ["", "a" * 3000, "abc" * 500, " " * 300, "né" * 200, *odd_texts(1500, 2)]
    for coder in (bpe.ranks(file, P.PATTERN), bpe.ranks(file, P.PATTERN + "|$^")):  # by units, and by the pattern alone
        ids, counts = coder.encode(pa.array(texts))
        ends = np.cumsum(counts)
        for text, end, n in zip(texts, ends, counts, strict=True):
            own = ids[end - n : end].tolist()
            assert own == library.encode_ordinary(text)
            assert coder.decode(own) == text.encode()


def test_bpe_rows(odd_docs, no_docs):
    file = P.path("byte_bpe_multi_50k.tiktoken")
    rows = {r["doc_id"]: r for r in bpe.digests(odd_docs, file, P.PATTERN).collect()}
    texts = {r["doc_id"]: r["text"] or "" for r in odd_docs.collect()}
    assert all(rows[k]["decoded_sha256"] == hashlib.sha256(t.encode()).hexdigest() for k, t in texts.items())
    assert rows[2]["n_tokens"] == rows[3]["n_tokens"] == 0
    coded = bpe.decode(bpe.encode(odd_docs, file, P.PATTERN), file, P.PATTERN)
    assert all(bytes(r["content"]).decode() == texts[r["doc_id"]] for r in coded.collect())
    assert bpe.digests(no_docs, file, P.PATTERN).count() == 0


@pytest.mark.parametrize("percentile", [0.3, 0.9, 1.0])
def test_blocks_round_trip(percentile):
    rng = np.random.default_rng(4)
    for n in (0, 1, 127, 128, 129, 1000):
        for top in (1, 2, 300, 50257, 2**32 - 1):
            ids = rng.integers(0, top, n, dtype=np.uint64).astype(np.uint32)
            starts, data = tokenfile.encode_blocks(ids, percentile)
            assert (tokenfile.decode_blocks(np.frombuffer(data, np.uint8), starts, n) == ids).all()


def test_shard_reads_any_range():
    rng = np.random.default_rng(5)
    writer, whole = tokenfile.ShardWriter(), []
    for k in range(20):
        ids = rng.integers(0, 60000, rng.integers(0, 700)).astype(np.uint32)
        writer.add([k if k % 7 else None], np.array([len(ids)]), ids)
        whole.append(ids)
    shard = tokenfile.Shard(b"".join(writer.chunks()))
    flat = np.concatenate(whole)
    assert shard.doc_ids[0] is None and shard.doc_ids[1] == 1 and shard.n_ids == len(flat)
    for a, b in ((0, len(flat)), (5, 6), (100, 1000), (len(flat) - 1, len(flat))):
        assert (shard.ids(a, b) == flat[a:b]).all()


def test_token_files(spark, odd_docs, no_docs):
    file = P.path("byte_bpe_50k.json")
    folder = new_folder(spark, "token-ids")
    rows = tokenfile.read(spark, folder, tokenfile.write(odd_docs, folder, file, shards=3), with_ids=True).collect()
    library = Tokenizer.from_file(file)
    order = sorted(odd_docs.collect(), key=lambda r: (r["doc_id"] is not None, r["doc_id"] or 0, r["text"] or ""))
    start = 0
    for r, got in zip(order, sorted(rows, key=lambda r: r["start"]), strict=True):
        ids = [*library.encode(r["text"] or "", add_special_tokens=False).ids, 0]
        assert (got["doc_id"], got["start"], got["n_tokens"], got["ids"]) == (r["doc_id"], start, len(ids), ids)
        assert got["ids_crc32"] == zlib.crc32(np.array(ids, "<u4").tobytes())
        start += len(ids)
    assert tokenfile.round_trip(spark, no_docs, file).count() == 0


def test_sum_of_squares_packs_well():
    rng = np.random.default_rng(6)
    lengths = np.clip(np.exp(rng.normal(6, 1, 5000)).astype(int), 1, 4096)
    sequence, offset, used = packing.sum_of_squares(lengths)
    ends = np.zeros(used, int)
    for s, o, n in zip(sequence, offset, lengths, strict=True):
        assert ends[s] == o  # gapless, in order
        ends[s] += n
    assert ends.max() <= 4096 and used <= 1.01 * -(-lengths.sum() // 4096) + 1


def test_sum_of_squares_rule():
    # gaps of 6 twice and of 4 once: a piece of 4 closes the gap of 4 or evens out the pair, whichever lowers the sum more
    lengths = np.array([4, 4, 6, 4])
    sequence, _, used = packing.sum_of_squares(lengths, 10)
    counts = {}
    assert used == 2 and sequence.tolist()[:1] == [0]
    for s, n in zip(sequence.tolist(), lengths.tolist(), strict=True):
        counts[s] = counts.get(s, 0) + n
    assert max(counts.values()) <= 10


def test_every_placement_is_the_least_sum():
    rng = np.random.default_rng(11)
    for _ in range(20):
        capacity = int(rng.integers(5, 30))
        lengths = rng.integers(1, capacity + 1, 60)
        sequence, _, used = packing.sum_of_squares(lengths, capacity)
        gaps = {}

        def squares(g):
            counts = np.bincount([x for x in g.values() if x], minlength=1)
            return int((counts.astype(np.int64) ** 2).sum())

        for size, target in zip(lengths.tolist(), sequence.tolist(), strict=True):
            choices = [squares(gaps | {s: g - size}) for s, g in gaps.items() if g >= size] + [squares(gaps | {-1: capacity - size})]
            gaps[target] = gaps.get(target, capacity) - size
            assert gaps[target] >= 0 and squares(gaps) == min(choices)
        assert used == len(gaps)


def test_packing_of_a_whole_table(spark):
    sf, file = "/root/testdata/sf0.01", P.path("word_bpe_49k.json")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = packing.pack(packing.pieces(docs, file)).collect()
    library, want = Tokenizer.from_file(file), {}
    for r in docs.collect():
        ids = [*library.encode(r["text"] or "", add_special_tokens=False).ids, 1]
        for k in range(0, len(ids), 4096):
            want[r["doc_id"], k // 4096] = (k, len(ids[k : k + 4096]), zlib.crc32(np.array(ids[k : k + 4096], "<u4").tobytes()))
    assert {(r["doc_id"], r["piece"]): (r["start"], r["length"], r["ids_crc32"]) for r in rows} == want
    total = sum(r["length"] for r in rows)
    assert len({r["sequence_id"] for r in rows}) <= -(-total // 4096) + 2


def test_packing(odd_docs, no_docs):
    file = P.path("word_bpe_49k.json")
    rows = packing.pack(packing.pieces(odd_docs, file, capacity=1000), 1000).collect()
    by_sequence = {}
    for r in rows:
        by_sequence.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 1000
    long = sorted((r["piece"], r["start"], r["length"]) for r in rows if r["doc_id"] == 4)
    assert [p[1] for p in long] == [1000 * p[0] for p in long] and all(p[2] == 1000 for p in long[:-1])
    assert sum(1 for r in rows if r["doc_id"] == 6) == 2 and sum(1 for r in rows if r["doc_id"] == 3) == 1
    assert packing.pack(packing.pieces(no_docs, file)).count() == 0
