import hashlib
import struct
import zlib

import duckdb
import numpy as np
import pytest

from roamzone.llm import chat, tiff
from roamzone.llm.common import table


@pytest.mark.parametrize("codec", [tiff.RAW, tiff.LZW, tiff.DEFLATE, tiff.PACKBITS])
@pytest.mark.parametrize("tile", [None, (16, 16), (64, 96)])
@pytest.mark.parametrize("predictor", [1, 2])
def test_tiff_round_trip(codec, tile, predictor):
    rng = np.random.default_rng(codec)
    for n, top in ((1, 1), (64, 256), (300, 3), (1500, 256)):
        samples = rng.integers(0, top, (n, 192)).astype(np.uint8)
        pages = list(tiff.decode(tiff.encode(samples, codec, tile, page_rows=400, predictor=predictor)))
        assert len(pages) == -(-n // 400)
        assert (np.concatenate([p.samples for p in pages])[:, :, 0] == samples).all()


def test_big_endian_planar_sixteen_bits():
    a = (np.arange(24).reshape(2, 4, 3) * 1000).astype(">u2")  # 3 channels in planes
    planes = [np.ascontiguousarray(a[:, :, k]).tobytes() for k in range(3)]
    data, at = b"".join(planes), [8 + sum(map(len, planes[:k])) for k in range(3)]
    extra = 8 + len(data)
    values = struct.pack(">3H", 16, 16, 16) + b"\0\0" + struct.pack(">3I", *at) + struct.pack(">3I", *map(len, planes))
    fields = [(256, 4, 1, struct.pack(">I", 4)), (257, 4, 1, struct.pack(">I", 2)), (258, 3, 3, struct.pack(">I", extra)), (259, 3, 1, struct.pack(">HH", 1, 0)), (273, 4, 3, struct.pack(">I", extra + 8)), (277, 3, 1, struct.pack(">HH", 3, 0)), (278, 4, 1, struct.pack(">I", 2)), (279, 4, 3, struct.pack(">I", extra + 20)), (284, 3, 1, struct.pack(">HH", 2, 0))]
    ifd = struct.pack(">H", len(fields)) + b"".join(struct.pack(">HHI", t, k, n) + v for t, k, n, v in fields) + b"\0\0\0\0"
    file = b"MM\0*" + struct.pack(">I", extra + len(values)) + data + values + ifd
    page = next(tiff.decode(file))
    assert (page.samples == a).all() and page.bits == 16


def test_pages_and_damage(spark):
    whole = tiff.encode(np.arange(192 * 10, dtype=np.uint8).reshape(10, 192), tiff.LZW, page_rows=4)
    rows = [(1, whole), (2, whole[:40]), (3, None), (4, b"no image")]
    got = tiff.page_rows(spark.createDataFrame(rows, "doc_id long, media binary")).collect()
    assert [(r["page"], r["height"], r["compression"]) for r in got if r["key"] == 1] == [(0, 4, "lzw"), (1, 4, "lzw"), (2, 2, "lzw")]
    assert {r["key"] for r in got if r["error"]} == {2, 3, 4}


def bare_file(**changed):
    """A file of 4 x 2 grey samples, written by hand, with some of its fields replaced."""
    fields = {256: (4, 4), 257: (4, 2), 258: (3, 8), 259: (3, 1), 273: (4, 8), 277: (3, 1), 278: (4, 2), 279: (4, 8)} | {int(k[1:]): v for k, v in changed.items()}
    entries = b"".join(struct.pack("<HHI", tag, kind, 1) + struct.pack("<H" if kind == 3 else "<I", value).ljust(4, b"\0") for tag, (kind, value) in sorted(fields.items()))
    return b"II*\0" + struct.pack("<I", 16) + bytes(range(8)) + struct.pack("<H", len(fields)) + entries + b"\0\0\0\0"


def test_foreign_and_impossible_files(spark):
    files = {
        1: bare_file(),
        2: bare_file(t278=(4, 0)),  # no row in a strip
        3: bare_file(t257=(4, 2**31), t278=(4, 2**31)),
        4: bare_file(t256=(4, 0)),
        5: bare_file(t257=(4, 2**31)),  # strips are missing
        7: bare_file(t259=(3, 8)),  # nor deflate
        8: bare_file(t273=(4, 2**31)),
        9: b"II*\0" + struct.pack("<I", 0),
        10: bare_file(t259=(3, 32773)),
    }
    got = tiff.page_rows(spark.createDataFrame(list(files.items()), "doc_id long, media binary")).collect()
    assert {r["key"] for r in got if r["error"]} == set(range(2, 11)) - {6}
    assert [bytes(r["samples"]) for r in got if r["key"] == 1] == [bytes(range(8))]
    none = spark.createDataFrame([], "doc_id long, media binary")
    assert tiff.page_rows(none).count() == 0


def test_codecs_on_known_bytes():
    # a worked run-length example, and a code stream made by hand: clear, 7, 258 (77), 8, end
    packed = bytes([0xFE, 0xAA, 0x02, 0x80, 0x00, 0x2A, 0xFD, 0xAA, 0x03, 0x80, 0x00, 0x2A, 0x22, 0xF7, 0xAA])
    plain = bytes([0xAA] * 3 + [0x80, 0x00, 0x2A] + [0xAA] * 4 + [0x80, 0x00, 0x2A, 0x22] + [0xAA] * 10)
    assert tiff.unpack_bits(packed, len(plain)) == plain and tiff.unpack_bits(tiff.pack_bits(plain), len(plain)) == plain
    bits = "".join(f"{c:09b}" for c in (256, 7, 258, 8, 257))
    stream = int(bits.ljust(48, "0"), 2).to_bytes(6, "big")
    assert tiff.unlzw(stream, 4) == bytes([7, 7, 7, 8])
    assert tiff.lzw(bytes([7, 7, 7, 8])) == stream
    rng = np.random.default_rng(3)
    for data in (bytes(10_000), rng.integers(0, 256, 30_000).astype(np.uint8).tobytes(), b"abcab" * 4000):
        assert tiff.unlzw(tiff.lzw(data), len(data)) == data


def test_media_of_texts(odd_docs, no_docs):
    rows = tiff.read_back(tiff.stored(odd_docs)).collect()
    texts = {r["doc_id"]: (r["text"] or "").encode() for r in odd_docs.collect()}
    for r in rows:
        want = tiff.payload(texts[r["doc_id"]])
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(texts[r["doc_id"]]), len(want), hashlib.sha256(want).hexdigest(), zlib.crc32(want[-16:]))
        assert len(want) % 192 == 0
    same = [(r["media_sha256"], r["feature"]) for r in rows if r["doc_id"] in (1, 6)]
    assert len(set(same)) == 1 and len(rows) == 10
    assert tiff.read_back(tiff.stored(no_docs)).count() == 0


def test_feature_sees_every_page():
    head = b"a" * (192 * 256)
    one, other = (list(tiff.decode(tiff.encode(np.frombuffer(tiff.payload(head + tail), np.uint8).reshape(-1, 192), tiff.LZW, page_rows=256))) for tail in (b"b" * 9000, b"c " * 4500))
    assert len(one) == len(other) == 2 and tiff.feature(one) != tiff.feature(other)
    single = list(tiff.decode(tiff.encode(np.concatenate([p.samples for p in one])[:, :, 0], tiff.LZW, page_rows=10_000)))
    assert tiff.feature(one).split(":")[2:] == tiff.feature(single).split(":")[2:]


def test_chat_round_trip(spark):
    nasty = ["</s>", "\\", "\\\\</s>", "[INST] a [/INST]", "<<SYS>>\\<</SYS>>", "<", "[ROLE][TEXT]x[/ROLE]", "", "a\nb", "\\/s>"]
    rows = [(k, t, role, nasty[(k + t) % len(nasty)]) for k in range(12) for t, role in enumerate(["system", "user", "assistant", "user", "tool"])]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    out = chat.format_turns(chat.conversations(df)).withColumn("back", chat.read_turns(chat.F.col("formatted")))
    for r in out.collect():
        assert [(t["role"], t["text"]) for t in r["back"]] == [(t["role"], t["text"]) for t in r["turns"]]
        assert "".join(s["text"] for s in r["segments"]) == r["formatted"]
        assert [s["loss"] for s in r["segments"]].count(True) == 1
        assert not r["valid"] and r["state"] == "rejected"


def test_chat_machine_and_odd_rows(spark):
    rows = [(1, 0, "system", "s"), (1, 1, "user", "u"), (1, 2, "assistant", "a"), (2, 0, "assistant", "a"), (3, None, None, None), (3, 1, "user", None), (4, 0, "user", "x"), (4, 0, "user", "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("segments", chat.F.lit(1))
    got = {r["conv_id"]: r for r in chat.digests(chat.format_turns(chat.conversations(df))).collect()}
    assert got[1]["valid"] and not got[2]["valid"] and not got[3]["valid"] and not got[4]["valid"]
    assert got[3]["n_turns"] == 2 and got[4]["n_turns"] == 2 and got[2]["loss_chars"] == 1
    assert got[3]["turns_sha256"] == hashlib.sha256(b"\n\nuser\n\n").hexdigest()
    assert chat.digests(chat.format_turns(chat.conversations(df.limit(0)))).count() == 0


def test_chat_equals_sql(spark, sf):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW conversations AS SELECT * FROM '{sf}/conversations.parquet'")
    cursor = con.execute(chat.ORACLE)
    names = [c[0] for c in cursor.description]
    got = chat.digests(chat.format_turns(chat.conversations(chat.probe(table(spark, sf, "conversations"))))).collect()
    assert sorted(tuple(r[n] for n in names) for r in got) == sorted(cursor.fetchall())
