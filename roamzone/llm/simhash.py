"""SimHash near-duplicates through an index on byte positions.

A fingerprint is eight positional bytes, and two fingerprints that differ in at most two bits share at least six
of them. A posting list for a single (position, byte) would hold a 256th of all fingerprints, so a list is kept for
each of fourteen sets of four positions (the planes of the affine space over them): any six positions hold
three of these sets, which together cover all six. Pairs that meet in lists are tallied by the union of
the positions they met in, those with six or more are kept, and their differing bits are counted. A list longer
than a bound does not emit pairs: its members name all fingerprints within one bit of themselves (in the bytes that
the list leaves open), and members that name the same one are linked to the least of them. Two fingerprints
have a common neighbour at one bit exactly if they differ in at most two, so no link is lost whatever the bound.

Cases: null and empty texts have fingerprint zero and are linked like any other; null doc_ids keep
their fingerprint and take no part in naming a component (null only if all are); repeated rows share a
component; an empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roamzone.llm.common import arrow_map, checkpoint, id_text
from roamzone.llm.components import components

SHINGLE = 3
SEED = 42


def fingerprint(text: bytes, shingle: int = SHINGLE) -> int:
    """Unsigned 64-bit fingerprint of a text's word shingles."""
    import xxhash

    words = text.lower().split()  # on bytes: A-Z and ASCII white space only
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) < shingle:
        hashes = [digest(b" ".join(words), SEED)]
    else:
        hashes = [digest(b" ".join(x), SEED) for x in zip(*(words[i:] for i in range(shingle)), strict=False)]
    bits = np.unpackbits(np.array(hashes, ">u8").view(np.uint8)).reshape(-1, 64)
    full = len(bits) // 255 * 255  # sums of 255 bits fit a byte
    counts = bits[full:].sum(axis=0, dtype=np.uint8).astype(np.int64)
    if full:
        counts += bits[:full].reshape(-1, 255, 64).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(counts * 2 > len(bits)).tobytes(), "big")


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id and fp, the fingerprint as a signed long."""

    def make():
        def step(batch: pa.RecordBatch) -> pa.RecordBatch:
            found = np.array([fingerprint(x or b"", shingle) for x in batch.column(1).cast(pa.binary()).to_pylist()], np.uint64)
            return pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], ["doc_id", "fp"])

        return step

    return arrow_map(id_text(docs, id_col, text_col), make, "doc_id long, fp long")


def planes() -> list[int]:
    """Sets of four of the eight byte positions, as bits: the planes of the space of three bits, that is the
    places where some of a place's bits add up to an odd or to an even number."""
    return [sum(1 << i for i in range(8) if ((i & some).bit_count() & 1) == odd) for some in range(1, 8) for odd in (0, 1)]


def byte_mask(positions: int) -> int:
    return sum(0xFF << 8 * i for i in range(8) if positions >> i & 1)


def signed(mask: int) -> Column:
    return F.lit(mask - (1 << 64) if mask >> 63 else mask).cast("long")


def links(distinct: DataFrame, bound: int = 12, most_bits: int = 2) -> DataFrame:
    """Edges (u, v) that connect all fingerprints of ``distinct`` (column fp) within two bits.

    Pairs within lists of at most ``bound`` members are all given, longer lists by their stars.
    """
    if most_bits != 2:
        raise ValueError("the index is laid out for two bits")
    sets = planes()
    masks = [byte_mask(positions) for positions in sets]
    lists = F.array(*[F.struct(F.lit(k).alias("k"), F.col("fp").bitwiseAND(signed(m)).alias("key")) for k, m in enumerate(masks)])
    postings = distinct.select("fp", F.explode(lists).alias("l")).select("l.k", "l.key", "fp")
    sizes = postings.groupBy("k", "key").agg(F.count("*").alias("n")).where("n > 1")
    met = checkpoint(postings.join(sizes, ["k", "key"]))
    a, b = met.where(F.col("n") <= bound).alias("a"), met.where(F.col("n") <= bound).alias("b")
    pairs = a.join(b, (F.col("a.k") == F.col("b.k")) & (F.col("a.key") == F.col("b.key")) & (F.col("a.fp") < F.col("b.fp")))
    positions = F.get(F.array(*map(F.lit, sets)), F.col("a.k"))
    tally = pairs.select(F.col("a.fp").alias("u"), F.col("b.fp").alias("v"), positions.alias("positions")).groupBy("u", "v").agg(F.bit_or("positions").alias("shared"))
    pairs = tally.where(F.bit_count("shared") >= 8 - most_bits).where(F.bit_count(F.col("u").bitwiseXOR(F.col("v"))) <= most_bits).select("u", "v")
    open_bits = F.array(*[F.array(F.lit(0).cast("long"), *[signed(1 << i) for i in range(64) if not m >> i & 1]) for m in masks])
    near = met.where(F.col("n") > bound).select("fp", F.explode(F.get(open_bits, F.col("k"))).alias("flip")).select(F.col("fp").bitwiseXOR(F.col("flip")).alias("middle"), "fp")
    stars = near.groupBy("middle").agg(F.collect_set("fp").alias("fps")).where(F.size("fps") > 1)  # 65 at most
    stars = stars.select(F.explode("fps").alias("u"), F.array_min("fps").alias("v")).where("u <> v")
    return pairs.unionByName(stars).distinct()


def groups(docs: DataFrame, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id: the least doc_id reachable over links."""
    prints = checkpoint(fingerprints(docs, shingle, id_col, text_col))
    classes = prints.groupBy("fp").agg(F.min("doc_id").alias("first"))
    roots = components(links(classes.select("fp")))
    named = classes.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = named.groupBy("root").agg(F.min("first").alias("component_id"))
    of = named.join(least, "root").select("fp", "component_id")
    return prints.join(of, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """One document of each group, the least by doc_id. Rows without doc_id stay as they are.

    Where doc_ids repeat, rows are told apart by (doc_id, text hash) and the least row of each component stays, so
    differing texts under one doc_id are each judged by their own component; of exact copies one stays.
    """
    found = groups(docs)
    if found.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").isEmpty():
        kept = found.where(F.col("doc_id") == F.col("component_id")).select("doc_id").distinct()
        return docs.join(kept, "doc_id", "left_semi").unionByName(docs.where("doc_id is null"))
    text_hash = F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))
    named = docs.where("doc_id is not null").withColumn("_t", text_hash)
    pairs = named.select("doc_id", "_t").distinct().repartitionByRange("doc_id", "_t").sortWithinPartitions("doc_id", "_t")
    keys = checkpoint(pairs.withColumn("_key", F.monotonically_increasing_id()))  # grows with (doc_id, text hash)
    named = checkpoint(named.join(keys, ["doc_id", "_t"]))
    found = groups(named.select("_key", "text").dropDuplicates(["_key"]), id_col="_key")
    kept = found.where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias("_key"))
    once = named.join(kept, "_key", "left_semi").dropDuplicates(["_key"]).select(*docs.columns)
    return once.unionByName(docs.where("doc_id is null"))
