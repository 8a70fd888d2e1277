"""Repeated word spans, found on the De Bruijn graph of word k-mers.

A window of ``span`` words is an edge of the graph; its first and last span - 1 words are its nodes. A run
of neighbouring windows that share the least hash of their shorter word sequences (their minimizer) is a
path piece, and equal windows always lie in pieces of equal minimizer. The steps:

1. Edges are gathered as path pieces, which meet by minimizer in one shuffle.
2. Pieces equal as a whole are one path without branches: the first coordinate (doc_id, start) of each is
   found, and all later ones repeat it piece by piece.
3. Where one minimizer has differing pieces the paths branch: the first of each is taken apart into its edges,
   which meet by their hash, and each one's first coordinate is found.
4. Joined to their documents, neighbouring repeats whose sources are neighbours as well compact into spans.
5. Spans are joined to their sources, and the words of every span are compared at both coordinates (by 128-bit
   digests, taken in both documents). A difference is an error: no word goes on the strength of a window's
   hash alone.

Minimizers with more pieces than a task should hold are told by a sample of documents. Whichever they are, results
are the same: their pieces don't meet by minimizer but are counted with partial aggregation, those that are
still too many are joined to their broadcast firsts, and the others go on as edges.

Cases: null text has no words; texts shorter than a window have no repeats; a null doc_id sorts first;
rows that share a doc_id are documents of their own and ties between them are decided by text hash, then
left to the least start; repeated rows share one result (neither is earlier than the other); an empty
table gives no row.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roamzone.llm.common import checkpoint, slices

SPAN = 20
#: Words of a minimizer; a window has SPAN - PIECE + 1 of them.
PIECE = 10
#: A key is hot if it has more rows than a task should hold, or this share of them all and so many rows at least.
TASK_ROWS, HOT_SHARE, HOT_ROWS = 2_000_000, 50, 1000
#: To find hot keys so many documents are sampled, or this share if that is more; a hot key is met so often there.
SAMPLED, SAMPLED_SHARE, MET = 10_000, 0.005, 20
COPY, BRANCH, HOT = 0, 1, 2
BASE = 0x9E3779B97F4A7C15
U64 = (1 << 64) - 1
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE ** i and BASE ** -i modulo 2 ** 64, for i below n."""
    size = 1 << max(12, n.bit_length())
    if size not in _powers:
        up, down = np.full(size, BASE, np.uint64), np.full(size, pow(BASE, -1, 1 << 64), np.uint64)
        up[0] = down[0] = 1
        _powers[size] = (np.multiply.accumulate(up), np.multiply.accumulate(down))
    return _powers[size]


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def word_hashes(words: list[bytes]) -> np.ndarray:
    import xxhash

    return np.array(list(map(xxhash.xxh3_64_intdigest, words)), np.uint64)


def prefix_sums(hashes: np.ndarray) -> np.ndarray:
    """Running sums of hash[i] * BASE ** -i; a window's sum is a difference of two."""
    out = np.zeros(len(hashes) + 1, np.uint64)
    np.cumsum(hashes * powers(len(hashes))[1][: len(hashes)], out=out[1:])
    return out


def sequence_hashes(sums: np.ndarray, starts: np.ndarray, size: int) -> np.ndarray:
    return mix((sums[starts + size] - sums[starts]) * powers(len(sums))[0][starts])


def path_pieces(words: list[bytes], span: int = SPAN, piece: int = PIECE) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Minimizer, first window and number of windows of each path piece, and the words' hashes."""
    n = len(words) - span + 1
    if n < 1:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
    hashes = word_hashes(words)
    least = sequence_hashes(prefix_sums(hashes), np.arange(len(words) - piece + 1), piece)
    place, width, full = np.arange(len(least)), 1, span - piece + 1
    while width < full:  # leftmost least of ever wider stretches
        step = min(width, full - width)
        left, right = least[:-step], least[step:]
        keep = left <= right
        least, place = np.where(keep, left, right), np.where(keep, place[:-step], place[step:])
        width += step
    first = np.flatnonzero(np.diff(place, prepend=-1))
    return least[first], first, np.diff(first, append=n), hashes


def second_sums(hashes: np.ndarray) -> np.ndarray:
    """Prefix sums of other hashes of the same words."""
    return prefix_sums(mix(hashes ^ np.uint64(BASE)))


def raw_texts(batch: pa.RecordBatch) -> list[bytes]:
    return batch.column("text").cast(pa.binary()).to_pylist()


def hot_minimizers(once: DataFrame, n_docs: int, span: int, piece: int) -> tuple[np.ndarray, int]:
    """Minimizers (sorted) that a sample of documents tells to be hot, and from how many rows on a key is hot. Only
    the plan rests on them. They are few: each has a HOT_SHARE-th of all pieces or about TASK_ROWS."""
    share = min(1.0, max(SAMPLED / max(1, n_docs), SAMPLED_SHARE))

    def run(batches):
        for batch in slices(batches, "text", 8 << 20):
            m, n = np.unique(np.concatenate([path_pieces(t.split(), span, piece)[0] for t in raw_texts(batch)]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(m.view(np.int64)), pa.array(n)], ["m", "n"])

    sample = (once if share == 1 else once.sample(share, seed=7)).select("text")
    counts = checkpoint(sample.mapInArrow(run, "m long, n long").groupBy("m").agg(F.sum("n").alias("n")))
    total = counts.agg(F.sum("n")).first()[0] or 0
    bound = min(TASK_ROWS, max(HOT_ROWS, int(total / share) // HOT_SHARE))
    met = counts.where((F.col("n") >= min(MET, HOT_ROWS)) & (F.col("n") >= bound * share)).select("m").collect()
    return np.array(sorted(r["m"] for r in met), np.int64), bound


def piece_rows(docs: DataFrame, span: int, piece: int, hot: np.ndarray) -> DataFrame:
    """m (minimizer), w (hash of all words), key, at (first window << 8 | windows) of every path piece, and
    whether its minimizer is one of ``hot`` (sorted)."""

    def run(batches):
        for batch in slices(batches, "text", 8 << 20):
            found, others, keys, places = [], [], [], []
            for key, text in zip(batch.column("key").to_pylist(), raw_texts(batch), strict=True):
                m, first, n, hashes = path_pieces(text.split(), span, piece)
                found.append(m)
                others.append(sequence_hashes(second_sums(hashes), first, n + span - 1))
                keys.append(np.full(len(m), key, np.int64))
                places.append(first << 8 | n)
            m = np.concatenate(found).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(m), pa.array(np.concatenate(others).view(np.int64)), pa.array(np.concatenate(keys)), pa.array(np.concatenate(places)), pa.array(np.isin(m, hot))], ["m", "w", "key", "at", "hot"])

    return docs.select("key", "text").mapInArrow(run, "m long, w long, key long, at long, hot boolean")


def taken_apart(pieces) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """First window, windows, kind, source key and source window of a document's pieces (an Arrow list)."""
    p, key, at = (pieces.values.field(i).fill_null(0).to_numpy() for i in range(3))
    return p >> 10, p >> 2 & 255, p & 3, key, at >> 8


def runs_of(first: np.ndarray, n: np.ndarray) -> np.ndarray:
    ends = np.cumsum(n)
    return np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(first - (ends - n), n)


def window_rows(docs: DataFrame, span: int) -> DataFrame:
    """h, g, key, at, hot of all edges in the branching pieces that column ``pieces`` lists; h and g are
    independent hashes of the window's words, 96 bits together."""

    def run(batches):
        for batch in slices(batches, "text", 8 << 20):
            found, others, keys, places, hot = [], [], [], [], []
            for row, (key, text) in enumerate(zip(batch.column("key").to_pylist(), batch.column("text").cast(pa.binary()), strict=True)):
                pieces = batch.column("pieces")[row]
                if not pieces.is_valid:
                    continue
                first, n, kind, _, _ = taken_apart(pieces)
                own = kind != COPY
                if not own.any():
                    continue
                at = runs_of(first[own], n[own])
                words = word_hashes(text.as_py().split())
                found.append(sequence_hashes(prefix_sums(words), at, span))
                others.append((sequence_hashes(second_sums(words), at, span) >> np.uint64(32)).astype(np.uint32))
                keys.append(np.full(len(at), key, np.int64))
                places.append(at.astype(np.int32))
                hot.append(np.repeat(kind[own] == HOT, n[own]))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(found).view(np.int64)), pa.array(np.concatenate(others).view(np.int32)), pa.array(np.concatenate(keys)), pa.array(np.concatenate(places)), pa.array(np.concatenate(hot))], ["h", "g", "key", "at", "hot"])

    return docs.select("key", "text", "pieces").mapInArrow(run, "h long, g int, key long, at int, hot boolean")


def repeated_windows(pieces, again) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted windows of a document that repeat earlier ones, with key and window of their sources."""
    at, key, source = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    if pieces.is_valid:
        first, n, kind, own_key, own_at = taken_apart(pieces)
        copy = kind == COPY
        at.append(runs_of(first[copy], n[copy]))
        key.append(np.repeat(own_key[copy], n[copy]))
        source.append(runs_of(own_at[copy], n[copy]))
    if again.is_valid:
        for out, i in ((at, 0), (key, 1), (source, 2)):
            out.append(again.values.field(i).to_numpy().astype(np.int64))
    at, key, source = map(np.concatenate, (at, key, source))
    order = np.argsort(at, kind="stable")
    return at[order], key[order], source[order]


def digest(words: list[bytes]) -> bytes:
    return hashlib.blake2b(b" ".join(words), digest_size=16).digest()


def spans_of(batch: pa.RecordBatch, span: int):
    """(key, start, words, source_key, source_start, digest) of the unbranched repeats of a batch's documents."""
    for row, (key, text) in enumerate(zip(batch.column("key").to_pylist(), batch.column("text").cast(pa.binary()), strict=True)):
        at, source_key, source = repeated_windows(batch.column("pieces")[row], batch.column("again")[row])
        if not len(at):
            continue
        cut = np.flatnonzero((np.diff(at) != 1) | (np.diff(source_key) != 0) | (np.diff(source) != 1)) + 1
        begin, end = np.concatenate([[0], cut]), np.concatenate([cut, [len(at)]])
        words = text.as_py().split()
        for a, b in zip(begin.tolist(), end.tolist(), strict=True):
            size = b - a + span - 1
            yield key, int(at[a]), size, int(source_key[a]), int(source[a]), digest(words[at[a] : at[a] + size])


def span_rows(docs: DataFrame, span: int) -> DataFrame:
    """key, start, words, source_key, source_start, d: unbranched repeats of each document with a digest of their words."""
    names, kinds = ["key", "start", "words", "source_key", "source_start", "d"], [pa.int64()] * 5 + [pa.binary()]

    def run(batches):
        for batch in slices(batches, "text", 8 << 20):
            out = list(spans_of(batch, span))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)

    return docs.select("key", "text", "pieces", "again").mapInArrow(run, "key long, start long, words long, source_key long, source_start long, d binary")


REQUEST = ["source_key", "source_start", "words", "d"]


def request_rows(docs: DataFrame, span: int, most: int = 50_000) -> DataFrame:
    """source_key, source_start, words, d: what the spans of each part of the documents ask of their sources, equal
    requests once (a task holds at most so many before it sends them)."""
    kinds = [pa.int64()] * 3 + [pa.binary()]

    def run(batches):
        asked: set[tuple] = set()
        for batch in slices(batches, "text", 8 << 20):
            for row in spans_of(batch, span):
                asked.add((row[3], row[4], row[2], row[5]))
            if len(asked) > most:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*asked, strict=True), kinds, strict=True)], REQUEST)
                asked = set()
        if asked:
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*asked, strict=True), kinds, strict=True)], REQUEST)

    return docs.select("key", "text", "pieces", "again").mapInArrow(run, "source_key long, source_start long, words long, d binary")


def differing(requests: DataFrame, docs: DataFrame) -> DataFrame:
    """source_key, source_start, words, d of requests whose digest isn't that of the words at their source. Equal
    requests are put together before they travel."""
    asked = requests.groupBy(*REQUEST).agg(F.count("*").alias("n")).groupBy(F.col("source_key").alias("key")).agg(F.collect_list(F.struct("source_start", "words", "d")).alias("asked"))

    def run(batches):
        for batch in slices(batches, "text", 8 << 20):
            out = []
            for key, text, asked in zip(batch.column("key").to_pylist(), raw_texts(batch), batch.column("asked").to_pylist(), strict=True):
                words = text.split()
                out += [(key, r["source_start"], r["words"], r["d"]) for r in asked if digest(words[r["source_start"] : r["source_start"] + r["words"]]) != r["d"]]
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), [pa.int64()] * 3 + [pa.binary()], strict=True)], REQUEST)

    return docs.join(asked, "key").select("key", "text", "asked").mapInArrow(run, "source_key long, source_start long, words long, d binary")


def remaining(docs: DataFrame, span: int, verbatim: bool = False) -> DataFrame:
    """key, n_words, n_removed, kept: the words not covered by a repeat, joined by blanks. With ``verbatim``
    a text that loses nothing is kept as it is."""

    def run(batches):
        for batch in slices(batches, "text", 8 << 20):
            out = []
            for row, (key, text) in enumerate(zip(batch.column("key").to_pylist(), raw_texts(batch), strict=True)):
                kept = words = text.split()
                at, removed = np.unique(repeated_windows(batch.column("pieces")[row], batch.column("again")[row])[0]), 0
                if len(at):
                    steps = np.zeros(len(words) + 1, np.int64)
                    steps[at] += 1
                    steps[at + span] -= 1
                    keep = np.cumsum(steps[:-1]) == 0
                    removed = len(words) - int(keep.sum())
                    kept = [w for w, k in zip(words, keep.tolist(), strict=True) if k]
                out.append((key, len(words), removed, text if verbatim and not removed else b" ".join(kept)))
            ids, n, gone, content = zip(*out, strict=True)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(content, pa.binary()).cast(pa.string())], ["key", "n_words", "n_removed", "kept"])

    return docs.select("key", "text", "pieces", "again").mapInArrow(run, "key long, n_words long, n_removed long, kept string")


def keyed(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """Rows (key, text), the same with each key once, and the doc_id of each key where that isn't the key itself:
    if doc_ids repeat or are null, keys are ranks by (doc_id, text hash)."""
    rows = docs.select(F.col(id_col).cast("long").alias("key"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    odd = rows.groupBy("key").agg(F.count("*").alias("n")).where("n > 1 or key is null")
    if odd.isEmpty():
        return rows, rows, None
    rows = rows.withColumnRenamed("key", "doc_id").withColumn("t", F.xxhash64("text"))
    pairs = rows.select("doc_id", "t").distinct().repartitionByRange("doc_id", "t").sortWithinPartitions("doc_id", "t")
    ranked = checkpoint(pairs.withColumn("key", F.monotonically_increasing_id()))  # grows with the range, then within it
    same = F.col("r.doc_id").eqNullSafe(F.col("k.doc_id")) & (F.col("r.t") == F.col("k.t"))
    rows = checkpoint(rows.alias("r").join(ranked.alias("k"), same).select("k.key", "r.text"))
    return rows, rows.dropDuplicates(["key"]), ranked.select("key", "doc_id", F.col("t").alias("text_hash"))


class Packer:
    """A coordinate (key, at) as one long where the ranges of both fit, else as a struct; both sort alike."""

    def __init__(self, least: int, keys: int, places: int):
        self.least, self.bits = least, max(1, places.bit_length())
        self.fits = keys.bit_length() + self.bits < 63

    def pack(self) -> Column:
        if not self.fits:
            return F.struct(F.col("key"), F.col("at").cast("long").alias("at"))
        return F.shiftleft(F.col("key") - F.lit(self.least), self.bits).bitwiseOR(F.col("at").cast("long"))

    def key(self, c: str) -> Column:
        return (F.shiftright(c, self.bits) + F.lit(self.least)) if self.fits else F.col(c)["key"]

    def at(self, c: str) -> Column:
        return F.col(c).bitwiseAND(F.lit((1 << self.bits) - 1)) if self.fits else F.col(c)["at"]


def firsts_of(rows: DataFrame, by: list[str], least_rows: int) -> tuple[DataFrame, DataFrame]:
    """Rows of a hot part split by how often their key occurs: those of keys with at least so many rows, with their
    first coordinate (which is broadcast: such keys are few), and the others."""
    big = F.broadcast(rows.groupBy(*by).agg(F.min("c").alias("first"), F.count("*").alias("n")).where(F.col("n") >= least_rows).drop("n"))
    beside = rows.join(big, by, "left")
    return beside.where("first is not null"), beside.where("first is null").drop("first")


def repeats(once: DataFrame, span: int = SPAN, piece: int = PIECE, earliest: bool = False) -> tuple[DataFrame, DataFrame]:
    """Of keyed rows: the path pieces that repeat or branch (key, pieces) and the repeated edges of branching ones (key, again).

    The source of a repeated piece is the first equal piece, whose edges may in part occur earlier still; with
    ``earliest`` repeats of branching pieces are taken apart as well, so that every source is the earliest.
    """
    least, most, longest, n_docs = once.agg(F.coalesce(F.min("key"), F.lit(0)), F.coalesce(F.max("key"), F.lit(0)), F.coalesce(F.max(F.octet_length("text")), F.lit(0)), F.count("*")).first()
    words = longest // 2 + 1
    of_piece, of_window = Packer(least, most - least, words << 8 | 255), Packer(least, most - least, words)
    hot, bound = hot_minimizers(once, n_docs, span, piece)
    rows = piece_rows(once, span, piece, hot).select("m", "w", of_piece.pack().alias("c"), "hot")

    # pieces of one minimizer meet; equal ones are one path
    of_m = Window.partitionBy("m")
    met = rows.where("not hot").select("m", "w", "c").withColumn("first", F.min("c").over(Window.partitionBy("m", "w"))).withColumn("branches", F.min("w").over(of_m) != F.max("w").over(of_m))
    repeat, branches = F.col("c") != F.col("first"), F.col("branches")
    role = F.when(repeat & ~branches if earliest else repeat, F.lit(COPY)).when(branches, F.lit(BRANCH))
    met = met.select("c", "first", role.alias("kind"))
    if len(hot):
        known, others = firsts_of(rows.where("hot").select("m", "w", "c"), ["m", "w"], bound)
        known = known.select("c", "first", F.when(repeat & F.lit(not earliest), F.lit(COPY)).otherwise(F.lit(HOT)).alias("kind"))
        met = met.unionByName(known).unionByName(others.select("c", F.col("c").alias("first"), F.lit(HOT).alias("kind")))
    met = met.where("kind is not null")
    copied = F.col("kind") == COPY
    entry = F.struct((F.shiftleft(of_piece.at("c"), 2).bitwiseOR(F.col("kind").cast("long"))).alias("p"), F.when(copied, of_piece.key("first")).alias("s"), F.when(copied, of_piece.at("first")).alias("a"))
    pieces = met.select(of_piece.key("c").alias("key"), entry.alias("e")).groupBy("key").agg(F.collect_list("e").alias("pieces"))

    edges = window_rows(once.join(pieces, "key"), span).select("h", "g", of_window.pack().alias("c"), "hot")
    if len(hot):
        known, others = firsts_of(edges.where("hot").select("h", "g", "c"), ["h", "g"], bound)
        later = edges.where("not hot").select("h", "g", "c").unionByName(others)
    else:
        known, later = None, edges.select("h", "g", "c")
    later = later.withColumn("first", F.min("c").over(Window.partitionBy("h", "g"))).select("c", "first")
    later = (later if known is None else later.unionByName(known.select("c", "first"))).where("c <> first")
    again = later.select(of_window.key("c").alias("key"), F.struct(of_window.at("c").alias("at"), of_window.key("first").alias("s"), of_window.at("first").alias("a")).alias("e"))
    return pieces, again.groupBy("key").agg(F.collect_list("e").alias("again"))


def verified(once: DataFrame, rows: DataFrame, pieces: DataFrame, again: DataFrame, span: int, verbatim: bool = False) -> DataFrame:
    """What remains of ``rows``, with every repeated span compared with its source first."""
    whole = once.join(pieces, "key").join(again, "key", "left")
    wrong = differing(request_rows(whole, span), once).agg(F.count("*").alias("wrong"))
    out = remaining(rows.join(pieces, "key", "left").join(again, "key", "left"), span, verbatim).crossJoin(F.broadcast(wrong))  # one row
    checked = F.when(F.col("wrong") == 0, F.col("kept")).otherwise(F.raise_error(F.concat(F.col("wrong").cast("string"), F.lit(" repeated spans differ from their sources"))).cast("string"))
    return out.select("key", "n_words", "n_removed", checked.alias("kept"))


def dedup(docs: DataFrame, span: int = SPAN, piece: int = PIECE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_removed, kept of every document."""
    rows, once, ids = keyed(docs, id_col, text_col)
    found = verified(once, rows, *repeats(once, span, piece), span)
    return found.withColumnRenamed("key", "doc_id") if ids is None else found.join(ids, "key").select("doc_id", "n_words", "n_removed", "kept")


def spans(docs: DataFrame, span: int = SPAN, piece: int = PIECE) -> DataFrame:
    """Repeated spans with their sources: doc_id, start, words, source_id, source_start, verified. Rows that share a
    doc_id are told apart by their text, and repeated rows give their spans once."""
    _, once, ids = keyed(docs, "doc_id", "text")
    pieces, again = repeats(once, span, piece, earliest=True)
    found = span_rows(once.join(pieces, "key").join(again, "key", "left"), span)
    out = found.join(differing(found.select(*REQUEST), once).withColumn("verified", F.lit(False)), REQUEST, "left").withColumn("verified", F.coalesce("verified", F.lit(True)))
    if ids is not None:
        own, source = ids.select("key", "doc_id"), ids.select(F.col("key").alias("source_key"), F.col("doc_id").alias("source_id"))
        out = out.join(own, "key").join(source, "source_key")
    else:
        out = out.withColumns({"doc_id": F.col("key"), "source_id": F.col("source_key")})
    return out.select("doc_id", "start", "words", "source_id", "source_start", "verified")


def strip_repeats(docs: DataFrame, span: int = SPAN, piece: int = PIECE) -> DataFrame:
    """The same columns and rows, with repeats taken out of ``text`` and ``n_chars`` brought up to date.

    A text without repeats stays as it is, white space and null included.
    """
    rows, once, ids = keyed(docs, "doc_id", "text")
    found = verified(once, once, *repeats(once, span, piece), span, verbatim=True).select("key", "kept")
    own = docs.select(F.struct(*[c for c in docs.columns if c != "text"]).alias("own"), F.col("text").isNull().alias("is_null"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("t"))
    if ids is None:
        own = own.withColumn("key", F.col("own.doc_id").cast("long"))
    else:
        same = F.col("own.doc_id").cast("long").eqNullSafe(F.col("doc_id")) & (F.col("t") == F.col("text_hash"))
        own = own.join(ids, same)
    out = own.join(found, "key").withColumn("kept", F.when(~F.col("is_null"), F.col("kept")))
    changed = {"text": F.col("kept"), "n_chars": F.length("kept").cast("long")}
    return out.select(*[changed[c].alias(c) if c in changed else F.col("own")[c].alias(c) for c in docs.columns])


def digests(found: DataFrame) -> DataFrame:
    return found.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def brute_force(texts: dict[int, str | None], span: int = SPAN) -> dict[int, tuple[int, int, str]]:
    """The rule itself, for small inputs."""
    seen, out = set(), {}
    for doc_id in sorted(texts):
        words = (texts[doc_id] or "").encode().split()
        gone = [False] * len(words)
        for i in range(len(words) - span + 1):
            window = tuple(words[i : i + span])
            if window in seen:
                gone[i : i + span] = [True] * span
            seen.add(window)
        kept = b" ".join(w for w, g in zip(words, gone, strict=True) if not g)
        out[doc_id] = (len(words), sum(gone), hashlib.sha256(kept).hexdigest())
    return out
