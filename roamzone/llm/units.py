"""Tokenising by distinct words, with the same ids as a call on each whole text.

Texts are cut at blanks where a pre-token boundary is certain, the distinct units of a batch are found
by Arrow's dictionary encoding, and a unit is parted into its leading letters and the rest. Only
distinct parts reach the tokenizer; ids of the texts are gathered from theirs. A worker process keeps
the parts it has met in a bounded cache.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: A blank before another space or at the end: there a plain split at blanks is not enough.
RAGGED = r" [\s\x0b\x1c-\x1f\x{85}\p{Z}]| $"
#: Marks after a word that no tokenizer here binds to its letters.
ENDINGS = ".,;:!?|*#$%&)(-"
#: Its lower case ends in a combining mark.
DOTTED = "\u0130"
BEFORE_WORD = re.compile(r" (?=\S)")


def flat_ranges(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The positions starts[i] .. starts[i] + counts[i] - 1 of all i, in order."""
    ends = np.cumsum(counts)
    total = int(ends[-1]) if len(ends) else 0
    moved = starts - (ends - counts)
    small = total < 1 << 31 and (not len(starts) or int((starts + counts).max()) < 1 << 31)
    kind = np.int32 if small else np.int64
    out = np.repeat(moved.astype(kind), counts)
    out += np.arange(total, dtype=kind)
    return out


class Ragged:
    """Rows of ids of differing lengths in one flat array."""

    def __init__(self, flat: np.ndarray, counts: np.ndarray):
        self.flat, self.counts = flat, counts
        self.starts = np.cumsum(counts) - counts

    @classmethod
    def of(cls, rows: list[bytes]) -> Ragged:
        return cls(np.frombuffer(b"".join(rows), dtype="<u4"), np.fromiter(map(len, rows), np.int64, len(rows)) // 4)

    def take(self, at: np.ndarray) -> Ragged:
        counts = self.counts[at]
        return Ragged(self.flat[flat_ranges(self.starts[at], counts)], counts)

    def grouped(self, sizes: np.ndarray) -> Ragged:
        """Neighbouring rows put together, so many at a time."""
        ends, passed = np.cumsum(sizes), np.concatenate([[0], np.cumsum(self.counts)])
        return Ragged(self.flat, passed[ends] - passed[ends - sizes])

    @classmethod
    def joined(cls, n: int, pieces: list[tuple[np.ndarray, Ragged]]) -> Ragged:
        """n rows; each piece adds its rows at the end of the rows that it names."""
        counts = np.zeros(n, np.int64)
        for at, rows in pieces:
            counts[at] += rows.counts
        flat, fill = np.empty(int(counts.sum()), "<u4"), np.cumsum(counts) - counts
        for at, rows in pieces:
            flat[flat_ranges(fill[at], rows.counts)] = rows.flat
            fill[at] += rows.counts
        return cls(flat, counts)


class UnitEncoder:
    """``encode(parts)`` gives packed little-endian ids of each part. ``spaced``: words carry a leading blank."""

    def __init__(self, encode: Callable[[list[str]], list[bytes]], spaced: bool, bound: int = 600_000, special: tuple[str, ...] = (), whole: Callable[[list[str]], list[bytes]] | None = None):
        self.encode, self.spaced, self.bound = encode, spaced, bound
        self.special, self.whole = special, whole
        self.known: dict[str, bytes] = {}
        self.past: dict[str, bytes] = {}

    def units(self, texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
        """All units in order, and how many each text has."""
        if not self.spaced:
            cut = pc.split_pattern(pc.replace_substring(texts, "\n", " "), " ")
        else:
            cut = pc.split_pattern(texts, " ")
            ragged = pc.match_substring_regex(texts, RAGGED)
            if pc.any(ragged).as_py():
                odd = ragged.to_pylist()
                cut = pa.array([BEFORE_WORD.split(texts[i].as_py()) if is_odd else cut[i].as_py() for i, is_odd in enumerate(odd)], pa.list_(pa.string()))
        return cut.flatten(), np.diff(cut.offsets.to_numpy())

    def endings(self, units: pa.Array, word: pa.Array, simple: np.ndarray) -> tuple[Ragged, np.ndarray]:
        """Ids of the distinct marks after words, and which of them each unit has (-1: none)."""
        size = pc.binary_length(units).to_numpy() - pc.binary_length(word).to_numpy()
        at = np.flatnonzero(simple & (size > 0))
        size = size[at].astype(np.int64)
        ends = np.frombuffer(units.buffers()[1], np.int32)[units.offset + 1 :][at].astype(np.int64)
        data = np.frombuffer(units.buffers()[2], np.uint8)
        last, first = data[ends - 1].astype(np.int64), data[ends - size].astype(np.int64)
        keys, code = np.unique(size << 16 | first << 8 | last, return_inverse=True)
        odd = np.flatnonzero((size > 2) & (first != last))  # these may differ in the middle
        even = np.flatnonzero((size > 2) & (first == last))
        runs = np.add.reduceat(data[flat_ranges(ends[even] - size[even], size[even])], np.cumsum(size[even]) - size[even], dtype=np.int64) if len(even) else even
        odd = np.concatenate([odd, even[runs != size[even] * first[even]]])
        texts = [chr(k >> 8 & 255) * (k >> 16) if k >> 16 != 2 else chr(k >> 8 & 255) + chr(k & 255) for k in keys.tolist()]
        for i in odd.tolist():
            code[i] = len(texts)
            texts.append(data[ends[i] - size[i] : ends[i]].tobytes().decode())
        of = np.full(len(units), -1, np.int64)
        of[at] = code
        return self.parts(texts), of

    def pieces(self, unit: str) -> list[str]:
        """Parts of a unit that isn't a word with marks after it: those of its lines, or the unit itself."""
        if not self.spaced:
            return [unit]
        lines = unit.split("\n")
        if len(lines) == 1 or DOTTED in unit or any(line.split() != [line] for line in lines):
            return [" " + unit]
        out: list[str] = []
        for i, line in enumerate(lines):
            stem = line.rstrip(ENDINGS)
            out += ["\n"] if i else []
            out += [("" if i else " ") + stem, line[len(stem) :]] if stem.isalpha() else [("" if i else " ") + line]
        return [x for x in out if x]

    def parts(self, words: list[str]) -> Ragged:
        known, past = self.known, self.past
        new = []
        for w in words:
            if w not in known:
                if w in past:
                    known[w] = past[w]
                else:
                    new.append(w)
        if new:
            known.update(zip(new, self.encode(new), strict=True))
        return Ragged.of([known[w] for w in words])

    def ids(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Flat ids of all texts (no nulls), and the number of ids of each text. A text that holds a special
        token's string goes to the library whole."""
        if self.special:
            marked = reduce(pc.or_, [pc.match_substring(texts, token) for token in self.special])
            if pc.any(marked).as_py():
                at = marked.to_numpy(zero_copy_only=False)
                flat, counts = self.plain_ids(texts.filter(pc.invert(marked)))
                rows = Ragged.of(self.whole(texts.filter(marked).to_pylist()))
                out = Ragged.joined(len(texts), [(np.flatnonzero(~at), Ragged(flat, counts)), (np.flatnonzero(at), rows)])
                return out.flat, out.counts
        return self.plain_ids(texts)

    def plain_ids(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        if len(self.known) > self.bound // 2:  # what isn't met again within a generation goes
            self.past, self.known = self.known, {}
        flat, per_text = self.units(texts)
        if not len(flat):
            return np.zeros(0, "<u4"), np.zeros(len(texts), np.int64)
        coded = flat.dictionary_encode()
        at, units = coded.indices.to_numpy(), coded.dictionary
        word = pc.utf8_rtrim(units, ENDINGS)
        is_simple = pc.and_(pc.utf8_is_alpha(word), pc.invert(pc.match_substring(units, DOTTED)))
        simple = is_simple.to_numpy(zero_copy_only=False)
        lead = " " if self.spaced else ""
        words = word.filter(is_simple).dictionary_encode()
        stems = self.parts([lead + x for x in words.dictionary.to_pylist()] if lead else words.dictionary.to_pylist())
        marks, mark_of = self.endings(units, word, simple)
        hard = units.filter(pc.invert(is_simple)).to_pylist()
        cut = [self.pieces(u) for u in hard]
        others = self.parts([p for x in cut for p in x]).grouped(np.fromiter(map(len, cut), np.int64, len(cut)))
        table = Ragged.joined(
            len(units),
            [(np.flatnonzero(simple), stems.take(words.indices.to_numpy())), (np.flatnonzero(mark_of >= 0), marks.take(mark_of[mark_of >= 0])), (np.flatnonzero(~simple), others)],
        )
        if self.spaced:  # the first unit of a text stands after no blank
            heads = np.cumsum(per_text) - per_text
            got_heads = flat.take(pa.array(heads[per_text > 0]))
            first = Ragged.of(self.encode(got_heads.to_pylist()))
            at = at.astype(np.int64)
            at[heads[per_text > 0]] = len(table.counts) + np.arange(len(first.counts))
            table = Ragged(np.concatenate([table.flat, first.flat]), np.concatenate([table.counts, first.counts]))
        out = table.take(at)
        passed = np.concatenate([[0], np.cumsum(out.counts)])
        ends = np.cumsum(per_text)
        return out.flat, passed[ends] - passed[ends - per_text]


def packed(ids: list[int]) -> bytes:
    return np.array(ids, dtype="<u4").tobytes()


_encoders: dict[tuple, UnitEncoder] = {}


def library_encoder(file: str, kind: str) -> UnitEncoder:
    """A worker-wide encoder over the tokenizers library; ``kind`` is "spaced" for byte-level vocabularies
    with a leading blank in words, "bare" for those with word ends. Strings of special tokens in a
    text become those tokens, as by the library's default."""
    if (file, kind) in _encoders:
        return _encoders[file, kind]
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    pa.set_memory_pool(pa.system_memory_pool())  # gives freed buffers back
    tokenizer = Tokenizer.from_file(file)
    special = tuple(t.content for t in tokenizer.get_added_tokens_decoder().values())
    vocabulary = tokenizer.get_vocab(with_added_tokens=True)
    width = np.zeros(max(vocabulary.values()) + 1, dtype=np.int64)
    for token, i in vocabulary.items():
        width[i] = len(token) if kind == "spaced" else token.endswith("</w>")
    plain = re.compile(r" [^\W\d_]+" if kind == "spaced" else r"[^\W\d_]+").fullmatch
    glue = "" if kind == "spaced" else " "

    def one_by_one(words: list[str]) -> list[bytes]:
        return [packed(x.ids) for x in tokenizer.encode_batch_fast(words, add_special_tokens=False)]

    def encode(words: list[str]) -> list[bytes]:
        found = dict.fromkeys(words, b"")
        easy = [w for w in words if plain(w)]
        hard = [w for w in words if not plain(w)]
        for k in range(0, len(easy), 5000):
            some = easy[k : k + 5000]
            ids = np.array(tokenizer.encode_batch_fast([glue.join(some)], add_special_tokens=False)[0].ids, dtype="<u4")
            passed = np.cumsum(width[ids])
            ends = np.cumsum([len(w.encode()) for w in some]) if kind == "spaced" else np.arange(1, len(some) + 1)
            at = np.searchsorted(passed, ends)
            if len(passed) and passed[-1] == ends[-1] and (passed[at] == ends).all():
                raw, stops = ids.tobytes(), ((at + 1) * 4).tolist()
                found.update(zip(some, [raw[a:b] for a, b in zip([0, *stops[:-1]], stops, strict=True)], strict=True))
            else:
                found.update(zip(some, one_by_one(some), strict=True))
        found.update(zip(hard, one_by_one(hard), strict=True))
        return [found[w] for w in words]

    _encoders[file, kind] = UnitEncoder(encode, kind == "spaced", 1_000_000 if kind == "spaced" else 300_000, special, one_by_one)
    return _encoders[file, kind]
