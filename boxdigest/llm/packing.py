"""Best-fit packing of token streams into sequences of bounded length.

Each task reads its own split once, turns texts into token ids and packs them
online: no shuffle, memory bounded by the open bins. Open bins are kept under
their free space; one bitset over the free-space values finds the tightest
fitting bin with two word operations. When the number of open bins is reached,
the fullest one closes.

Defined results: a null or empty text is the single terminator id; a text longer
than the capacity is cut into full pieces, and only its rest is packed with
others; equal rows are packed one by one; an empty table gives no rows; extra
columns are left out.
"""

from __future__ import annotations

import os
import re
import struct
import unicodedata
import zlib
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from boxdigest.llm.common import arrow_map

CAPACITY = 2048
OPEN_BINS = 4096
CACHED_WORDS = 150_000


def _spelling() -> dict[int, str]:
    """The character that stands for each byte in a vocabulary of bytes: printable ones for themselves, others from U+0100 on."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(0x100 + i) for i, b in enumerate(hidden)}


_SPELLING = _spelling()


class OpenBins:
    """At most ``limit`` open bins of ``capacity``; :meth:`place` returns (bin, offset)."""

    def __init__(self, capacity: int, limit: int, first: int = 0):
        self.capacity, self.limit, self.next = capacity, limit, first
        self.by_free: list[list[int]] = [[] for _ in range(capacity + 1)]
        self.bits = 0
        self.open = 0

    def _take(self, free: int) -> int:
        held = self.by_free[free]
        number = held.pop()
        if not held:
            self.bits ^= 1 << free
        self.open -= 1
        return number

    def _put(self, number: int, free: int) -> None:
        if not self.by_free[free]:
            self.bits |= 1 << free
        self.by_free[free].append(number)
        self.open += 1

    def fresh(self) -> int:
        self.next += 1
        return self.next - 1

    def place(self, length: int) -> tuple[int, int]:
        if not 0 < length <= self.capacity:
            raise ValueError(f"length {length} does not fit a bin of {self.capacity}")
        fitting = self.bits >> length
        if fitting:
            free = length + (fitting & -fitting).bit_length() - 1
            number = self._take(free)
        else:
            if self.open >= self.limit:
                self._take((self.bits & -self.bits).bit_length() - 1)  # the fullest closes
            number, free = self.fresh(), self.capacity
        if free > length:
            self._put(number, free - length)
        return number, self.capacity - free


def _simple_classes() -> tuple[str, str, str]:
    """Letters, numbers and all characters up to U+024F whose handling is the same in every Unicode version."""
    span = [chr(c) for c in (*range(0x21, 0x7F), *range(0xA1, 0x250)) if c != 0xAD]
    kinds = {c: unicodedata.category(c)[0] for c in span}
    pick = lambda kind: "".join(re.escape(c) for c in span if kinds[c] == kind)
    return pick("L"), pick("N"), "".join(re.escape(c) for c in span)


class SpeltParts(dict):
    """Ids of parts of texts (and of the words these are cut into) that came twice; what came once waits apart.

    Most parts of a large corpus are rare: they would push the frequent ones out of one bounded table. When the table is full,
    the parts of its later half go, since the frequent ones came first.
    """

    def __init__(self, spell: Callable[[str, SpeltParts], bytes], cached: int):
        super().__init__()
        self.spell, self.cached, self.waiting = spell, cached, 2 * cached
        self.once: dict[str, bytes] = {}

    def __missing__(self, part: str) -> bytes:
        ids = self.once.pop(part, None)
        if ids is None:
            ids = self.spell(part, self)
            if len(self.once) >= self.waiting:
                self.once.clear()
            self.once[part] = ids
        else:
            if len(self) >= self.cached:
                for rare in list(self)[self.cached // 2 :]:
                    del self[rare]
            self[part] = ids
        return ids

    def clear(self) -> None:
        super().clear()
        self.once.clear()


class WordEncoder:
    """Token ids of a text as little-endian 32-bit words, equal to the library's.

    The vocabulary's pre-tokenizer never joins what white space parts, so the ids of
    the parts between white space, and of the words these are cut into, are kept in a bounded
    table. Texts with characters beyond U+024F,
    unusual controls or a possible special token go to the library as a whole; so do all texts if the
    vocabulary's own rules give other ids for a probe of all simple characters (``fast`` is False then).
    """

    def __init__(self, path: str, cached: int = CACHED_WORDS):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.parts = SpeltParts(self._spelt, cached)
        letters, numbers, known = _simple_classes()
        self.simple = re.compile(rf"[\t\n\r {known}]*")
        # lower-case letters beyond U+024F of letters up to it count as letters, too
        low = letters + "".join(sorted({chr(c).lower() for c in range(0xA1, 0x250) if chr(c) != "İ" and ord(chr(c).lower()) > 0x24F}))
        self.cut = re.compile(rf"[{low}]+|'s|'t|'re|'ve|'m|'ll|'d|[{numbers}]|[^\s{low}{numbers}]+")
        self.fast = self.library.pre_tokenizer is not None and hasattr(self.library.model, "tokenize")
        self.fast = self.fast and all(self.encode(p) == self._whole(p) for p in _probes())
        self.parts.clear()

    def _whole(self, text: str) -> bytes:
        return _packed(self.library.encode(text, add_special_tokens=False).ids)

    def encode(self, text: str) -> bytes:
        if not self.fast or "<|" in text or "İ" in text or not self.simple.fullmatch(text):
            return self._whole(text)
        return b"".join(map(self.parts.__getitem__, text.lower().split()))

    def _spelt(self, part: str, known: SpeltParts) -> bytes:
        """The ids of a part that is not known, from those of its words."""
        if part.isalpha():
            return self._merged(part)
        # most parts are a word, or a word and one other character
        words = [part[:-1], part[-1]] if part[:-1].isalpha() else self.cut.findall(part)
        return b"".join([known[word] if word != part else self._merged(part) for word in words])

    def _merged(self, word: str) -> bytes:
        spelt = word if word.isascii() else word.encode().decode("latin-1").translate(_SPELLING)
        return _packed([t.id for t in self.library.model.tokenize(spelt)])


def _probes() -> list[str]:
    """Texts in which every simple character stands alone, in a word, in a number and beside punctuation."""
    span = [chr(c) for c in (*range(0x21, 0x7F), *range(0xA1, 0x250)) if c != 0xAD and chr(c) != "İ"]
    words = "The don't we'll I'm they've 're 'S it'd 1234 12ab ab12 a1b2 x--y ...! snake_case CamelCase e-mail (see) \"so\" 3.14 $5,000 ÀÉÎõü straße"
    return [words, " " + words + " ", words.replace(" ", "\n\t  "), " ".join(span), *(" ".join(f"{a}{c}{b}" for c in span) for a, b in (("a", "b"), ("1", "2"), ("", "s"), ("'", "'"), (".", "?")))]


#: The encoder of a worker process, which serves many tasks one after the other: (vocabulary, its modification time) and the encoder.
_KEPT: list[tuple[tuple[str, float], WordEncoder]] = []


def encoder_of(path: str) -> WordEncoder:
    """This process's encoder of a vocabulary, so that tasks after the first know the words already (CACHED_WORDS at most)."""
    key = path, os.path.getmtime(path)
    if not _KEPT or _KEPT[0][0] != key:
        _KEPT[:] = [(key, WordEncoder(path))]
    return _KEPT[0][1]


def _packed(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


def pack(
    docs: DataFrame,
    tokenizer_path: str,
    *,
    capacity: int = CAPACITY,
    open_bins: int = OPEN_BINS,
    terminator: int = 0,
    id_col: str = "doc_id",
    text_col: str = "text",
    emit_ids: bool = True,
) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset and, if asked, the ids.

    ``ids`` holds little-endian unsigned 32-bit ids. Sequence numbers are unique
    over all tasks; within a sequence the offsets are gapless from 0.
    """
    end = terminator.to_bytes(4, "little")

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(tokenizer_path)
        bins = OpenBins(capacity, open_bins, TaskContext.get().partitionId() << 36)
        for batch in (whole.slice(a, 1024) for whole in batches for a in range(0, whole.num_rows, 1024)):
            keys, texts = batch.column(0).to_pylist(), batch.column(1)
            rows: list[tuple] = []
            for key, text in zip(keys, texts, strict=True):
                value = text.as_py()
                ids = encoder.encode(value) + end if value else end
                total = len(ids) // 4
                for piece, start in enumerate(range(0, total, capacity)):
                    length = min(capacity, total - start)
                    own = ids[4 * start : 4 * (start + length)]
                    number, offset = (bins.fresh(), 0) if length == capacity else bins.place(length)
                    rows.append((key, piece, start, length, zlib.crc32(own), number, offset, own if emit_ids else None))
            columns = list(zip(*rows, strict=True)) if rows else [()] * 8
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "ids"]
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, k) for c, k in zip(columns, kinds, strict=True)][: 8 if emit_ids else 7],
                names[: 8 if emit_ids else 7],
            )

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    source = docs.select(docs[id_col].cast("long"), docs[text_col])
    return arrow_map(source, packed, schema + (", ids binary" if emit_ids else ""))
