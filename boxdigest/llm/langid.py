"""Language identification: script ranges narrow the candidates, Viterbi labels spans.

Training counts character bigrams and trigrams (with word ends) per language on a
documented, bounded sample of labelled rows; counts are made by the executors and
summed by Spark, so the driver only sees the model. A word's score for a language is
its n-grams' log-likelihood. The script of a word (fixed code point ranges) leaves
only the languages that use it; if none does, the word says nothing. A path through
the words that pays ``penalty`` for each switch of language gives the spans.

Most texts are in one language. For them the best path is proved without a word by
word pass: let gains be measured against the overall best language. If no stretch of
words gains more than the penalty in another language, a path that keeps the best
language somewhere can't win by leaving it; if the best beginning and the best end
together gain no more than the penalty, neither can a path that never uses it.

Defined results: null texts, texts without a letter and all texts of an untrained
model are ``und`` with score 0; ties go to the language that is first by name;
repeated rows get equal results; an empty table gives no rows; extra columns are
left out.
"""

from __future__ import annotations

import bisect
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxdigest.llm.common import arrow_map

UNDETERMINED = "und"
BUCKET_BITS = 15
SAMPLE_PER_LANGUAGE = 1500
PENALTY = 15.0
WORST = 12.0
SCRIPT_SHARE = 0.01
CACHED_WORDS = 150_000

#: First code points of the ranges of common scripts (others count as one script, 0).
SCRIPTS = [
    (0x0000, 1), (0x0370, 2), (0x0400, 3), (0x0530, 4), (0x0590, 5), (0x0600, 6), (0x0700, 0), (0x0900, 7),
    (0x0980, 8), (0x0A00, 0), (0x0B80, 9), (0x0C00, 0), (0x0E00, 10), (0x0E80, 0), (0x10A0, 11), (0x1100, 12),
    (0x1200, 0), (0x1E00, 1), (0x1F00, 2), (0x2000, 0), (0x3040, 13), (0x3100, 0), (0x3400, 14), (0xA000, 0),
    (0xAC00, 12), (0xD7B0, 0), (0xF900, 14), (0xFB00, 1), (0xFB13, 0),
]
_FIRST = [a for a, _ in SCRIPTS]
N_SCRIPTS = 1 + max(s for _, s in SCRIPTS)
LETTERS = re.compile(r"[^\W\d_]+")


def script_of(letter: str) -> int:
    return SCRIPTS[bisect.bisect_right(_FIRST, ord(letter)) - 1][1]


def words_of(text: str) -> list[str]:
    found = LETTERS.findall(text.lower())
    return found if all(map(str.isalpha, found)) else [w for w in found if any(map(str.isalpha, w))]


def _grams(words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Buckets of the bigram and the trigram that start at each character of the words, which of them
    lie within one word, and where each word starts."""
    codes = np.frombuffer("".join([f"\x02{w}\x03" for w in words]).encode("utf-32-le", "surrogatepass"), np.uint32)
    lengths = np.fromiter((len(w) + 2 for w in words), np.int64, len(words))
    ends = np.cumsum(lengths)
    starts = ends - lengths
    c0 = codes.astype(np.uint32)
    c1, c2 = np.append(c0[1:], np.uint32(0)), np.append(c0[2:], np.zeros(2, np.uint32))
    pair = c0 * np.uint32(2654435761) + c1 * np.uint32(2246822519)
    triple = pair * np.uint32(31) + c2 * np.uint32(3266489917) + np.uint32(374761393)
    mixed = np.stack([pair, triple])
    mixed ^= mixed >> np.uint32(15)
    mixed *= np.uint32(0x2C1B3C6D)
    within = np.ones((2, len(codes)), bool)
    within[:, ends - 1] = False
    within[1, ends - 2] = False
    return (mixed >> np.uint32(32 - BUCKET_BITS)).astype(np.int64), within, starts


@dataclass
class Model:
    """languages (sorted), log-likelihoods by bucket and language, and which scripts each language uses."""

    languages: list[str]
    scores: np.ndarray
    scripts: np.ndarray
    penalty: float = PENALTY

    def word_scores(self, words: list[str]) -> np.ndarray:
        """Scores (words x languages) relative to the best language of each word, at least -WORST."""
        grams, within, starts = _grams(words)
        values = self.scores[grams[0]] * within[0][:, None] + self.scores[grams[1]] * within[1][:, None]
        total = np.add.reduceat(values, starts, axis=0)
        use = self.scripts[:, [script_of(w[0]) for w in words]].T
        some = use.any(axis=1, keepdims=True)
        total = np.where(use | ~some, total, -np.inf)
        total = np.maximum(total - total.max(axis=1, keepdims=True), -WORST)
        return np.where(some, total, 0.0)

    def path(self, scores: np.ndarray) -> np.ndarray:
        """The best language of each word."""
        total = scores.sum(axis=0)
        best = int(np.argmax(total))
        if len(self.languages) == 1:
            return np.zeros(len(scores), np.int64)
        gain = np.zeros((len(scores) + 1, scores.shape[1]), scores.dtype)
        np.cumsum(scores - scores[:, [best]], axis=0, out=gain[1:])
        low = np.minimum.accumulate(gain, axis=0)
        outer = gain.max() + (gain[-1] - low[-1]).max()
        if outer <= self.penalty and (gain - low).max() <= self.penalty:
            return np.full(len(scores), best)
        return self._viterbi(scores)

    def _viterbi(self, scores: np.ndarray) -> np.ndarray:
        n, k = scores.shape
        came = np.empty((n, k), np.int32)
        stay = np.arange(k)
        value = scores[0].copy()
        for i in range(1, n):
            top = int(np.argmax(value))
            switch = value[top] - self.penalty > value
            came[i] = np.where(switch, top, stay)
            value = np.maximum(value, value[top] - self.penalty) + scores[i]
        labels = np.empty(n, np.int64)
        labels[-1] = int(np.argmax(value))
        for i in range(n - 1, 0, -1):
            labels[i - 1] = came[i, labels[i]]
        return labels

    def label(self, words: list[str], scores: np.ndarray) -> tuple[str, float, list[tuple[int, int, str]]]:
        """(language, share of the letters in it, spans of words) of a text from its words' scores."""
        if not words:
            return UNDETERMINED, 0.0, []
        labels = self.path(scores)
        if labels[0] == labels[-1] and (labels == labels[0]).all():
            lang = self.languages[labels[0]]
            return lang, 1.0, [(0, len(words), lang)]
        letters = np.bincount(labels, np.fromiter(map(len, words), float, len(words)), len(self.languages))
        best = int(np.argmax(letters))
        cuts = np.flatnonzero(np.diff(labels)) + 1
        spans = [
            (int(a), int(b), self.languages[labels[a]])
            for a, b in zip(np.r_[0, cuts], np.r_[cuts, len(words)], strict=True)
        ]
        return self.languages[best], float(letters[best] / letters.sum()), spans


class WordTable:
    """Scores of the words seen lately, at most ``limit`` before a fresh start."""

    def __init__(self, model: Model, limit: int = CACHED_WORDS):
        self.model, self.limit = model, limit
        self.rows: dict[str, int] = {}
        self.scores = np.empty((1024, len(model.languages)), np.float32)

    def label_all(self, texts: list[str | None]) -> list[tuple[str, float, list[tuple[int, int, str]]]]:
        cut = [words_of(t) if t and self.model.languages else [] for t in texts]
        if len(self.rows) > self.limit:
            self.rows.clear()
        rows = self.rows
        new = [w for w in dict.fromkeys(w for words in cut for w in words) if w not in rows]
        for start in range(0, len(new), 20_000):
            some = new[start : start + 20_000]
            at = len(rows)
            while at + len(some) > len(self.scores):
                self.scores = np.concatenate([self.scores, np.empty_like(self.scores)])
            self.scores[at : at + len(some)] = self.model.word_scores(some)
            rows.update(zip(some, range(at, at + len(some)), strict=True))
        return [self.model.label(words, self.scores[[rows[w] for w in words]] if words else self.scores[:0]) for words in cut]


def training_rows(docs: DataFrame, allowed: Column, per_language: int = SAMPLE_PER_LANGUAGE) -> DataFrame:
    """About ``per_language`` labelled rows of each language, chosen by a hash of id and text, so that rows without
    an id or with a repeated one are not chosen together. Equal rows are."""
    labelled = docs.where(docs["lang"].isNotNull() & allowed)
    counts = {r["lang"]: r["count"] for r in labelled.groupBy("lang").count().collect()}  # a row for each language
    if not counts:
        return labelled.select("lang", "text")
    share = F.create_map(*[F.lit(x) for lang, n in sorted(counts.items()) for x in (lang, min(1.0, per_language / n))])
    u = F.shiftrightunsigned(F.xxhash64("doc_id", "text"), 11).cast("double") / float(1 << 53)
    return labelled.where(u < F.element_at(share, F.col("lang"))).select("lang", "text")


def train(rows: DataFrame, penalty: float = PENALTY) -> Model:
    """A model from labelled rows (lang, text): the executors count, Spark sums, the driver gets the sums."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams: dict[str, np.ndarray] = {}
        scripts: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                words = words_of(text or "")
                if words:
                    buckets, within, _ = _grams(words)
                    held = np.bincount(buckets[within], minlength=1 << BUCKET_BITS)
                    grams[lang] = grams.get(lang, 0) + held
                    own = np.bincount([script_of(w[0]) for w in words], minlength=N_SCRIPTS)
                    scripts[lang] = scripts.get(lang, 0) + own
        for lang, held in grams.items():
            both = np.concatenate([held, scripts[lang]])
            at = np.flatnonzero(both)
            yield pa.RecordBatch.from_arrays(
                [pa.array([lang] * len(at)), pa.array(at.astype(np.int32)), pa.array(both[at].astype(np.int64))],
                ["lang", "bucket", "n"],
            )

    sums = arrow_map(rows, counted, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    got = sums.toPandas()  # languages x buckets at most
    languages = sorted(got["lang"].unique())
    counts = np.zeros((len(languages), (1 << BUCKET_BITS) + N_SCRIPTS))
    for i, lang in enumerate(languages):
        own = got[got["lang"] == lang]
        counts[i, own["bucket"]] = own["n"]
    held, scripts = counts[:, : 1 << BUCKET_BITS], counts[:, 1 << BUCKET_BITS :]
    scores = np.log((held + 0.5) / (held.sum(axis=1, keepdims=True) + 0.5 * (1 << BUCKET_BITS)))
    used = scripts >= SCRIPT_SHARE * np.maximum(1, scripts.sum(axis=1, keepdims=True))
    return Model(list(languages), scores.T.copy(), used, penalty)


def label_documents(docs: DataFrame, model: Model, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred, score, and spans array<struct<first, last, lang>> (last is exclusive) by words."""

    def labelled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = WordTable(model)
        span = pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64()), ("lang", pa.string())]))
        for batch in (whole.slice(a, 256) for whole in batches for a in range(0, whole.num_rows, 256)):
            found = table.label_all(batch.column(1).to_pylist())
            spans = [[dict(zip(("first", "last", "lang"), s, strict=True)) for s in f[2]] for f in found]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64()), pa.array(spans, span)],
                ["doc_id", "lang_pred", "score", "spans"],
            )

    source = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"))
    return arrow_map(
        source, labelled, "doc_id long, lang_pred string, score double, spans array<struct<first:bigint,last:bigint,lang:string>>"
    )


def fold(doc_id: Column) -> Column:
    """The remainder by 4 of the checksum of an id's text; remainder 2 is held out."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 4


def identify(docs: DataFrame, per_language: int = SAMPLE_PER_LANGUAGE) -> DataFrame:
    """Trains on the rows that are not held out and labels every row."""
    model = train(training_rows(docs, fold(docs["doc_id"]) != 2, per_language))
    return label_documents(docs, model).select(
        "doc_id", (fold(F.col("doc_id")) == 2).alias("held_out"), "lang_pred", "score", "spans"
    )


def spoken(docs: DataFrame, least: float, *, per_language: int = SAMPLE_PER_LANGUAGE, text_col: str = "text") -> DataFrame:
    """The rows of docs, with all columns, in which one language holds this share of the letters: each row by its own text."""
    model = train(training_rows(docs, fold(docs["doc_id"]) != 2, per_language))
    at = docs.columns.index(text_col)

    def kept(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = WordTable(model)
        for batch in (whole.slice(a, 256) for whole in batches for a in range(0, whole.num_rows, 256)):
            found = table.label_all(batch.column(at).to_pylist())
            yield batch.filter(pa.array([f[0] != UNDETERMINED and f[1] >= least for f in found], pa.bool_()))

    return arrow_map(docs, kept, docs.schema)
