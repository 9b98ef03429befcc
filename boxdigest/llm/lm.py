"""Pseudo-likelihood of documents under a bidirectional window network, trained in numpy.

The vocabulary is every word of the corpus. The most frequent words have classes of
their own, all others share classes by hash. The network sees the classes of two words
on either side (never the word itself), one hidden layer, and predicts the class of
the word between them; the word's share of its class, from the counts of the whole
corpus, makes the class's probability the word's. A class counts one more for all words
the corpus does not have.

Beside the network there is a memory of what stands between two words that the network
can't tell from others, since they have no classes of their own: for each of these
contexts (the word before and the word after) the words seen
there in the whole corpus are counted, without the token in question itself. With c
tokens of the word and d words among n tokens left, its probability becomes
(c + d p) / (n + d), where p is the network's. Passages that the corpus has more than
once so score high, whichever of them is scored. The sum of the log-probabilities of
all words scores a document.

What is gathered from the corpus grows with it: word counts and the memory cover every
document, and after a start on a bounded sample of windows every shard of documents
trains a copy on all of its windows, each once; the copies are averaged by Spark, number
by number, so the driver gets one network whatever the input's size. Shards, their order
and all draws follow from hashes of ids and texts, not from how rows are split. Scoring
tasks hold the counts of the most frequent words; the rest of the vocabulary stays
distributed and is joined. Its words have their part in the memory, too: how often they
stand in a context is counted like for all words, and only what depends on their share of
the class (a word that stands there more than once) waits for the join.

Defined results: null, empty and wordless texts have no tokens, log-probability 0 and
score 0; repeated rows get equal results; an empty table gives no rows; extra columns
are left out.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from boxdigest.llm.common import arrow_map, checkpointed
from boxdigest.llm.components import heavy_keys, joined_evenly
from boxdigest.llm.lshforest import mixed, word_hashes, word_hashes_of

FREQUENT, SHARED = 160, 32
EMBED, HIDDEN = 16, 24
START_WINDOWS, START_STEPS = 100_000, 1500
#: Windows of a shard, which one copy of the network is trained on.
SHARD_TOKENS = 1 << 20
#: Counts of up to so many words (16 bytes each) are sent to all tasks; those of the rest are joined.
HELD_WORDS = 1 << 19
#: Contexts with more than one token in so many (and so many tokens at least) are counted apart.
HEAVY_PART, HEAVY_LEAST = 256, 2000
BATCH, RATE = 512, 2.0
#: Tokens that are counted together before Spark adds up.
SLICE_TOKENS = 1 << 20
PIECE = 1 << 12
SAFE = 60.0
#: Tokens of a part of the corpus's contexts, which one task compares (some 100 bytes for each that the memory holds).
PART_TOKENS = 1 << 20
#: Tokens of a row of lists.
ASKED = 1 << 12
#: Bits of a row's place in its block; what the memory adds to a block's documents meets in one task.
BLOCK_BITS = 14


class Classes:
    """Word hashes to classes 0..n-1; ``n`` itself stands beyond the ends of a text."""

    def __init__(self, frequent: np.ndarray, shared: int = SHARED):
        self.sorted = np.sort(frequent.astype(np.uint64))
        self.shared = shared
        self.n = len(self.sorted) + shared
        self.flag = np.zeros(1 << 16, bool)
        self.flag[(self.sorted >> np.uint64(48)).astype(np.int64)] = True
        #: counted words of shared classes, their log counts, and the log of each class's count (0 for own classes)
        self.words, self.log_n, self.log_class = np.empty(0, np.uint64), np.empty(0), np.zeros(self.n)
        #: (bits of an unsigned hash that are left out, first word of each bucket of the other bits), made by each task
        self.buckets: tuple[np.uint64, np.ndarray] | None = None
        #: (word, log_n) of the words that tasks do not hold
        self.rest: DataFrame | None = None
        #: tokens of all documents, and the contexts that very many of them share
        self.tokens, self.heavy = 0, []

    def __getstate__(self) -> dict:
        return self.__dict__ | {"rest": None, "buckets": None}

    def _places(self, some: np.ndarray) -> np.ndarray:
        """``np.searchsorted`` of hashes in the counted words, from the first word of a bucket on: hashes are even, so buckets hold few."""
        if self.buckets is None:
            bits = max(1, (len(self.words) - 1).bit_length())
            shift = np.uint64(64 - bits)
            sizes = np.bincount((self.words >> shift).astype(np.int64), minlength=1 << bits)
            self.buckets = shift, np.cumsum(sizes) - sizes
        shift, first = self.buckets
        place, last = first[(some >> shift).astype(np.int64)], len(self.words) - 1
        at = np.flatnonzero(self.words[np.minimum(place, last)] < some)
        while len(at):
            place[at] += 1
            at = at[place[at] <= last]
            at = at[self.words[place[at]] < some[at]]
        return place

    def within(self, hashes: np.ndarray, found: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(log share of each word in its class, a word that is not held counted once; which words are not held)."""
        share, shared = -self.log_class[found], np.flatnonzero(found >= len(self.sorted))
        if not len(self.words):
            return share, shared
        some = hashes[shared]
        place = np.minimum(self._places(some), len(self.words) - 1)
        same = self.words[place] == some
        share[shared[same]] += self.log_n[place[same]]
        return share, shared[~same]

    def of(self, hashes: np.ndarray) -> np.ndarray:
        found = (hashes % np.uint64(self.shared)).astype(np.int64) + len(self.sorted)
        at = np.flatnonzero(self.flag[(hashes >> np.uint64(48)).astype(np.int64)])
        if len(at) and len(self.sorted):
            some = hashes[at]
            place = np.minimum(np.searchsorted(self.sorted, some), len(self.sorted) - 1)
            same = self.sorted[place] == some
            found[at[same]] = place[same]
        return found


def windows(texts: list[str | None], classes: Classes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(classes of all tokens with two end marks around each text, places of the tokens, which text each is of)."""
    return laid_out([classes.of(h) for h in hashed(texts)], classes.n)


def hashed(texts: list[str | None]) -> list[np.ndarray]:
    return word_hashes_of([t or "" for t in texts])


def laid_out(ids: list[np.ndarray], end: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """:func:`windows` of the texts' classes."""
    ends = np.full(2, end, ids[0].dtype if ids else np.int64)
    line = np.concatenate([ends, *(part for x in ids for part in (x, ends))])
    lengths = np.fromiter(map(len, ids), np.int64, len(ids))
    first = 2 + np.cumsum(lengths + 2) - (lengths + 2)
    owner = np.repeat(np.arange(len(ids)), lengths)
    place = np.arange(int(lengths.sum())) - np.repeat(np.cumsum(lengths) - lengths, lengths) + np.repeat(first, lengths)
    return line, place, owner


#: Stands for the words beyond the ends of a text.
_END = np.uint64(0x5851F42D4C957F2D)


def contexts(hashes: list[np.ndarray]) -> np.ndarray:
    """A hash of the word before and the word after each token of the texts."""
    if not hashes:
        return np.empty(0, np.uint64)
    line, place, _ = laid_out(hashes, _END)
    return around(line, place)


def around(line: np.ndarray, place: np.ndarray) -> np.ndarray:
    """:func:`contexts` of words that are laid out."""
    return mixed(line[place - 1] * np.uint64(0x9E3779B97F4A7C15) + line[place + 1] * np.uint64(0xC2B2AE3D27D4EB4F) + np.uint64(1))


def remembered(context: np.ndarray) -> np.ndarray:
    """Which contexts have a memory, as far as they themselves decide it: all."""
    return np.ones(len(context), bool)


SIDES = (-2, -1, 1, 2)


def _class_sums(of: np.ndarray, rows: np.ndarray, n: int) -> np.ndarray:
    """Sums of rows by their class."""
    width = rows.shape[1]
    at = np.arange(n * width).reshape(n, width).take(of, axis=0)
    return np.bincount(at.ravel(), rows.ravel(), n * width).reshape(n, width).astype(np.float32)


class Network:
    """Parameters as float32 arrays: embeddings, one input matrix for each side place, biases and output."""

    SHAPES = ("embed", "inner", "bias", "outer", "prior")

    def __init__(self, n: int, seed: int = 11):
        rng = np.random.Generator(np.random.PCG64(seed))
        self.embed = rng.normal(0, 0.3, (n + 1, EMBED)).astype(np.float32)
        self.inner = rng.normal(0, 0.3, (len(SIDES), EMBED, HIDDEN)).astype(np.float32)
        self.bias = np.zeros(HIDDEN, np.float32)
        self.outer = rng.normal(0, 0.1, (HIDDEN, n)).astype(np.float32)
        self.prior = np.zeros(n, np.float32)

    def flat(self) -> np.ndarray:
        return np.concatenate([getattr(self, s).ravel() for s in self.SHAPES])

    def filled(self, values: np.ndarray) -> Network:
        at = 0
        for s in self.SHAPES:
            old = getattr(self, s)
            setattr(self, s, values[at : at + old.size].astype(np.float32).reshape(old.shape))
            at += old.size
        return self

    def _hidden(self, line: np.ndarray, place: np.ndarray, tables: list[np.ndarray]) -> np.ndarray:
        total = tables[0].take(line[place + SIDES[0]], axis=0)
        for table, side in zip(tables[1:], SIDES[1:], strict=True):
            total += table.take(line[place + side], axis=0)
        total += self.bias
        return np.tanh(total, out=total)

    def tables(self) -> list[np.ndarray]:
        return [self.embed @ m for m in self.inner]

    def _bounded(self) -> bool:
        """Whether exponentials of the scores can't overflow, so that they need no shift."""
        return float((np.abs(self.outer).sum(axis=0) + np.abs(self.prior)).max()) < SAFE

    def step(self, line: np.ndarray, place: np.ndarray, rate: float) -> None:
        """One gradient step on the tokens at these places.

        Probabilities are never written out: their row sums scale the narrow side of each product.
        """
        want, n = line[place], len(place)
        seen = line[place[:, None] + np.array(SIDES)]
        shown, inner = self.embed.take(seen, axis=0).reshape(n, -1), self.inner.reshape(-1, HIDDEN)
        wide = np.ones((n, HIDDEN + 1), np.float32)
        hidden = shown @ inner
        hidden += self.bias
        wide[:, :HIDDEN] = np.tanh(hidden, out=hidden)
        e = wide @ np.vstack([self.outer, self.prior])
        if not self._bounded():
            e -= e.max(axis=1, keepdims=True)
        np.exp(e, out=e)
        sums = e @ np.ones(e.shape[1], np.float32)
        e[np.arange(n), want] -= sums
        share = (1 / (n * sums))[:, None]
        back = (e @ self.outer.T) * share
        back *= 1 - hidden * hidden
        grad = (e.T @ (wide * share)).T  # faster than its transpose
        at_input = (back @ inner.T).reshape(-1, EMBED)
        self.outer -= rate * grad[:HIDDEN]
        self.prior -= rate * grad[HIDDEN]
        self.bias -= rate * back.sum(axis=0)
        self.inner -= (rate * (shown.T @ back)).reshape(self.inner.shape)
        self.embed -= rate * _class_sums(seen.ravel(), at_input, len(self.embed))

    def train(self, line: np.ndarray, place: np.ndarray, steps: int, rng: np.random.Generator, rate: float = RATE) -> int:
        """Gradient steps on random batches; returns the number of tokens used."""
        if len(place):
            for i in range(steps):
                self.step(line, place[rng.integers(0, len(place), BATCH)], rate * (1 - 0.9 * i / max(1, steps)))
        return steps * BATCH * bool(len(place))

    def sweep(self, line: np.ndarray, place: np.ndarray, rng: np.random.Generator, rate: float) -> int:
        """Gradient steps on batches that hold each of these tokens once; returns their number."""
        mixed = rng.permutation(place)
        for i in range(0, len(mixed), BATCH):
            self.step(line, mixed[i : i + BATCH], rate)
        return len(mixed)

    def log_probabilities(self, line: np.ndarray, place: np.ndarray) -> np.ndarray:
        """The log-probability of each token given both sides."""
        tables = self.tables()
        safe = self._bounded()
        out, top = np.empty(len(place)), np.vstack([self.outer, self.prior])
        ones = np.ones(top.shape[1], np.float32)
        for start in range(0, len(place), PIECE):
            some = place[start : start + PIECE]
            wide = np.ones((len(some), HIDDEN + 1), np.float32)
            wide[:, :HIDDEN] = self._hidden(line, some, tables)
            logits = wide @ top
            if not safe:
                logits -= logits.max(axis=1, keepdims=True)
            chosen = logits[np.arange(len(some)), line[some]]
            out[start : start + PIECE] = chosen - np.log(np.exp(logits, out=logits) @ ones)
        return out


def token_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(kind, key, n) over all documents: words (kind 0), and contexts of the memory that may be heavy (kind 1).

    A heavy context has more than one token in HEAVY_PART of all; less than 1 / (4 HEAVY_PART) of them
    can stand in slices where it has less than that share, and these are left out here.
    """

    def slice_counts(found: list[np.ndarray]) -> pa.RecordBatch:
        context = contexts(found)
        bins = (context >> np.uint64(48)).astype(np.int64)
        many = np.bincount(bins, minlength=1 << 16) * 4 * HEAVY_PART >= len(context)  # a bin has all tokens of its contexts
        several, m = np.unique(context[many[bins]], return_counts=True)
        often = m * 4 * HEAVY_PART >= len(context)
        values, n = np.unique(np.concatenate(found), return_counts=True)
        kind = np.repeat(np.array([0, 1], np.int8), [len(values), int(often.sum())])
        return pa.RecordBatch.from_arrays(
            [pa.array(kind), pa.array(np.r_[values, several[often]].view(np.int64)), pa.array(np.r_[n, m[often]].astype(np.int64))], ["kind", "key", "n"]
        )

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found, size = [], 0
        for batch in batches:
            for start in range(0, batch.num_rows, 512):
                found += hashed(batch.column(0).slice(start, 512).to_pylist())
                size += sum(map(len, found[-512:]))
                if size >= SLICE_TOKENS:
                    yield slice_counts(found)
                    found, size = [], 0
        if size:
            yield slice_counts(found)

    source = docs.select(docs[text_col].alias("text"))
    return arrow_map(source, counted, "kind byte, key long, n long").groupBy("kind", "key").agg(F.sum("n").alias("n"))


def fit_classes(docs: DataFrame, frequent: int = FREQUENT, text_col: str = "text") -> tuple[Classes, np.ndarray]:
    """The classes with the words' counts, and the logarithm of each class's share of all words of all documents."""
    every = checkpointed(token_counts(docs, text_col))
    counts = every.where("kind = 0").select(F.col("key").alias("word"), "n")
    total = counts.agg(F.sum("n")).first()[0] or 0
    top = counts.orderBy(F.desc("n"), "word").limit(frequent).collect()  # a top-k report
    classes = Classes(np.array([r["word"] for r in top], np.int64).view(np.uint64))
    least = max(HEAVY_LEAST, total * 3 // (4 * HEAVY_PART))
    classes.tokens, classes.heavy = total, [r["key"] for r in every.where(f"kind = 1 and n > {least}").collect()]  # HEAVY_PART * 4 / 3 at most
    held = np.ones(classes.n)
    for r in top:
        held[classes.of(np.array([r["word"]], np.int64).view(np.uint64))] = r["n"] + 1.0
    others = counts.where(~F.col("word").isin([r["word"] for r in top]))
    # a remainder of the unsigned hash
    high, low = F.shiftrightunsigned("word", 32), F.col("word").bitwiseAND((1 << 32) - 1)
    by_class = others.groupBy(((high % SHARED * ((1 << 32) % SHARED) + low) % SHARED).alias("c")).agg(F.sum("n").alias("n"))
    for r in by_class.collect():  # a row for each shared class
        held[len(top) + r["c"]] = r["n"] + 1.0
    classes.log_class[len(top) :] = np.log(held[len(top) :])
    least, seen = 1, 0
    for r in others.groupBy(F.floor(F.log2("n") + 1e-9).alias("b")).count().orderBy(F.desc("b")).collect():  # 63 rows at most
        seen += r["count"]
        if seen > HELD_WORDS:
            least = 1 << (r["b"] + 1)
            break
    known = others.where(F.col("n") >= least).toPandas()  # HELD_WORDS rows at most
    words = known["word"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(words)
    classes.words, classes.log_n = words[order], np.log(known["n"].to_numpy(float)[order])
    if least > 1:
        classes.rest = others.where(F.col("n") < least).select("word", F.log("n").alias("log_n"))
    return classes, np.log(held / held.sum())


def width_of(classes: Classes) -> type:
    """The type that holds a class in a line."""
    return np.uint8 if classes.n <= 256 else np.uint16


def class_lines(docs: DataFrame, classes: Classes, id_col: str, text_col: str) -> DataFrame:
    """(h, g, line): two hashes of each document's id and text, and the classes of its words, in :func:`width_of` bytes each."""
    width = width_of(classes)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for start in range(0, whole.num_rows, 512):
                batch = whole.slice(start, 512)
                found = hashed(batch.column(2).to_pylist())
                ends = np.cumsum([0, *map(len, found)]).astype(np.int32) * np.dtype(width).itemsize
                ids = classes.of(np.concatenate(found)).astype(width)
                lines = pa.Array.from_buffers(pa.binary(), len(found), [None, pa.py_buffer(ends), pa.py_buffer(ids)])
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), lines], ["h", "g", "line"])

    named = [docs[id_col].cast("long"), docs[text_col]]
    source = docs.select(F.xxhash64(*named).alias("h"), F.xxhash64(F.lit(1), *named).alias("g"), docs[text_col].alias("text"))
    return arrow_map(source, cut, "h long, g long, line binary")


def start_windows(lines: DataFrame, classes: Classes, wanted: int = START_WINDOWS) -> np.ndarray:
    """About ``wanted`` windows (rows of two classes, a token, two classes), drawn by the documents' hashes; equal documents count once."""
    share, end, width = min(1.0, wanted / max(1, classes.tokens)), classes.n, width_of(classes)
    drawn_below = np.uint64(min(int(share * 2.0**64), (1 << 64) - 1))

    def drawn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = [np.frombuffer(line.as_py(), width) for line in batch.column(2)]
            line, place, owner = laid_out([x.astype(np.int32) for x in ids], end)
            h = batch.column(0).to_numpy()
            at = np.arange(len(place)) - np.searchsorted(owner, np.arange(len(ids)))[owner]
            of = np.flatnonzero(mixed(mixed(h.view(np.uint64))[owner] + at.astype(np.uint64)) <= drawn_below)
            if len(of):
                columns = [h[owner[of]], at[of], *(line[place[of] + i] for i in range(-2, 3))]
                yield pa.RecordBatch.from_arrays([pa.array(v.astype(np.int64)) for v in columns], ["h", "at", *"abcde"])

    found = arrow_map(lines, drawn, "h long, at long, a long, b long, c long, d long, e long").distinct().toPandas()
    return found.sort_values(["h", "at"])[list("abcde")].to_numpy(np.int64)


def fit(docs: DataFrame, *, frequent: int = FREQUENT, id_col: str = "doc_id", text_col: str = "text", shard_tokens: int = SHARD_TOKENS) -> tuple[Classes, Network]:
    classes, prior = fit_classes(docs, frequent, text_col)
    lines = checkpointed(class_lines(docs, classes, id_col, text_col))
    seen = start_windows(lines, classes)
    network = Network(classes.n)
    network.prior = prior.astype(np.float32)
    network.train(seen.ravel(), 2 + 5 * np.arange(len(seen)), START_STEPS, np.random.Generator(np.random.PCG64(3)))
    begun, end, width = network.flat(), classes.n, width_of(classes)
    shards = max(1, -(-classes.tokens // shard_tokens))

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, used = np.zeros(len(begun)), 0
        own, rng, now, waiting, size = None, None, None, [], 0

        def trained() -> int:
            line, place, _ = laid_out(waiting, end)
            return own.sweep(line, place, rng, RATE / 4)

        def closed() -> int:
            nonlocal total
            n = tokens + (trained() if waiting else 0)
            total += own.flat().astype(np.float64) * n
            return n

        tokens = 0
        for batch in batches:
            for shard, line in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if shard != now:
                    if own is not None:
                        used += closed()
                    own, rng, now = Network(end).filled(begun), np.random.Generator(np.random.PCG64(int(shard))), shard
                    waiting, size, tokens = [], 0, 0
                waiting.append(np.frombuffer(line.as_py(), width).astype(np.int64))
                size += len(waiting[-1])
                if size >= 1 << 15:
                    tokens += trained()
                    waiting, size = [], 0
        if own is not None:
            used += closed()
        if used:
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.arange(len(total), dtype=np.int32)), pa.array(total), pa.array(np.full(len(total), used, np.int64))], ["k", "v", "used"]
            )

    dealt = lines.select(F.pmod("h", F.lit(shards)).alias("shard"), "line", "g").repartition("shard").sortWithinPartitions("shard", "g", "line")
    sums = (
        arrow_map(dealt.select("shard", "line"), local, "k int, v double, used long")
        .groupBy("k")
        .agg((F.sum("v") / F.sum("used")).alias("v"))
        .orderBy("k")
        .toPandas()  # one network
    )
    return classes, network.filled(sums["v"].to_numpy()) if len(sums) == len(begun) else network


def score(docs: DataFrame, classes: Classes, network: Network, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_tokens, logprob (sum over the tokens), score (mean over the tokens)."""
    rest, rest_known, heavy = classes.rest, classes.rest is not None, np.sort(np.array(classes.heavy, np.int64).view(np.uint64))
    parts, held = max(1, -(-classes.tokens // PART_TOKENS)), len(classes.sorted)

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = TaskContext.get().partitionId() << 33  # rows are numbered within their task
        for whole in (b.slice(a, 1024) for b in batches for a in range(0, b.num_rows, 1024)):
            light = []
            for start in range(0, whole.num_rows, 128):
                batch = whole.slice(start, 128)
                rows, hashes = batch.num_rows, hashed(batch.column(1).to_pylist())
                words = np.concatenate(hashes)
                line, place, owner = laid_out(hashes, _END)
                context, ids = around(line, place), classes.of(words)
                line = np.full(len(line), classes.n)
                line[place] = ids
                share, missing = classes.within(words, ids)
                base = network.log_probabilities(line, place) + share
                shared = (line >= held) & (line < classes.n)
                kept = remembered(context) & shared[place - 1] & shared[place + 1]
                rare = np.zeros(len(words), bool)
                rare[missing] = rest_known  # their base waits for the count of the word
                often = kept & np.isin(context, heavy) if len(heavy) else np.zeros(len(kept), bool)
                at, apart = np.flatnonzero(often), np.flatnonzero(kept & ~often)
                word = (words >> np.uint64(32)).astype(np.uint32)
                light.append((context[apart], words[apart], base[apart].astype(np.float32), (owner[apart] + start).astype(np.uint16), rare[apart]))
                number = first + start + np.arange(rows)
                yield _rows(
                    rows, part=(number % parts).astype(np.int32), row_no=number, doc_id=batch.column(0), n_tokens=np.bincount(owner, minlength=rows).astype(np.int64), logprob=np.bincount(owner, base, rows),
                    rest=_listed(owner[missing], rows, words[missing].view(np.int64)), context=_listed(owner[at], rows, context[at].view(np.int64)),
                    word=_listed(owner[at], rows, word[at].view(np.int32)), base=_listed(owner[at], rows, base[at].astype(np.float32)),
                    whole=_listed(owner[at], rows, pa.array(words[at].view(np.int64), mask=~rare[at])),
                )
            if light:
                yield from _token_rows(*map(np.concatenate, zip(*light, strict=True)), parts, first)
            first += whole.num_rows

    def gained(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = []
        for batch in batches:
            packed = batch.column("packed")
            whole = batch.filter(packed.is_null()).drop_columns(["part", "packed", "low"])
            block = pa.array(whole.column("row_no").to_numpy() >> BLOCK_BITS)
            whole = whole.append_column("block", block)
            for c in ("gains", *_ASKED):
                whole = whole.append_column(c, pa.nulls(whole.num_rows, _GAINED[c][1]))
            yield whole
            some = batch.filter(packed.is_valid())
            for n, v, low in zip(some.column("row_no").to_pylist(), some.column("packed"), some.column("low"), strict=True):
                tokens = _unpacked(v.as_py(), n)
                met.append((*tokens, _NOT_RARE.repeat(len(tokens[0])) if low.as_py() is None else np.frombuffer(low.as_py(), np.uint32).astype(np.int64)))
        if met:
            context, word, base, row, low = map(np.concatenate, zip(*met, strict=True))
            met.clear()
            order, *counts = _token_counts(context, word)
            # what a word met once in its context gains does not depend on its base; a rare one that was met more often waits for its count
            later = (low[order] >= 0) & (counts[0] > 1)
            at = order[later]
            asked = [row[at], word[at].astype(np.int64) << 32 | low[at], base[at], *(v[later].astype(np.int64) for v in counts)]
            order, counts = order[~later], [v[~later] for v in counts]
            rows, gains = _row_gains(base[order], row[order], *counts)
            packed = _packed_gains(rows, gains)
            for start in range(0, len(packed), 256):
                few = packed[start : start + 256]
                yield _rows(len(few), _GAINED, block=np.array([k for k, _ in few], np.int64), gains=pa.array([v for _, v in few], pa.binary()))
            for start in range(0, len(asked[0]), ASKED):
                some = [v[start : start + ASKED] for v in asked]
                lists = {c: _listed(np.zeros(len(v), np.int64), 1, v) for c, v in zip(_ASKED, some, strict=True)}
                yield _rows(1, _GAINED, **lists)

    def added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, more = [], {}
        for batch in batches:
            gains = batch.column("gains")
            held.append(batch.filter(gains.is_null()).drop_columns(["block", "gains"]))
            some = batch.filter(gains.is_valid())
            for block, value in zip(some.column("block").to_pylist(), some.column("gains"), strict=True):
                row, gain = _unpacked_gains(value.as_py())
                if block not in more:
                    more[block] = np.zeros(1 << BLOCK_BITS)
                more[block][row] += gain  # a row stands once in a value
        while held:
            batch = held.pop()
            number, logprob = batch.column("row_no").to_numpy(), batch.column("logprob").to_numpy().copy()
            block = number >> BLOCK_BITS
            for k in np.unique(block).tolist():
                if k in more:
                    at = block == k
                    logprob[at] += more[k][number[at] & ((1 << BLOCK_BITS) - 1)]
            yield batch.set_column(batch.schema.get_field_index("logprob"), "logprob", pa.array(logprob))

    source = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"))
    # light tokens of a context meet in one part; they are shuffled once, packed, and only gains of documents leave the task
    dealt = arrow_map(source, scored, ", ".join(f"{n} {t}" for n, (t, _) in _SCORED.items())).repartition(parts, "part")
    part = checkpointed(arrow_map(dealt, gained, ", ".join(f"{n} {t}" for n, (t, _) in _GAINED.items())))
    summed = part.where("asked_row IS NULL").select("block", "row_no", "doc_id", "n_tokens", "logprob", "gains").repartition("block")
    found, more = arrow_map(summed, added, "row_no long, doc_id long, n_tokens long, logprob double"), []
    waiting = part.where("asked_row IS NOT NULL").select(F.explode(F.arrays_zip(*_ASKED)).alias("t")).select(*(F.col(f"t.{c}").alias(n) for c, n in _ASKED.items()))
    part = part.where("gains IS NULL AND asked_row IS NULL")
    if classes.heavy:
        tokens = part.select("row_no", F.explode(F.arrays_zip("context", "word", "base", "whole")).alias("t")).select("row_no", "t.*")
        counted = memory_counts(tokens, classes.heavy)
        if rest is not None:
            counted = checkpointed(counted)
            later = F.col("whole").isNotNull() & (F.col("c") > 1)
            waiting = waiting.unionByName(counted.where(later).select("row_no", F.col("whole").alias("word"), "base", *(F.col(c).cast("long").alias(c) for c in "cdn")))
            counted = counted.where(~later)
        more.append(counted.select("row_no", _gain().alias("more")))
    if rest is not None:
        times = part.select("row_no", F.explode("rest").alias("word")).groupBy("row_no", "word").count()
        more.append(times.join(rest, "word").select("row_no", (F.col("count") * F.col("log_n")).alias("more")))
        # words that no document of the training has count once
        whole = waiting.join(rest, "word", "left").withColumn("base", F.col("base") + F.coalesce("log_n", F.lit(0.0)))
        more.append(whole.select("row_no", _gain().alias("more")))
    if more:
        sums = reduce(DataFrame.unionByName, more).groupBy("row_no").agg(F.sum("more").alias("more"))
        found = found.join(sums, "row_no", "left").withColumn("logprob", F.col("logprob") + F.coalesce("more", F.lit(0.0)))
    return found.select("doc_id", "n_tokens", "logprob").withColumn("score", F.col("logprob") / F.greatest("n_tokens", F.lit(1)))


_LISTS = {
    "rest": ("array<long>", pa.list_(pa.int64())), "context": ("array<long>", pa.list_(pa.int64())),
    "word": ("array<int>", pa.list_(pa.int32())), "base": ("array<float>", pa.list_(pa.float32())), "whole": ("array<long>", pa.list_(pa.int64())),
}
_DOCUMENT = {"row_no": ("long", pa.int64()), "doc_id": ("long", pa.int64()), "n_tokens": ("long", pa.int64()), "logprob": ("double", pa.float64()), **_LISTS}
#: Columns of scored documents and packed tokens, and of documents and gains: names and types for Spark and Arrow.
_SCORED = {"part": ("int", pa.int32()), **_DOCUMENT, "packed": ("binary", pa.binary()), "low": ("binary", pa.binary())}
#: Tokens of words that tasks do not hold, in contexts that have the word more than once: columns of lists, and of their rows.
_ASKED = {"asked_row": "row_no", "asked_word": "word", "asked_base": "base", "asked_c": "c", "asked_d": "d", "asked_n": "n"}
_GAINED = {
    **_DOCUMENT, "block": ("long", pa.int64()), "gains": ("binary", pa.binary()),
    **{c: ("array<float>", pa.list_(pa.float32())) if n == "base" else ("array<long>", pa.list_(pa.int64())) for c, n in _ASKED.items()},
}


def _rows(n: int, kinds: dict = _SCORED, **columns) -> pa.RecordBatch:
    """A batch of n rows; columns that are not given are null."""
    arrays = [columns[c] if c in columns else pa.nulls(n, t) for c, (_, t) in kinds.items()]
    return pa.RecordBatch.from_arrays([pa.array(v) if isinstance(v, np.ndarray) else v for v in arrays], list(kinds))


def _listed(owner: np.ndarray, n: int, values: np.ndarray) -> pa.ListArray:
    return pa.ListArray.from_arrays(pa.array(np.searchsorted(owner, np.arange(n + 1)).astype(np.int32)), pa.array(values))


def _token_rows(context: np.ndarray, words: np.ndarray, base: np.ndarray, row: np.ndarray, rare: np.ndarray, parts: int, first: int) -> Iterator[pa.RecordBatch]:
    """Rows of packed tokens; those of rare words have values of their own, beside the low halves of their hashes."""
    for some in (~rare, rare):
        own, word = (context[some], base[some], row[some]), words[some]
        packed = _packed_tokens(own[0], (word >> np.uint64(32)).astype(np.uint32), *own[1:], parts)
        columns = {"part": np.array([p for p, _ in packed], np.int32), "row_no": np.full(len(packed), first), "packed": pa.array([v for _, v in packed], pa.binary())}
        if some is rare:
            halves = _packed_tokens(own[0], word.astype(np.uint32), *own[1:], parts)  # in the same order
            columns["low"] = pa.array([v[len(v) // 18 * 10 : len(v) // 18 * 14] for _, v in halves], pa.binary())
        if packed:
            yield _rows(len(packed), **columns)


def _packed_tokens(context: np.ndarray, word: np.ndarray, base: np.ndarray, row: np.ndarray, parts: int) -> list[tuple[int, bytes]]:
    """(part, tokens) by ranges of contexts: sorted, the bytes of contexts and rows by their place, so that high ones compress."""
    order = np.argsort(context)
    context, word, base, row = context[order], word[order], base[order], row[order]
    of = ((context >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)
    ends = np.r_[np.flatnonzero(np.diff(of)) + 1, len(of)] if len(of) else []
    out, a = [], 0
    for z in map(int, ends):
        high = context[a:z].astype(">u8").view(np.uint8).reshape(-1, 8).T.tobytes() + row[a:z].astype(">u2").view(np.uint8).reshape(-1, 2).T.tobytes()
        out.append((int(of[a]), high + word[a:z].tobytes() + base[a:z].tobytes()))
        a = z
    return out


def _unpacked(value: bytes, first: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    n = len(value) // 18
    planes = np.frombuffer(value, np.uint8, 10 * n).reshape(10, n)
    context, row = (np.ascontiguousarray(p.T).view(t).ravel() for p, t in ((planes[:8], ">u8"), (planes[8:], ">u2")))
    return context.astype(np.uint64), np.frombuffer(value, np.uint32, n, 10 * n), np.frombuffer(value, np.float32, n, 14 * n), row.astype(np.int64) + first


#: Stands for the low half of the hash of a word that tasks hold.
_NOT_RARE = np.array([-1], np.int64)


def _token_gains(context: np.ndarray, word: np.ndarray, base: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(rows, what the memory adds to their log-probabilities) from all tokens of some contexts; see :func:`_gain`."""
    order, *counts = _token_counts(context, word)
    return _row_gains(base[order], row[order], *counts)


def _token_counts(context: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(places of the tokens whose context was met more than once, tokens of their word there, words there, tokens there)."""
    order = np.argsort(context)
    fresh = _firsts(context[order])
    n = np.diff(np.r_[np.flatnonzero(fresh), len(order)])
    some = np.repeat(n > 1, n)  # a context that was met once tells nothing
    order, place = order[some], np.repeat(np.arange(np.count_nonzero(n > 1), dtype=np.uint64), n[n > 1])
    key = place << np.uint64(32) | word[order]
    by_word = np.argsort(key)
    key, order = key[by_word], order[by_word]
    other = _firsts(key)
    where = (key >> np.uint64(32)).astype(np.int64)
    c = np.diff(np.r_[np.flatnonzero(other), len(key)])
    return order, np.repeat(c, c), np.bincount(where[other])[where], n[n > 1][where]


def _row_gains(base: np.ndarray, row: np.ndarray, c: np.ndarray, d: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    base, left = base.astype(float), d - (c == 1)
    gain = np.log((c - 1 + left * np.exp(base)) / (n - 1 + left)) - base
    rows, which = np.unique(row, return_inverse=True)
    return rows, np.bincount(which, gain, len(rows)).astype(np.float32)


def _firsts(values: np.ndarray) -> np.ndarray:
    """Which of some sorted values differ from the one before."""
    out = np.ones(len(values), bool)
    np.not_equal(values[1:], values[:-1], out=out[1:])
    return out


def _packed_gains(rows: np.ndarray, gains: np.ndarray) -> list[tuple[int, bytes]]:
    """(block of rows, its rows and their gains, 6 bytes each) from sorted rows."""
    block = rows >> BLOCK_BITS
    ends = np.r_[np.flatnonzero(np.diff(block)) + 1, len(rows)] if len(rows) else []
    row, out, a = (rows & ((1 << BLOCK_BITS) - 1)).astype(np.uint16), [], 0
    for z in map(int, ends):
        out.append((int(block[a]), row[a:z].tobytes() + gains[a:z].astype(np.float32).tobytes()))
        a = z
    return out


def _unpacked_gains(value: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = len(value) // 6
    return np.frombuffer(value, np.uint16, n), np.frombuffer(value, np.float32, n, 2 * n)


def memory_gains(tokens: DataFrame, heavy: list[int]) -> DataFrame:
    """(row_no, more): what the memory adds to the log-probabilities of tokens (row_no, context, word, base)."""
    return memory_counts(tokens, heavy).select("row_no", _gain().alias("more"))


def memory_counts(tokens: DataFrame, heavy: list[int]) -> DataFrame:
    """The tokens (row_no, context, word, base and more) with c, d and n: tokens of the word, words and tokens of its context.

    Words are told apart by 32 bits of their hash, which is enough within a context.

    Tokens of a context meet in one task, but for heavy contexts: their words are counted first and joined.
    """
    light = tokens.where(~F.col("context").isin(heavy)) if heavy else tokens
    same, around = Window.partitionBy("context", "word"), Window.partitionBy("context")
    # both windows are served by one shuffle and one sort
    dealt = light.repartition("context").withColumn("c", F.count("*").over(same))
    # one token in c of a word counts the word, so c of them count it once
    counted = dealt.withColumns({"n": F.count("*").over(around), "d": F.round(F.sum(1 / F.col("c")).over(around))})
    if heavy:
        many = tokens.where(F.col("context").isin(heavy)).withColumn("k", F.xxhash64("context", "word"))
        words = checkpointed(many.groupBy("k", "context").agg(F.count("*").alias("c")))
        figures = words.groupBy("context").agg(F.sum("c").alias("n"), F.count("*").alias("d"))  # a row for each heavy context
        often = heavy_keys(many, "k", many.count())
        joined = joined_evenly(many, words.select("k", "c"), ["k"], often).join(F.broadcast(figures), "context")
        counted = counted.unionByName(joined.select(counted.columns))
    return counted


def _gain():
    """log of ((c - 1) + d' p) / (n - 1 + d') over p, where d' are the words that are left without the token itself."""
    left = F.col("d") - F.when(F.col("c") == 1, 1).otherwise(0)
    p = F.exp(F.col("base").cast("double"))
    mix = (F.col("c") - 1 + left * p) / (F.col("n") - 1 + left)
    return F.when(F.col("n") > 1, F.log(mix) - F.col("base").cast("double")).otherwise(F.lit(0.0))


def pseudo_likelihood(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", **training) -> DataFrame:
    """Trains on the documents and scores each of them."""
    return score(docs, *fit(docs, id_col=id_col, text_col=text_col, **training), id_col=id_col, text_col=text_col)
