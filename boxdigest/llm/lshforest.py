"""Similarity join of documents on sets of word shingles: MinHash forest, then exact Jaccard.

* A text is a set of five-word shingles (64-bit hashes; a shorter text with words is
  one shingle). Texts with equal sets form a class, counted before anything else.
* Each class has ``trees`` signatures of ``depth`` min-hashes, 16 bits of each, so that a
  signature's number order is the order of a trie. Each tree is sorted as a whole; the
  prefix that a class shares with its neighbours is the longest it shares with any class.
* A class's prefix is shortened, from the whole signature on, until the chance to miss its
  least similar partner is within ``1 - recall``. How similar that partner is at least
  follows from the threshold and the class's own size (three shingles have no other
  partner than themselves, seven need 6/7). A class that shares less in a tree has
  no candidates there; a pair needs the longer of the two prefixes.
* Subtries with the same members in several trees are checked once. Large ones are
  dealt to pairs of blocks, so no task holds a whole subtrie.
* A kernel computes exact similarities of a block pair as products of incidence
  matrices. A pair counts only in the first tree that holds it, so links are counted
  without listing pairs: a kernel returns a number of links for each class and at
  most one edge for each, both linear in the block.

Texts are read again for candidates only; no sets are kept of the rest. In the sorted
forest, a partition's first and last class may have their neighbours elsewhere; these are
kept whatever they share, and single members of a subtrie are dropped when it is counted.

Defined results: null, empty and wordless texts link with nothing; repeated rows and
equal texts are links of each other; the class id is the smallest doc_id of all
documents reachable by links; an empty table gives no rows; extra columns are left out.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from boxdigest.llm.cells import by_cell, star_edges
from boxdigest.llm.common import arrow_map, checkpointed
from boxdigest.llm.components import components, heavy_keys, joined_evenly

WORDS, THRESHOLD = 5, 0.8
TREES, DEPTH, RECALL = 24, 8, 0.99999
BLOCK, BLOCK_SHINGLES = 256, 2_000_000
#: Up to so many candidate ids (8 bytes each) are sent to all executors to pick texts; beyond, they are joined.
BROADCAST_IDS = 200_000
#: Bits of a min-hash in a signature, and how many of them one number of the signature holds.
HASH_BITS, HALF = 16, 4
#: Classes of more shingles are taken to have partners right at the threshold.
SMALL_SETS = 256

_M1, _M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
#: What a byte adds to its word's hash, 0 for those that part words; A-Z are lower-cased. (UTF-8 has no byte 255.)
_VALUES = bytes((b + 32 if 65 <= b <= 90 else b) + 1 if 48 <= b <= 57 or 65 <= b <= 90 or 97 <= b <= 122 or 128 <= b < 255 else 0 for b in range(256))
_BASE = 0x100000001B3
#: Powers of the base and of its inverse for places in texts of up to so many bytes are kept.
_KEPT_PLACES = 1 << 19
_places: tuple[np.ndarray, np.ndarray] | None = None


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (a bijection)."""
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base))
    out[:1] = 1
    return np.cumprod(out, dtype=np.uint64)


def _place_powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2^64, n of each at least."""
    global _places
    if n > _KEPT_PLACES:
        return _powers(_BASE, n), _powers(pow(_BASE, -1, 1 << 64), n)
    if _places is None:
        _places = _powers(_BASE, _KEPT_PLACES), _powers(pow(_BASE, -1, 1 << 64), _KEPT_PLACES)
    return _places


def word_hashes(text: str) -> np.ndarray:
    """A hash of each word, in order."""
    return _hashes_and_starts(text.encode("utf-8", "surrogatepass"))[0]


def _hashes_and_starts(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(hash, first byte) of each word.

    Bytes count by powers of their place in the data; a word's sum is brought back to its own first byte.
    """
    values = np.frombuffer(data.translate(_VALUES), np.uint8)
    inside = np.zeros(len(values) + 2, bool)
    np.not_equal(values, 0, out=inside[1:-1])
    edges = np.flatnonzero(inside[1:] != inside[:-1])
    starts, ends = edges[::2], edges[1::2]
    if not len(starts):
        return np.empty(0, np.uint64), starts
    powers, inverse = _place_powers(len(values))
    sums = np.add.reduceat(values * powers[: len(values)], starts)  # what parts words adds nothing
    return mixed(sums * inverse[starts] + (ends - starts).astype(np.uint64)), starts


def word_hashes_of(texts: list[str], together: int = 1 << 18) -> list[np.ndarray]:
    """:func:`word_hashes` of each text; texts are joined up to some bytes, so that short ones cost little."""
    out: list[np.ndarray] = []
    held, size = [], 0
    for i, text in enumerate(texts):
        held.append(text.encode("utf-8", "surrogatepass"))
        size += len(held[-1]) + 1
        if size >= together or i == len(texts) - 1:
            hashes, starts = _hashes_and_starts(b"\n".join(held))
            ends = np.cumsum([len(h) + 1 for h in held])
            out += np.split(hashes, np.searchsorted(starts, ends[:-1]))
            held, size = [], 0
    return out


def shingles(text: str | None, words: int = WORDS) -> np.ndarray:
    """The sorted distinct shingles of a text; one shingle for a text of fewer words."""
    hashes = word_hashes(text or "")
    n = min(words, len(hashes))
    if not n:
        return hashes
    total = np.full(len(hashes) - n + 1, np.uint64(n))
    for power, at in zip(_powers(0x9E3779B97F4A7C15, n), range(n), strict=True):
        total += hashes[at : at + len(total)] * power
    return np.unique(mixed(total))


def fingerprint(found: np.ndarray) -> tuple[int, int]:
    """128 bits of a set."""
    a = mixed(found + np.uint64(0x632BE59BD9B4E019)).sum(dtype=np.uint64)
    b = mixed(found ^ np.uint64(0x8CB92BA72F3D8DD7)).sum(dtype=np.uint64) + np.uint64(len(found))
    return int(a.view(np.int64)), int(b.view(np.int64))


def expected_recall(similarity: float, depth: int, trees: int) -> float:
    return 1 - (1 - similarity**depth) ** trees


def prefix_length(threshold: float, recall: float, trees: int, depth: int) -> int:
    """The longest prefix, shortened from ``depth`` on, that reaches the recall at the threshold."""
    for length in range(depth, 0, -1):
        if expected_recall(threshold, length, trees) >= recall:
            return length
    raise ValueError("more trees are needed for this recall")


def least_similarity(n: int, threshold: float) -> float | None:
    """The least similarity, the threshold or more, that a set of n elements can have to another set; None if there is none."""
    found = []
    for m in range(math.ceil(threshold * n - 1e-9), math.floor(n / threshold + 1e-9) + 1):
        common = math.ceil(threshold * (n + m) / (1 + threshold) - 1e-9)
        if common <= min(n, m) and not n == m == common:
            found.append(common / (n + m - common))
    return min(found, default=None)


def prefix_needs(threshold: float, recall: float, trees: int, depth: int) -> np.ndarray:
    """For 0, 1, ... shingles the prefix that must be shared; depth + 1 for sets without any partner. The last stands for more."""
    needs = [depth + 1]
    for n in range(1, SMALL_SETS):
        least = least_similarity(n, threshold)
        needs.append(depth + 1 if least is None else prefix_length(least, recall, trees, depth))
    return np.array([*needs, prefix_length(threshold, recall, trees, depth)], np.int8)


class Signatures:
    """Signatures of sets: two numbers a tree, of HALF min-hashes each (16 bits of a hash)."""

    def __init__(self, trees: int, depth: int, seed: int = 7):
        if not 0 < depth <= 2 * HALF:
            raise ValueError(f"a signature holds {2 * HALF} min-hashes at most")
        rng = np.random.Generator(np.random.PCG64(seed))
        self.trees = trees
        self.a = rng.integers(0, 1 << 31, trees * 2 * HALF, np.uint32) * np.uint32(2) + np.uint32(1)
        self.b = rng.integers(0, 1 << 32, trees * 2 * HALF, np.uint32)

    def keys(self, found: np.ndarray) -> np.ndarray:
        """The first numbers of all trees, then the second ones."""
        low = (found >> np.uint64(32)).astype(np.uint32)
        least = np.full(len(self.a), np.iinfo(np.uint32).max)
        for start in range(0, len(low), 1024):
            tried = self.a[:, None] * low[start : start + 1024]
            tried += self.b[:, None]
            np.minimum(least, tried.min(axis=1), out=least)
        parts = (mixed(least.astype(np.uint64)) >> np.uint64(64 - HASH_BITS)).reshape(2, self.trees, HALF)
        places = np.arange(HALF - 1, -1, -1, dtype=np.uint64) * np.uint64(HASH_BITS)
        return (parts << places).sum(axis=2, dtype=np.uint64).ravel().view(np.int64)


def _masks(length: int) -> tuple[np.int64, np.int64]:
    """The bits of a prefix in both numbers of a signature."""
    ones = lambda k: np.uint64(((1 << (HASH_BITS * k)) - 1) << (64 - HASH_BITS * k)).view(np.int64)
    return ones(min(length, HALF)), ones(max(length - HALF, 0))


def _common_prefix(hi: np.ndarray, lo: np.ndarray, depth: int) -> np.ndarray:
    """Of each row and the next: how many leading min-hashes are equal."""
    first, second = hi[1:] ^ hi[:-1], lo[1:] ^ lo[:-1]
    found = np.zeros(len(first), np.int8)
    for length in range(1, depth + 1):
        a, b = _masks(length)
        found += ((first & a) == 0) & ((second & b) == 0)
    return found


def _shares_prefix(depth: int):
    """Keeps the rows of a sorted forest (tree, hi, lo, cid, n, need) that share the needed prefix with a neighbour."""

    def shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, before = None, depth + 1  # the last row, and what it shares with the one before
        for batch in batches:
            if not batch.num_rows:
                continue
            rows = pa.Table.from_batches([batch] if held is None else [held, batch]).combine_chunks().to_batches()[0]
            tree, hi, lo, need = (rows.column(c).to_numpy() for c in ("tree", "hi", "lo", "need"))
            after = np.where(tree[1:] == tree[:-1], _common_prefix(hi, lo, depth), 0)
            most = np.maximum(np.r_[before, after[:-1]], after) if len(after) else after
            yield rows.slice(0, len(after)).filter(pa.array(most >= need[:-1]))
            held, before = rows.slice(len(after)), after[-1] if len(after) else before
        if held is not None:
            yield held

    return shared


def text_marks(text: Column) -> list[Column]:
    """128 bits of a text: two hashes of different seeds."""
    return [F.xxhash64(text), F.xxhash64(F.lit(1), text)]


def signatures(docs: DataFrame, made: Signatures, words: int, id_col: str, text_col: str, marked: bool = False) -> DataFrame:
    """doc_id, n (shingles), f1, f2 and the signatures of every document; if asked, also the text's marks t1, t2."""
    marks = ["t1", "t2"] if marked else []

    def signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (whole.slice(a, 1024) for whole in batches for a in range(0, whole.num_rows, 1024)):
            n = np.zeros(batch.num_rows, np.int64)
            prints = np.zeros((batch.num_rows, 2), np.int64)
            keys = []
            for i, text in enumerate(batch.column(1)):
                found = shingles(text.as_py(), words)
                n[i] = len(found)
                prints[i] = fingerprint(found)
                keys.append(made.keys(found) if len(found) else None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(n), pa.array(prints[:, 0]), pa.array(prints[:, 1]), pa.array(keys, pa.list_(pa.int64())), *batch.columns[2:]],
                ["doc_id", "n", "f1", "f2", "keys", *marks],
            )

    held = [mark.alias(m) for mark, m in zip(text_marks(docs[text_col]), marks)]
    source = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"), *held)
    return arrow_map(source, signed, "doc_id long, n long, f1 long, f2 long, keys array<long>" + "".join(f", {m} long" for m in marks))


def _sets(docs: DataFrame, wanted: DataFrame, words: int, id_col: str, text_col: str) -> DataFrame:
    """(cid, shingles) of the wanted classes (cid, doc_id, f1, f2), from the texts of their documents."""

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for start in range(0, whole.num_rows, 256):
                batch = whole.slice(start, 256)
                found = [shingles(t.as_py(), words) for t in batch.column(0)]
                prints = [fingerprint(f) for f in found]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([p[0] for p in prints]), pa.array([p[1] for p in prints]), pa.array([f.tobytes() for f in found], pa.binary())],
                    ["f1", "f2", "shingles"],
                )

    ids = wanted.select(F.col("doc_id").alias("__id")).distinct()
    if wanted.count() <= BROADCAST_IDS:
        ids = F.broadcast(ids)
    texts = docs.join(ids, docs[id_col].cast("long").eqNullSafe(ids["__id"]), "left_semi").select(docs[text_col].alias("text"))
    sets = arrow_map(texts, made, "f1 long, f2 long, shingles binary")
    return sets.join(wanted.select("cid", "f1", "f2"), ["f1", "f2"]).groupBy("cid").agg(F.first("shingles").alias("shingles"))


def _overlaps(a: list[np.ndarray], b: list[np.ndarray], pairs: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of the sets a[i], b[j] where pairs[i, j]; 0 elsewhere."""
    out = np.zeros(pairs.shape, np.int64)
    rows, cols = np.flatnonzero(pairs.any(axis=1)), np.flatnonzero(pairs.any(axis=0))
    if pairs.sum() <= 2 * (len(rows) + len(cols)):
        for i, j in zip(*np.nonzero(pairs), strict=True):
            x, y = (a[i], b[j]) if len(a[i]) <= len(b[j]) else (b[j], a[i])
            at = np.searchsorted(y, x)
            at[at == len(y)] = 0
            out[i, j] = int((y[at] == x).sum())
        return out
    sets = [a[i] for i in rows] + [b[j] for j in cols]
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    values, inverse = np.unique(np.concatenate(sets), return_inverse=True)
    left = owner < len(rows)
    common = (np.bincount(inverse[left], minlength=len(values)) > 0) & (np.bincount(inverse[~left], minlength=len(values)) > 0)
    renamed = np.cumsum(common) - 1
    keep = common[inverse]
    column, owner = renamed[inverse[keep]], owner[keep]
    order = np.argsort(column, kind="stable")
    column, owner = column[order], owner[order]
    total = np.zeros((len(rows), len(cols)), np.float64)
    width = 4096
    cuts = np.searchsorted(column, np.arange(0, int(common.sum()) + width, width))
    for k, (s, e) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
        held = np.zeros((len(sets), width), np.float32)
        held[owner[s:e], column[s:e] - k * width] = 1
        total += held[: len(rows)] @ held[len(rows) :].T
    out[np.ix_(rows, cols)] = np.rint(total).astype(np.int64)
    return out


def _share(keys_a: np.ndarray, keys_b: np.ndarray, tree: int, need: np.ndarray) -> np.ndarray:
    """Which pairs share the needed prefix (a length for each pair) in a tree."""
    trees, out = keys_a.shape[1] // 2, np.zeros(need.shape, bool)
    first = keys_a[:, tree][:, None] ^ keys_b[:, tree][None, :]
    second = keys_a[:, trees + tree][:, None] ^ keys_b[:, trees + tree][None, :]
    for length in np.unique(need):
        a, b = _masks(int(length))
        out |= (need == length) & ((first & a) == 0) & ((second & b) == 0)
    return out


def _kernel(threshold: float):
    def kernel(key: tuple, rows: pa.Table) -> dict[str, np.ndarray] | None:
        tree, _, i, j = key
        ids = rows["cid"].to_numpy()
        order = np.argsort(ids)
        ids, block = ids[order], rows["block"].to_numpy()[order]
        times, n, need = (rows[c].to_numpy()[order] for c in ("times", "n", "need"))
        keys = rows["keys"].combine_chunks().flatten().to_numpy().reshape(len(ids), -1)[order]
        buffers = rows["shingles"].to_pylist()
        sets = [np.frombuffer(buffers[o], np.uint64) for o in order]
        a, b = np.flatnonzero(block == i), np.flatnonzero(block == j)
        pairs = np.minimum(n[a][:, None], n[b][None, :]) >= threshold * np.maximum(n[a][:, None], n[b][None, :]) - 1e-9
        if i == j:
            pairs &= a[:, None] < b[None, :]
        longer = np.maximum(need[a][:, None], need[b][None, :])
        pairs &= _share(keys[a], keys[b], tree, longer)
        for t in range(tree):  # an earlier tree that holds a pair counts it
            pairs &= ~_share(keys[a], keys[b], t, longer)
        if not pairs.any():
            return None
        shared = _overlaps([sets[x] for x in a], [sets[x] for x in b], pairs)
        linked = pairs & (shared >= threshold * (n[a][:, None] + n[b][None, :] - shared) - 1e-9)
        if not linked.any():
            return None
        links = np.zeros(len(ids), np.int64)
        np.add.at(links, a, linked @ times[b])
        np.add.at(links, b, linked.T @ times[a])
        some = np.flatnonzero(links)
        node, least = star_edges(linked, ids[a], ids[b])
        return {
            "cid": np.r_[ids[some], node],
            "other": np.r_[ids[some], least],
            "links": np.r_[links[some], np.zeros(len(node), np.int64)],
        }

    return kernel


def jaccard_join(
    docs: DataFrame,
    *,
    words: int = WORDS,
    threshold: float = THRESHOLD,
    trees: int = TREES,
    depth: int = DEPTH,
    recall: float = RECALL,
    block: int = BLOCK,
    id_col: str = "doc_id",
    text_col: str = "text",
    per_row: bool = False,
) -> DataFrame:
    """One row per document: doc_id, n_shingles, class_id, n_links, kept (it is its class's document).

    ``kept`` goes by ids. With ``per_row`` there are also the text's marks t1, t2 and ``stays``, which holds for one
    id and text of each group (the smallest id, null ids last, then the least marks) and for wordless rows.
    """
    made, needs = Signatures(trees, depth), prefix_needs(threshold, recall, trees, depth)
    shortest = prefix_length(threshold, recall, trees, depth)
    signed = signatures(docs, made, words, id_col, text_col, per_row).withColumn("row_no", F.monotonically_increasing_id())
    signed = checkpointed(signed)
    place = F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", *(["t1", "t2"] if per_row else []))
    classes = checkpointed(
        signed.where("n > 0")
        .groupBy("f1", "f2")
        .agg(
            F.min("row_no").alias("cid"),
            F.min("doc_id").alias("doc_id"),
            F.count("*").alias("times"),
            F.first("n").alias("n"),
            F.first("keys").alias("keys"),
            *([F.min(place).alias("first")] if per_row else []),
        )
    )
    need = F.get(F.lit([int(v) for v in needs]), F.least(F.col("n"), F.lit(len(needs) - 1)).cast("int")).cast("byte")
    both = F.arrays_zip(F.slice("keys", 1, trees).alias("hi"), F.slice("keys", trees + 1, trees).alias("lo"))
    entries = classes.select("cid", "n", need.alias("need"), F.posexplode(both).alias("tree", "key")).where(F.col("need") <= depth)
    order = ["tree", "hi", "lo", "cid"]
    forest = entries.select("tree", "key.hi", "key.lo", "cid", "n", "need").repartitionByRange(*order).sortWithinPartitions(*order)
    schema = "tree int, hi long, lo long, cid long, n long, need byte"
    first_bits, second_bits = (int(m) for m in _masks(shortest))
    node = [F.col("hi").bitwiseAND(F.lit(first_bits)).alias("p1"), F.col("lo").bitwiseAND(F.lit(second_bits)).alias("p2")]
    sharing = checkpointed(arrow_map(forest, _shares_prefix(depth), schema).select("tree", *node, "cid", "n", "need"))
    key = ["tree", "p1", "p2"]
    buckets = (
        sharing.groupBy(*key)
        .agg(
            F.count("*").alias("m"),
            F.sum("n").alias("size"),
            F.max("need").alias("longest"),
            F.min("cid").alias("least"),
            F.sum(F.xxhash64("cid").cast("decimal(20,0)")).alias("s1"),
            F.bit_xor(F.xxhash64("cid", F.lit(1))).alias("s2"),
        )
        .where("m > 1")
    )
    # of the subtries with the same members, all of which need no more than the shortest prefix, the one of the first tree stays
    own = F.when(F.col("longest") > shortest, F.col("tree")).otherwise(-1).alias("own")
    once = buckets.groupBy("m", "size", "least", "s1", "s2", own).agg(F.min(F.struct(*key)).alias("at"))
    parts = F.greatest(F.ceil(F.col("m") / block), F.ceil(F.col("size") / BLOCK_SHINGLES)).cast("int")
    once = checkpointed(once.select("at.*", parts.alias("parts")).withColumn("bucket", F.monotonically_increasing_id()))
    members = checkpointed(
        sharing.join(once, key).select(
            "tree", "bucket", "cid", "need", "parts", F.pmod(F.xxhash64("cid", F.lit(2)), F.col("parts")).cast("int").alias("block")
        )
    )
    found = checkpointed(members.select("cid", "need").distinct().join(classes.drop("first"), "cid"))
    sets = checkpointed(_sets(docs, found, words, id_col, text_col).join(found, "cid").select("cid", "times", "n", "need", "keys", "shingles"))
    cells = members.select(
        "tree", "bucket", "cid", "block", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("with")
    ).select("tree", "bucket", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), "cid", "block")
    filled = cells.join(sets, "cid").select("tree", "bucket", "i", "j", "cid", "block", "times", "n", "need", "keys", "shingles")
    verified = checkpointed(by_cell(filled, ["tree", "bucket", "i", "j"], _kernel(threshold), "cid long, other long, links long"))
    group = components(verified.where("cid <> other").select(F.col("cid").alias("u"), F.col("other").alias("v")))
    links = verified.groupBy("cid").agg(F.sum("links").alias("links"))
    first = ["first"] if per_row else []
    placed = (
        classes.join(links, "cid", "left")
        .join(group.withColumnRenamed("node", "cid"), "cid", "left")
        .select("f1", "f2", "doc_id", "times", F.coalesce("links", F.lit(0)).alias("links"), F.coalesce("component", "cid").alias("component"), *first)
    )
    placed = checkpointed(placed)
    smallest = placed.groupBy("component").agg(F.min("doc_id").alias("class_id"), *(F.min(c).alias("chosen") for c in first))
    chosen, marks = (["chosen"], ["t1", "t2"]) if per_row else ([], [])
    large = heavy_keys(placed, "component", placed.count())
    known = joined_evenly(placed, smallest, ["component"], large).select("f1", "f2", "class_id", (F.col("links") + F.col("times") - 1).alias("n_links"), *chosen)
    alone = F.col("n") == 0
    copied = heavy_keys(signed, "f1", signed.count())
    joined = joined_evenly(signed.select("doc_id", "n", "f1", "f2", *marks), known, ["f1", "f2"], copied, "left")
    class_id = F.when(alone, F.col("doc_id")).otherwise(F.col("class_id"))
    return joined.select(
        "doc_id",
        F.col("n").alias("n_shingles"),
        class_id.alias("class_id"),
        F.when(alone, F.lit(0)).otherwise(F.col("n_links")).cast("long").alias("n_links"),
        F.col("doc_id").eqNullSafe(class_id).alias("kept"),
        *marks,
        *([(alone | place.eqNullSafe(F.col("chosen"))).alias("stays")] if per_row else []),
    )
