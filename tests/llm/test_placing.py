"""Sharding, mixing and packing."""

import collections
import re
import math
import zlib

import numpy as np
import pytest
import xxhash

from boxdigest.llm import mixing, packing, sharding
from boxdigest.llm.queries import op1, op6, op10, vocabulary


def spark_hash(key, shard):
    """The engine's 64-bit hash of a long and an int."""
    seed = 42
    if key is not None:
        seed = xxhash.xxh64_intdigest(key.to_bytes(8, "little", signed=True), seed)
    return xxhash.xxh64_intdigest(shard.to_bytes(4, "little"), seed)


def best_shard(key, weights):
    scores = [(-math.log(((spark_hash(key, i) >> 11) + 0.5) / 2**53) / w, i) for i, w in enumerate(weights)]
    return min(scores)[1]


def check_shards(rows, docs):
    assert collections.Counter(r.doc_id for r in rows) == collections.Counter(d[0] for d in docs)
    slots = collections.defaultdict(list)
    sizes = collections.Counter((d[0], len((d[1] or "").encode()) + 1, zlib.crc32((d[1] or "").encode())) for d in docs)
    assert sizes == collections.Counter((r.doc_id, r["size"], r.text_crc32) for r in rows)
    for r in rows:
        slots[r.shard].append(r.slot)
        assert r.law == "key"
        assert r.shard == best_shard(r.doc_id, [1.0] * 16)
        assert r.grown_shard == best_shard(r.doc_id, [1.0] * 17)
        assert r.grown_shard in (r.shard, 16)
    for found in slots.values():
        assert sorted(found) == list(range(len(found)))


def test_sharding_equals_brute_force(spark, sf_dir):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    check_shards(op1(spark, sf_dir).collect(), docs)


def test_sharding_of_odd_rows(make_docs, odd_rows):
    check_shards(sharding.shard_documents(make_docs(odd_rows, clash=True)).collect(), odd_rows)
    assert sharding.shard_documents(make_docs([])).collect() == []


def test_weights_share_the_records(spark):
    found = sharding.with_shards(spark.range(20_000), "id", [1.0, 3.0], "shard").groupBy("shard").count().collect()
    counts = {r.shard: r["count"] for r in found}
    assert abs(counts[1] / 20_000 - 0.75) < 0.02
    with pytest.raises(ValueError):
        sharding.with_shards(spark.range(1), "id", [0.0])


def test_repeated_key_fills_its_shard(make_docs, monkeypatch):
    monkeypatch.setattr(sharding, "CHUNK", 7)
    rows = [(5, "same")] * 50 + [(i, "x") for i in range(30)]
    check_shards(sharding.shard_documents(make_docs(rows)).collect(), rows)


def reference_ids():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(vocabulary())


def check_packing(rows, docs, capacity=2048):
    tok = reference_ids()
    want = collections.Counter()
    for doc_id, text in docs:
        ids = [*tok.encode(text or "", add_special_tokens=False).ids, 0]
        for piece, start in enumerate(range(0, len(ids), capacity)):
            own = ids[start : start + capacity]
            want[(doc_id, piece, start, len(own), zlib.crc32(np.array(own, "<u4").tobytes()))] += 1
    assert want == collections.Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows)
    bins = collections.defaultdict(list)
    for r in rows:
        bins[r.sequence_id].append((r.offset, r.length))
    for held in bins.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= capacity
    return len(bins), sum(r.length for r in rows)


def test_packing_equals_the_library(spark, sf_dir):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    bins, tokens = check_packing(op10(spark, sf_dir).collect(), docs)
    assert bins <= 1.05 * tokens / 2048 + 2


def test_packing_of_odd_rows(make_docs, odd_rows):
    extra = [(20, "don't I'LL we've 'D 's"), (21, "ÀÉ ß ²½ ªx ΣΑΣ İ a\xa0b x\x1cy ȺȾ é １２"), (22, "a" * 5000)]
    rows = packing.pack(make_docs(odd_rows + extra, clash=True), vocabulary()).collect()
    check_packing(rows, odd_rows + extra)
    assert all(len(r.ids) == 4 * r.length and zlib.crc32(r.ids) == r.ids_crc32 for r in rows)
    assert packing.pack(make_docs([]), vocabulary()).collect() == []


def test_other_vocabularies_give_the_library_s_ids():
    """A vocabulary with other rules is left to the library; the fast path agrees on every simple character."""
    from tokenizers import Tokenizer

    texts = [*packing._probes(), "İ <|x|> 文字", "Ɓa ƁƆ Ɵɵ Ⱥ"]
    for name, fast in (("word_bpe_49k.json", True), ("byte_bpe_50k.json", False)):
        path = vocabulary(name)
        encoder, library = packing.WordEncoder(path), Tokenizer.from_file(path)
        assert encoder.fast == fast
        for text in texts:
            assert np.frombuffer(encoder.encode(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids


def test_fill_of_sequences(make_docs):
    rng = np.random.default_rng(2)
    docs = make_docs([(i, "word " * int(rng.integers(1, 900))) for i in range(1500)])
    for parts, least in ((1, 0.97), (8, 0.93)):
        rows = packing.pack(docs.repartition(parts), vocabulary(), emit_ids=False).collect()
        used = len({r.sequence_id for r in rows})
        assert sum(r.length for r in rows) / (2048 * used) > least


def test_bins_are_best_fit_and_bounded():
    bins = packing.OpenBins(10, 2)
    assert bins.place(6) == (0, 0)
    assert bins.place(5) == (1, 0)
    assert bins.place(4) == (0, 6)  # the tighter of the two
    assert bins.place(5) == (1, 5)
    assert bins.place(3) == (2, 0) and bins.place(8) == (3, 0) and bins.open == 2
    assert bins.place(9) == (4, 0) and bins.open == 2  # the fullest (8) closed
    assert bins.place(1) == (4, 9)
    with pytest.raises(ValueError):
        bins.place(11)


def check_stream(rows, limits, block_tokens):
    by_block = collections.defaultdict(list)
    passes = collections.defaultdict(collections.Counter)
    for r in rows:
        by_block[r.block].append(r)
        passes[r.source][r.doc_id] += 1
    for held in by_block.values():
        assert sorted(r.slot for r in held) == list(range(len(held)))
    for seen in passes.values():
        assert max(seen.values()) - min(seen.values()) <= 1
        assert min(seen.values()) >= 1 and max(seen.values()) <= limits
    return by_block


def test_mixing_keeps_every_row_within_the_limit(spark, sf_dir):
    docs = {r.doc_id for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    rows = op6(spark, sf_dir).collect()
    assert {r.doc_id for r in rows} == docs
    check_stream(rows, 2, mixing.BLOCK_TOKENS)


def test_mixing_meets_weights_in_every_block(make_docs):
    rows = [(i, "w " * 20, "en", "big" if i % 10 else "small") for i in range(3000)]
    out = mixing.stream(make_docs(rows), block_tokens=5_000, max_repeat=3.0).collect()
    blocks = check_stream(out, 3, 5_000)
    weight = {r.source: r.weight for r in out}
    for held in blocks.values():
        tokens = collections.Counter()
        for r in held:
            tokens[r.source] += r.tokens
        share = tokens["small"] / sum(tokens.values())
        assert abs(share - weight["small"]) < 0.03
    assert abs(weight["small"] / weight["big"] - 3 / 9) < 0.01


def test_exponent_meets_an_entropy(spark):
    sources = spark.createDataFrame([("a", 1000), ("b", 100), ("c", 10)], "source string, n long")
    for target in (0.5, 0.8, 1.05):
        found = mixing.choose_exponent(sources, entropy=target)
        w = np.array([1000, 100, 10.0]) ** found["alpha"]
        w /= w.sum()
        assert abs(-(w * np.log(w)).sum() - target) < 1e-6
    assert mixing.choose_exponent(sources, max_repeat=1e9)["alpha"] == 0.0


def test_limits_that_cannot_be_met_are_refused(spark):
    sources = spark.createDataFrame([("a", 1000), ("b", 100)], "source string, n long")
    with pytest.raises(ValueError):
        mixing.choose_exponent(sources, entropy=0.01)
    with pytest.raises(ValueError):
        mixing.choose_exponent(sources, max_repeat=2.0, budget=5000.0)


def rebuilt_stream(rows, keys, block_tokens, max_repeat):
    """The stream by its definition; keys: the engine's hashes of ids and of (id, epoch, number)."""
    by = collections.defaultdict(list)
    for (doc_id, _, source, tokens), times in collections.Counter(rows).items():
        by[source].append((keys[doc_id,], doc_id, tokens, times))
    n = {s: sum(t * m for _, _, t, m in v) for s, v in by.items()}
    low, high = 0.0, 1.0
    repeat = lambda a: max((n[s] / max(n.values())) ** (a - 1) for s in n) / min((n[s] / max(n.values())) ** (a - 1) for s in n)
    for _ in range(60):
        middle = (low + high) / 2
        low, high = (low, middle) if repeat(middle) <= max_repeat * (1 + 1e-12) else (middle, high)
    alpha = high if repeat(0.0) > max_repeat else 0.0
    power = {s: (n[s] / max(n.values())) ** (alpha - 1) for s in n}
    passes = {s: power[s] / min(power.values()) for s in n}
    total = sum(passes[s] * n[s] for s in n)
    blocks, held = max(1, int(np.ceil(total / block_tokens - 1e-9))), collections.defaultdict(list)
    for s, v in by.items():
        full, at, ordered = int(passes[s] + 1e-6), 0, []
        for key, doc_id, tokens, times in sorted(v, key=lambda x: (x[0], x[1] is not None, x[1] or 0, x[2])):
            ordered.append((key, doc_id, tokens, times, at))
            at += tokens * times
        last = max((o[0] for o in ordered if o[4] < (passes[s] - full) * n[s] - 0.5), default=-1)
        for key, doc_id, tokens, times, at in ordered:
            for epoch in range(full + (key <= last)):
                for i in range(times):
                    place = epoch * n[s] + at + i * tokens
                    held[min(int(place / (passes[s] * n[s]) * blocks), blocks - 1)].append((keys[doc_id, epoch, i], doc_id, epoch, s))
    return {(b, slot): r[1:] for b, v in held.items() for slot, r in enumerate(sorted(v, key=lambda x: x[0]))}


def test_stream_equals_its_definition(spark, make_docs):
    from pyspark.sql import functions as F

    rng = np.random.default_rng(12)
    rows = [(i, "w " * int(rng.integers(0, 30)), "en", "aaaabbc"[i % 7]) for i in range(700)] + [(3, "w w", "en", "a")] * 4
    out = mixing.stream(make_docs(rows), block_tokens=900, max_repeat=1.7).collect()
    ids = spark.range(700).withColumn("id", F.col("id").cast("long"))
    keys = {(r.id,): r.v for r in ids.select("id", mixing.order_of(F.col("id")).alias("v")).collect()}
    many = ids.crossJoin(spark.range(3).select(F.col("id").alias("e"))).crossJoin(spark.range(6).select(F.col("id").alias("i")))
    keys |= {(r.id, r.e, r.i): r.h for r in many.select("id", "e", "i", F.xxhash64("id", "e", "i").alias("h")).collect()}
    want = rebuilt_stream([(i, None, s, t.count("w") + 1) for i, t, _, s in rows], keys, 900, 1.7)
    assert {(r.block, r.slot): (r.doc_id, r.epoch, r.source) for r in out} == want


def test_mixing_of_odd_rows(make_docs, odd_rows):
    rows = [(i, t, "en", s) for (i, t), s in zip(odd_rows, [None, "", "a", "b", "a", "a", "a", "b", "c", None, "c"], strict=True)]
    docs = make_docs(rows, clash=True)
    out = mixing.stream(docs).collect()
    assert {r.doc_id for r in out} == {r[0] for r in rows}
    mixed = mixing.mixed(docs)
    assert mixed.columns == docs.columns
    got = collections.Counter(r.doc_id for r in mixed.collect())
    assert got == collections.Counter(r.doc_id for r in out)
    assert mixing.stream(make_docs([])).collect() == [] and mixing.mixed(make_docs([])).collect() == []


def test_budget_takes_beginnings(make_docs):
    rows = [(i, "one two three", "en", "a") for i in range(400)]
    out = mixing.stream(make_docs(rows), budget=800.0, max_repeat=2.0).collect()
    assert sum(r.tokens for r in out) == 800


def test_mixed_rows_follow_the_stream(make_docs, odd_rows):
    rows = [(i if i % 5 else None, f"w{i} " * (1 + i % 7), "en", "abc"[min(2, i * 4 // 400)]) for i in range(400)] + odd_rows
    docs = make_docs(rows, clash=True)
    stream = sorted(mixing.stream(docs, block_tokens=400).collect(), key=lambda r: (r.block, r.slot))
    mixed = mixing.mixed_stream(docs, block_tokens=400)
    got = mixed.collect()
    assert mixed.columns == docs.columns and len({r.block for r in stream}) > 3
    assert [(r.doc_id, r.source) for r in got] == [(r.doc_id, r.source) for r in stream]
    count = lambda df: collections.Counter((r.doc_id, r.text, r.source) for r in df)
    assert set(count(got)) == set(count(docs.collect()))
    assert mixing.mixed_stream(make_docs([])).collect() == []


def test_pipeline_mixes_the_order(spark, make_docs, sf_dir):
    import corpus_pipeline as p

    docs = make_docs([(i, f"w{i} x y z", "en", "ab"[i >= 300]) for i in range(400)])
    sources = [r.source for r in p.mixture(spark, docs, sf_dir).collect()]
    assert max(len(run) for run in re.findall("a+|b+", "".join(sources))) < 60


def test_a_process_keeps_its_encoder():
    from boxdigest import _tokenizer_assets

    path = _tokenizer_assets.path("word_bpe_49k.json")
    kept = packing.encoder_of(path)
    assert packing.encoder_of(path) is kept
    assert kept.encode("The don't we'll 1234") == packing.WordEncoder(path).encode("The don't we'll 1234")


def test_words_are_learned_once_for_all_parts_that_hold_them(monkeypatch):
    from tokenizers import Tokenizer

    path = vocabulary()
    encoder, library = packing.WordEncoder(path), Tokenizer.from_file(path)
    asked, merge = [], encoder.library.model.tokenize

    class Model:
        def tokenize(self, word):
            asked.append(word)
            return merge(word)

    class Library:
        model, pre_tokenizer, encode = Model(), None, library.encode  # words are spelt without the pre-tokenizer

    encoder.library = Library()
    text = "ciónñue ciónñue. (ciónñue) ciónñue, it's ciónñue1 ÀÉÎõü Straße straße! ¡ª¿ x² ½ ŉ ǅ a.b.c '' x's"
    assert np.frombuffer(encoder.encode(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids
    assert len(asked) == len(set(asked)) and len([w for w in asked if w.startswith("ci")]) == 1


def test_frequent_parts_outlast_rare_ones():
    """Parts that came twice stay while more rare ones pass than the tables hold."""
    from tokenizers import Tokenizer

    encoder, library = packing.WordEncoder(vocabulary(), cached=20), Tokenizer.from_file(vocabulary())
    texts = ["often, and often again, and again", *(f"rare{chr(97 + i % 26)}{chr(97 + i // 26)}x. word{chr(97 + i % 26)}y{chr(97 + i // 26)}" for i in range(200))]
    for text in (texts[0], *texts):
        assert np.frombuffer(encoder.encode(text), "<u4").tolist() == library.encode(text, add_special_tokens=False).ids
    assert {"often", "and", "again"} <= set(encoder.parts)
    assert len(encoder.parts) <= 20 and len(encoder.parts.once) <= 40


def test_tokens_of_a_mix_are_counted_without_lower_casing(spark, make_docs, odd_rows):
    from boxdigest.llm.common import word_count, word_line

    rows = odd_rows + [(50, "A-Z and a-z, \u00c9T\u00c9 x1Y2  "), (51, "."), (52, "\n"), (53, "a"), (54, "\x00a\x7fB\x80c")]
    docs = make_docs(rows)
    found = docs.select(mixing.tokens_of(docs["text"]).alias("got"), (word_count(word_line(docs["text"])) + 1).alias("want"))
    assert all(r.got == r.want for r in found.collect())
    assert "translate" not in docs.select(mixing.tokens_of(docs["text"]))._jdf.queryExecution().toString()
