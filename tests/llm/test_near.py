"""Near duplicates of texts and vectors, components, and the pipeline."""

import collections

import numpy as np
import pytest

from boxdigest.llm import lshforest, vectors
from boxdigest.llm.cells import star_edges
from boxdigest.llm.components import components
from boxdigest.llm.queries import op5, op8


def union(n, pairs):
    parent = list(range(n))

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def brute_join(rows, threshold=0.8):
    sets = [set(lshforest.shingles(t).tolist()) for _, t in rows]
    pairs = []
    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and both >= threshold * (len(sets[a]) + len(sets[b]) - both) - 1e-9:
                pairs.append((b, a))
    links = collections.Counter(x for p in pairs for x in p)
    group = union(len(rows), pairs)
    least = {}
    for i, g in enumerate(group):
        least[g] = min(least.get(g, rows[i][0]), rows[i][0])
    return collections.Counter((rows[i][0], least[g], links[i]) for i, g in enumerate(group))


def check_join(docs, **how):
    rows = sorted(((r.doc_id, r.text) for r in docs.collect()), key=lambda r: r[0])
    got = lshforest.jaccard_join(docs, **how).collect()
    assert collections.Counter((r.doc_id, r.class_id, r.n_links) for r in got) == brute_join(rows)
    assert all(r.kept == (r.doc_id == r.class_id) for r in got)


def test_join_equals_brute_force(spark, sf_dir):
    check_join(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    assert op8(spark, sf_dir).count() == 200


def near_copies(n, rng, words=60, changes=2):
    base = [f"w{i}" for i in range(words)]
    out = []
    for _ in range(n):
        own = list(base)
        for _ in range(rng.integers(0, changes + 1)):
            own[rng.integers(0, words)] = f"x{rng.integers(0, 10**6)}"
        out.append(" ".join(own))
    return out


def test_join_of_large_groups_in_blocks(make_docs):
    rng = np.random.default_rng(5)
    texts = near_copies(120, rng) + near_copies(40, rng, 45) + ["exact copy of one text that is here"] * 30 + [f"alone {i} with own words a{i} b{i} c{i}" for i in range(50)]
    check_join(make_docs(list(enumerate(texts))), block=16)


def test_join_of_odd_rows(make_docs, odd_rows):
    rows = [r for r in odd_rows if r[0] is not None] + [(50, "A, b; C d E f. g h"), (51, "word!"), (52, "two words"), (53, "words two")]
    check_join(make_docs(rows, clash=True))
    assert lshforest.jaccard_join(make_docs([])).collect() == []
    got = {r.doc_id: r for r in lshforest.jaccard_join(make_docs([(None, "no id at all here now"), (1, "no id at all here now")])).collect()}
    assert got[None].n_links == 1 and got[None].class_id == 1


def test_words_and_shingles():
    assert len(lshforest.word_hashes("Ab, cd-EF\n gh 1é ")) == 5
    assert (lshforest.word_hashes("ABC") == lshforest.word_hashes("abc")).all()
    assert len(lshforest.shingles("a b c d e f")) == 2 and len(lshforest.shingles("a b")) == 1 and len(lshforest.shingles(None)) == 0
    assert lshforest.prefix_length(0.8, 0.99999, 24, 8) == 4
    with pytest.raises(ValueError):
        lshforest.prefix_length(0.1, 0.9999999, 2, 8)


def test_overlaps_equal_sets():
    rng = np.random.default_rng(2)
    a = [np.unique(rng.integers(0, 300, rng.integers(1, 200)).astype(np.uint64)) for _ in range(20)]
    b = [np.unique(rng.integers(0, 300, rng.integers(1, 200)).astype(np.uint64)) for _ in range(30)]
    for pairs in (rng.random((20, 30)) < 0.02, rng.random((20, 30)) < 0.7):
        want = [[len(set(x) & set(y)) if pairs[i, j] else 0 for j, y in enumerate(b)] for i, x in enumerate(a)]
        assert lshforest._overlaps(a, b, pairs).tolist() == want or (np.array(want) == lshforest._overlaps(a, b, pairs) * pairs).all()


def test_star_edges_span():
    rng = np.random.default_rng(4)
    for _ in range(50):
        a, b = rng.permutation(40)[:12], rng.permutation(40)[:15]
        linked = (rng.random((12, 15)) < 0.1) & (a[:, None] != b[None, :])
        node, least = star_edges(linked, a, b)
        want = union(40, [(a[i], b[j]) for i, j in zip(*np.nonzero(linked), strict=True)])
        assert union(40, list(zip(node.tolist(), least.tolist(), strict=True))) == want
        assert len(set(node.tolist())) == len(node)


def test_components(spark):
    rng = np.random.default_rng(9)
    pairs = [(int(a), int(b)) for a, b in rng.integers(0, 300, (220, 2))] + [(i, i + 1) for i in range(400, 440)] + [(500, 500 + i) for i in range(60)]
    df = spark.createDataFrame([*pairs, (7, 7), (None, 3)], "u long, v long")
    want = union(600, pairs)
    got = {r.node: r.component for r in components(df).collect()}
    assert got == {i: want[i] for i in {x for p in pairs if p[0] != p[1] for x in p}}
    assert components(df.limit(0)).collect() == []


def brute_vectors(rows, threshold=0.93):
    use = [v is not None and len(v) > 0 and all(x is not None and np.isfinite(x) for x in v) and any(v) and label is not None for _, v, label in rows]
    pairs = []
    for a in range(len(rows)):
        for b in range(a):
            if use[a] and use[b] and rows[a][2] == rows[b][2] and len(rows[a][1]) == len(rows[b][1]):
                x, y = np.float32(rows[a][1]).astype(float), np.float32(rows[b][1]).astype(float)
                if x @ y / (np.linalg.norm(x) * np.linalg.norm(y)) >= threshold:
                    pairs.append((b, a))
    links = collections.Counter(x for p in pairs for x in p)
    group = union(len(rows), pairs)
    least = {}
    for i, g in enumerate(group):
        least[g] = min(least.get(g, rows[i][0]), rows[i][0])
    return collections.Counter((rows[i][0], links[i], least[g], rows[i][0] == least[g]) for i, g in enumerate(group))


def check_vectors(spark, rows, **how):
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").selectExpr("*", "'c' AS cid", "'c' AS cell", "'c' AS f1")
    got = collections.Counter(tuple(r) for r in vectors.near_duplicates(df, **how).select("vec_id", "n_links", "component_id", "kept").collect())
    assert got == brute_vectors(rows)


def test_vectors_equal_brute_force(spark):
    rng = np.random.default_rng(8)
    rows = []
    for centre in rng.normal(size=(6, 8)):
        for _ in range(40):
            rows.append((len(rows), (centre + rng.normal(size=8) * rng.choice([0.05, 0.4, 1.0])).tolist(), int(rng.integers(0, 2))))
    rows += [(1000 + i, rows[3][1], rows[3][2]) for i in range(20)]
    check_vectors(spark, rows)
    check_vectors(spark, rows, cell_rows=20, block=16)


def test_odd_vectors(spark):
    nan = float("nan")
    rows = [(1, None, 1), (2, [], 1), (3, [0.0, 0.0], 1), (4, [1.0, nan], 1), (5, [1.0, float("inf")], 1), (6, [1.0, None], 1), (7, [1.0, 0.0], None)]
    rows += [(8, [1.0, 0.0], 1), (9, [2.0, 0.0], 1), (9, [2.0, 0.0], 1), (10, [1.0, 0.0, 0.0], 1), (11, [-1.0, 0.0], 1), (12, [1.0, 0.0], 2), (13, [0.0, 1.0], 1), (14, [-0.0, 1.0], 1)]
    check_vectors(spark, rows)
    empty = spark.createDataFrame([], "vec_id long, embedding array<float>, label int")
    assert vectors.near_duplicates(empty).collect() == []


def test_vector_query(spark, sf_dir):
    rows = [tuple(r) for r in spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", "label").collect()]
    got = collections.Counter(tuple(r) for r in op5(spark, sf_dir).select("vec_id", "n_links", "component_id", "kept").collect())
    assert got == brute_vectors(rows)


def test_pipeline_stages(spark, make_docs, sf_dir):
    import corpus_pipeline as p

    rng = np.random.default_rng(6)
    english = "the and with this that which were from have been they their would there about".split()
    french = "le la les des une avec pour dans nous vous qui que sont était leur".split()
    rows = [(i, " ".join(rng.choice(english if i % 2 else french, 60)), "en" if i % 2 else "fr", f"s{i % 3}") for i in range(60)]
    rows += [(100, rows[3][1], "en", "s0"), (101, rows[3][1] + " more", "en", "s1"), (102, "12 34 ...", "en", "s1"), (103, None, "en", "s1"), (104, "", None, "s2")]
    docs = make_docs(rows)
    one = p.language(spark, docs, sf_dir)
    assert one.columns == docs.columns
    assert {r.doc_id for r in one.collect()} == {r[0] for r in rows} - {102, 103, 104}
    two = p.near_duplicates(spark, one, sf_dir)
    assert {r.doc_id for r in two.collect()} == set(range(60)) and two.columns == docs.columns
    three = p.mixture(spark, two, sf_dir)
    count = collections.Counter(r.doc_id for r in three.collect())
    assert set(count) == set(range(60)) and max(count.values()) <= 2 and three.columns == docs.columns
    four = p.pack(spark, three, sf_dir).collect()
    assert collections.Counter(r.doc_id for r in four) == count


def test_pipeline_runs(spark, sf_dir):
    import corpus_pipeline as p

    assert [name for name, _ in p.STAGES] == ["language", "near_duplicates", "mixture", "packing"]
    assert p.run(spark, sf_dir).count() > 0


def test_repeated_rows_leave_one(spark, make_docs, sf_dir):
    import corpus_pipeline as p

    text = "one text that is long enough to have many shingles in it"
    out = p.near_duplicates(spark, make_docs([(1, text), (1, text), (2, text), (3, "another one with other words entirely so")]), sf_dir)
    assert sorted(r.doc_id for r in out.collect()) == [1, 3]


def test_rows_that_share_an_id_are_decided_one_by_one(spark, make_docs, sf_dir):
    import corpus_pipeline as p

    rng = np.random.default_rng(8)
    english = "the and with this that which were from have been they their would there about".split()
    a, b, c, d, e = (" ".join(rng.choice(english, 60)) for _ in range(5))
    rows = [(5, a), (7, a + " more"), (5, b), (3, b + " more"), (None, c), (9, c + " more"), (None, d), (None, None), (None, e), (None, e + " more"), (None, e)]
    docs = make_docs(rows + [(20, "12 34 ..."), (20, d + " the and with " + a)])
    one = p.language(spark, docs, sf_dir)
    assert collections.Counter((r.doc_id, r.text) for r in one.collect()) == collections.Counter(rows[:7] + rows[8:] + [(20, d + " the and with " + a)])
    two = [(r.doc_id, r.text) for r in p.near_duplicates(spark, one, sf_dir).collect()]
    left = [t for t in two if t not in ((None, e), (None, e + " more"))]
    assert sorted(left, key=str) == sorted([(5, a), (3, b + " more"), (9, c + " more"), (None, d), (20, d + " the and with " + a)], key=str)
    assert len(two) == len(left) + 1


def shuffled_bytes(spark):
    stages = spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), spark._jvm.java.util.ArrayList()))
    return sum(s.shuffleWriteBytes() for s in stages)


def test_vectors_are_not_copied_for_each_cell(spark):
    """Vectors without cluster structure visit all cells; what is shuffled follows the rows."""
    rng = np.random.default_rng(5)
    rows = [(i, v, i % 2) for i, v in enumerate(rng.normal(size=(2000, 32)).astype(np.float32).tolist())]
    rows += [(3000 + i, rows[i][1][:-1] + [rows[i][1][-1] + 0.01], rows[i][2]) for i in range(5)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").repartition(4)
    df = df.localCheckpoint()
    before = shuffled_bytes(spark)
    links = {r.vec_id: r.n_links for r in vectors.near_duplicates(df, cell_rows=50).select("vec_id", "n_links").collect()}
    assert {i for i, n in links.items() if n} == {*range(5), *range(3000, 3005)}
    assert shuffled_bytes(spark) - before < 6 * len(rows) * 32 * 4
