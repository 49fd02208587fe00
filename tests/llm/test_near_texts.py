"""Near-dedup goes by fingerprints, and groups too large for its first look lose no link."""

import random

import numpy as np

from sigmatch.llm import neardup, shingles, simhash


def edited(base, rng, n):
    words = list(base)
    for _ in range(n):
        words[rng.randrange(len(words))] = f"x{rng.randrange(10**6)}"
    return " ".join(words)


def components(df):
    return {r.doc_id: r.component_id for r in df.collect()}


def test_keep_one_goes_by_fingerprints(spark, monkeypatch):
    docs = spark.createDataFrame([(i, ("a b c d e f g h", "p q r s t u v w")[i % 2]) for i in range(4)], "doc_id long, text string")
    called = []
    monkeypatch.setattr(neardup, "_met", lambda *a, inner=neardup._met: called.append(1) or inner(*a))
    assert {r.doc_id for r in simhash.keep_one(docs).collect()} == {0, 1} and called


def test_large_groups_equal_the_exact_join(spark):
    rng = random.Random(9)
    base = [f"w{rng.randrange(5000)}" for _ in range(200)]
    texts = [edited(base, rng, rng.choice([1, 2, 3, 4])) for _ in range(60)] + [edited([f"v{rng.randrange(5000)}" for _ in range(80)], rng, 1) for _ in range(20)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    want = components(shingles.similar(docs))
    assert components(neardup.near_texts(docs, few=1, own_large=5, per_key=16)) == want


def test_rows_of_a_group_grow_with_its_texts(spark):
    # Texts near each other but not similar enough, and some that are: before, all their pairs became rows.
    rng = random.Random(3)
    base = [f"w{rng.randrange(5000)}" for _ in range(200)]
    docs = spark.createDataFrame([(i, edited(base, rng, rng.choice([4, 9]))) for i in range(150)], "doc_id long, text string")
    own = docs.selectExpr("doc_id", "xxhash64(text) as text_hash", "text")
    signed = neardup._signed(own, 5)
    n = signed.count()
    met = neardup._met(signed.select("node", "w0", "w1"), 0, 30, 1, 64)
    assert met.count() <= 8 * n
    want = components(shingles.similar(docs))
    assert components(neardup.near_texts(docs)) == want
    assert components(neardup.near_texts(docs, few=1, block=3000)) == want  # several blocks


def test_forest_connects_what_similar_pairs_connect():
    rng = random.Random(4)
    sets = [np.unique(np.array([rng.randrange(40) for _ in range(rng.choice([1, 12, 30]))], np.uint64)) for _ in range(60)]
    near = [(i, j) for i in range(60) for j in range(i) if 5 * len(np.intersect1d(sets[i], sets[j])) >= 4 * len(np.union1d(sets[i], sets[j]))]

    def roots(links):
        root = list(range(60))
        for _ in root:
            for i, j in links:
                root[i] = root[j] = min(root[i], root[j])
        return root

    us, vs = neardup.similar_forest(sets, 0.8)
    assert roots(near) == roots(list(zip(us, vs))) and len(us) < 60
