"""Near-dedup against brute force on either side of the threshold."""

import random

from sigmatch.llm import shingles, simhash


def test_similar_equals_brute_force(spark):
    rng = random.Random(5)
    texts = []
    for i in range(25):
        base = [f"w{rng.randrange(5000)}" for _ in range(rng.choice([12, 60, 150]))]
        texts.append(" ".join(base))
        for cut in (1, 2, 4, 8):
            texts.append(" ".join(base[cut:] + [f"x{rng.randrange(5000)}" for _ in range(rng.choice([0, cut]))]))
        if i % 5 == 0:
            texts.append(texts[-1])
    sets = [{tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} for w in map(str.split, texts)]
    near = [(i, j) for i, a in enumerate(sets) for j, b in enumerate(sets) if i < j and 5 * len(a & b) >= 4 * len(a | b)]
    root = list(range(len(texts)))
    for _ in texts:
        for i, j in near:
            root[i] = root[j] = min(root[i], root[j])
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {r.doc_id: r.component_id for r in shingles.similar(docs).collect()} == dict(enumerate(root))
    assert {r.doc_id for r in simhash.keep_one(docs).collect()} == set(root)
