"""Operators against brute force, and their edge cases: nulls, empty and long texts, ties, repeats, empty tables."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from sigmatch.llm import anomaly, common, cotrain, decontaminate, mixing, quoting, shards, simhash, substring, toxicity, urlrules

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def make(spark, texts, ids=None):
    ids = list(range(len(texts))) if ids is None else ids
    return spark.createDataFrame([(i, t, "en", f"s{(i or 0) % 3}", len(t or "")) for i, t in zip(ids, texts)], DOCS)


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(1)
    vocab = [f"w{i}" for i in range(400)]
    base = [" ".join(rng.choice(vocab) for _ in range(rng.choice([3, 40, 90, 300]))) for _ in range(60)]
    near = [" ".join([*b.split()[:-1], "changed"]) for b in base[:10]]
    return [*base, *base[:8], *near, None, "", "  \n ", "one", "a b c d " * 400]


def test_components(spark):
    links = spark.createDataFrame([(1, 2), (2, 3), (9, 8), (5, 5), (3, 1), (8, 7), (20, 1)], "u long, v long")
    assert {tuple(r) for r in common.connected_components(links).collect()} == {(1, 1), (2, 1), (3, 1), (20, 1), (7, 7), (8, 7), (9, 7)}
    assert common.connected_components(links.limit(0)).count() == 0


def test_simhash_equals_brute_force(spark, texts):
    got = {r.doc_id: r for r in simhash.near_duplicates(make(spark, texts)).collect()}
    prints = [int.from_bytes(simhash.fingerprint_bytes(t), "big") for t in texts]
    root = list(range(len(texts)))
    for _ in texts:
        for i, a in enumerate(prints):
            for j, b in enumerate(prints):
                if (a ^ b).bit_count() <= 4:
                    root[i] = root[j] = min(root[i], root[j])
    assert {i: r.component_id for i, r in got.items()} == dict(enumerate(root))
    assert all(r.w0 & (2**64 - 1) == prints[i] for i, r in got.items())
    assert simhash.near_duplicates(make(spark, [])).count() == 0


def test_simhash_runs_of_any_length(spark):
    rng = np.random.default_rng(2)
    center = int(rng.integers(1 << 62))
    values = sorted({center ^ int(sum(1 << int(b) for b in rng.choice(64, 3, replace=False))) for _ in range(300)})
    rows = [(i, v - (1 << 64) if v >= 1 << 63 else v) for i, v in enumerate(values)]
    df = spark.createDataFrame(rows, "node long, w0 long")
    want = None
    for small, hot in ((2, 10), (5, 10_000), (400, 10_000)):
        parts = {r.node: r.root for r in common.connected_components(simhash.near_links(df, small_run=small, hot_run=hot, block=7)).collect()}
        want = want or parts
        assert parts == want


def test_keep_one_leaves_one_of_each_group(spark, texts):
    docs = make(spark, texts)
    kept = {r.doc_id for r in simhash.keep_one(docs).collect()}
    assert not kept & set(range(60, 68)) and {r.text for r in simhash.keep_one(docs).collect()} >= {None, "", "  \n "}
    assert simhash.keep_one(docs).columns == docs.columns


def test_substring_equals_brute_force(spark, texts):
    rng = random.Random(3)
    more = [" ".join(rng.choice("abc"[: rng.choice([1, 2, 3])]) for _ in range(rng.choice([34, 35, 36, 90]))) for _ in range(20)]
    rows = list(enumerate([*texts, *more, " ".join(map(str, range(60))), " ".join(map(str, range(20, 90)))]))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {(r.doc_id, r.n_words, r.n_removed, hashlib.sha256(r.kept_text.encode()).hexdigest()) for r in substring.remove_repeats(df).collect()}
    assert got == set(substring.brute_force(rows))
    assert substring.remove_repeats(df.limit(0)).count() == 0


def test_mix_meets_budgets(spark, texts):
    docs = make(spark, texts).withColumn("source", F.when(F.col("doc_id") % 7 == 0, None).otherwise(F.col("source")))
    rows = mixing.mix(docs).collect()
    assert len(rows) == len(texts) and all(0 <= r.taken <= 2 * r.size for r in rows)
    by = {}
    for r in rows:
        by.setdefault(r.source, [0, r.target])[0] += r.taken
    assert all(abs(a - t) < 1 for a, t in by.values())
    assert Counter(map(tuple, mixing.mix(docs.repartition(5)).collect())) == Counter(map(tuple, rows))
    taken = mixing.take(docs)
    assert taken.columns == docs.columns
    assert taken.select(F.sum(mixing.word_count("text"))).head()[0] == sum(r.taken for r in rows)
    assert mixing.mix(docs.limit(0)).count() == 0


def test_shards_are_exact_and_hypergeometric(spark, texts):
    rows = shards.shard_ids(make(spark, texts), n_shards=5).collect()
    sizes = Counter(r.shard for r in rows)
    assert max(sizes.values()) - min(sizes.values()) <= 1 and sum(sizes.values()) == len(texts)
    assert all(sorted(r.slot for r in rows if r.shard == s) == list(range(n)) for s, n in sizes.items())
    assert shards.shard_ids(make(spark, [])).count() == 0
    rng = random.Random(1)
    draws = Counter(shards.hypergeometric(rng, 6, 4, 5) for _ in range(20000))
    assert abs(draws[3] / 20000 - 120 / 252) < 0.02 and set(draws) <= {1, 2, 3, 4, 5}
    m = shards.communication_matrix([5, 0, 9], [7, 7], 3)
    assert [sum(r) for r in m] == [5, 0, 9] and [sum(c) for c in zip(*m)] == [7, 7]


def test_urls(spark):
    urls = ["http://A.Example.org/es/1", "http://x.org", "http://x.org/", "http://example.org/en/12?x", "http://y.com/fr/1#a", "http://y.com/de/1", "nothing", None, "http://spam.net/de/3"]
    got = {r.page_id: r for r in urlrules.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")).collect()}
    assert [got[i].rule for i in range(9)] == ["example.org/es/", None, "org/", "example.org/en/1", "com/fr/", "com/de/", None, None, None]
    assert (got[0].host, got[0].path, got[6].host, got[7].path) == ("a.example.org", "/es/1", "", "")
    assert all(r.verdict in ("allow", "block") for r in got.values())
    assert urlrules.judge(spark.createDataFrame([], "page_id long, url string")).count() == 0


def test_quotes_are_linked_and_removed(spark):
    rows = [(1, 0, "user", "How are you?"), (1, 1, "assistant", "Fine, thanks."), (1, 2, "user", "Ann wrote:\n> how ARE you\nSame as ever."), (1, 3, "user", "> > How are you?\n> Same as ever.\nGood."), (2, 0, "user", None), (2, 1, "user", "")]
    got = {(r.conv_id, r.turn): r for r in quoting.link(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert (got[1, 2].content, got[1, 2].reply_to, got[1, 2].n_linked) == ("Same as ever.", 0, 1)
    assert (got[1, 3].content, got[1, 3].reply_to, got[1, 3].max_level, got[1, 3].thread, got[1, 3].depth) == ("Good.", 2, 2, 0, 2)
    assert (got[1, 1].reply_to, got[2, 0].content, got[2, 0].reply_to, got[2, 1].reply_to) == (0, "", None, 0)
    assert sorted(r.place for k, r in got.items() if k[0] == 1) == [0, 1, 2, 3]


def test_leaks_are_found_with_other_numbers(spark):
    item = "A train leaves Paris at 5 km per hour and then Anna counts 12 apples while 7 birds of the river sing loudly near the old mill"
    same = "before it all " + item + " and after"
    other = "some text here " + item.replace(" 5 ", " 9 ").replace("12", "40").replace("Anna", "Maria") + " more text"
    mixed = item.replace("12", "5").replace(" 7 ", " 5 ")
    docs = make(spark, [same, other, "nothing to see in this text at all my friend of the house", None, "", mixed])
    bench = spark.createDataFrame([(0, item), (1, None), (2, "short one")], "item_id long, text string")
    got = {r.doc_id: r for r in decontaminate.find_leaks(docs, bench).collect()}
    assert {0, 1} <= set(got) and not {2, 3, 4} & set(got)
    assert not got[0].reparameterised and got[1].reparameterised
    assert {r.doc_id for r in decontaminate.remove_leaks(docs, bench).collect()} >= {2, 3, 4}


def test_grammar_reads_clauses():
    lexicon = toxicity.Lexicon({"idiot": 3.0}, {})
    tags = lambda t: [i for i, v in enumerate(lexicon.features(t)[: toxicity.N_TAGS]) if v]
    assert tags("you idiot") == [2] and tags("idiot") == [0] and tags("not an idiot") == [8] and tags("he said idiot.") == [6] and tags("nothing here") == []
    assert tags("you there. idiot") == [0]


def test_toxicity_learns_held_out(spark):
    rng = random.Random(7)
    texts = [" ".join(rng.choice(["sun", "moon", "tree", "house"]) for _ in range(20)) + (" grumblo sun" if i % 4 == 0 else "") for i in range(400)]
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(400)], "doc_id long, toxic int")
    rows = toxicity.score(make(spark, [*texts, None, ""]), labels).collect()
    assert len(rows) == 402 and all(0 <= r.score <= 1 for r in rows)
    assert all(r.predicted == int(r.doc_id % 4 == 0) for r in rows if r.held_out and r.doc_id < 400)


def test_statistics_and_forest(spark, texts):
    labels = spark.createDataFrame([(i, 1) for i in range(60)], "doc_id long, quality int")
    rows = anomaly.score_documents(make(spark, texts), labels).collect()
    assert len(rows) == len(texts)
    by = {r.doc_id: r for r in rows}
    last = by[len(texts) - 1]
    assert (last.n_words, last.n_repeat_words, last.base_failed, last.kept) == (1600, 1600, True, False)
    assert by[len(texts) - 5].n_words == 0 and by[len(texts) - 5].base_failed
    assert anomaly.calibrate({1: 5, 2: 5}, 1.0, 10, 0.6) == 0.2
    assert anomaly.calibrate({1: 90, 2: 9, 5: 1}, 1.0, 10, 0.6, {2: 1, 4: 3, 5: 6}, 0.97) == 0.2
    assert anomaly.calibrate({}, 1.0, 10, 0.6, {4: 3}) == 0.6 and anomaly.calibrate({3: 4}, 1.0, 10, 0.6, {}) == 0.3
    x = np.array([[i / 100, 0.0] for i in range(100)] + [[0.5, 1.0]] * 30)
    assert anomaly.telling(x, np.repeat([1.0, 0.0], [100, 30])).tolist() == [1]
    assert anomaly.telling(x, np.full(130, np.nan)).tolist() == [0, 1]


def test_cotraining_keeps_good(spark, texts):
    good = [t for t in texts if t]
    bad = [" ".join(f"{w}***" for w in t.split()) for t in good]
    docs = make(spark, good + bad)
    labels = spark.createDataFrame([(i, int(i < len(good))) for i in range(0, 2 * len(good), 2)], "doc_id long, quality int")
    kept = {r.doc_id for r in cotrain.keep_good(docs, labels).collect()}
    right = sum((i in kept) == (i < len(good)) for i in range(2 * len(good)))
    assert right >= 0.95 * 2 * len(good)
    assert cotrain.keep_good(docs, labels.limit(0)).count() == docs.count()
