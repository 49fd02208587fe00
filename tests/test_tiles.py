"""Set joins over blocks against all pairs."""

import math
import random

import pytest

from sigmatch.operators import candidates, tiles


def gram_set(s, q):
    return {s[i : i + q] for i in range(max(len(s) - q + 1, 1))}


@pytest.fixture(scope="module")
def lists(spark):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("ABCä\U0001f600") for _ in range(rng.randint(0, 9)))
    made = [[(i, word()) for i in range(n)] + [(900, None), (901, "ABCABCABCABC" * 8)] for n in (160, 140)]
    return made, [spark.createDataFrame(rows, "id long, s string") for rows in made]


def all_pairs(rows, q, test):
    a, b = ([(i, gram_set(s, q)) for i, s in r if s is not None] for r in rows)
    return sorted((i, j) for i, x in a for j, y in b if x & y and test(len(x & y), len(x), len(y)))


def pairs(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("least", [0.3, 0.5, 0.8, 1.0])
def test_set_joins_give_the_pairs_of_all(lists, monkeypatch, least):
    monkeypatch.setattr(tiles, "BLOCK", 50)
    rows, (a, b) = lists
    assert pairs(candidates.block_bigram(a, b, least)) == all_pairs(rows, 2, lambda s, n, m: s >= least * min(n, m))
    for q in (1, 2, 4):
        assert pairs(candidates.qgram_prefix_join(a, b, least, q)) == all_pairs(rows, q, lambda s, n, m: s >= least * (n + m - s))


@pytest.mark.parametrize("q", [2, 3, 5])
def test_canopies_give_the_pairs_of_all(lists, monkeypatch, q):
    monkeypatch.setattr(tiles, "BLOCK", 50)
    rows = [(i, gram_set(s, q)) for i, s in lists[0][0] if s is not None]
    idf = {g: math.log((len(rows) + 1) / sum(g in x for _, x in rows)) for g in set().union(*(x for _, x in rows))}
    dot = lambda x, y: sum(idf[g] ** 2 for g in x & y)
    near = {(i, j): dot(x, y) / math.sqrt(dot(x, x) * dot(y, y)) for i, x in rows for j, y in rows if i < j}
    got = pairs(candidates.block_canopy(lists[1][0], 0.4, q))
    assert len(got) == len(set(got)) and {p for p, c in near.items() if c >= 0.4 + 1e-9} <= set(got) <= {p for p, c in near.items() if c >= 0.4 - 1e-9}


def test_shared_grams_make_no_rows(spark):
    """All strings share two bigrams of twelve: no join on grams, whose rows grow with the square of the list."""
    df = spark.createDataFrame([(i, f"THE{i:09d}") for i in range(20)], "id long, s string")
    for made in (candidates.block_bigram(df, df, 0.8), candidates.qgram_prefix_join(df, df, 0.7), candidates.block_canopy(df, 0.5)):
        assert "Generate explode(array_distinct" not in made._jdf.queryExecution().optimizedPlan().toString()
        assert "Join" not in made._jdf.queryExecution().optimizedPlan().toString()
