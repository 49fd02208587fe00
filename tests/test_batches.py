"""Batch forms against the definitions, long strings, and where the nested plan runs."""

import random

import numpy as np
import pandas as pd
import pytest

from sigmatch.functions import distance as D
from sigmatch.operators.match import FieldSpec, match


def some(n, rng):
    return ["".join(rng.choice("abcd") for _ in range(rng.randint(0, 9))) for _ in range(n)]


@pytest.mark.parametrize("convention", ["pairs", "classic"])
def test_similarities_by_batch(convention):
    rng = random.Random(1)
    a, b = some(4000, rng), some(4000, rng)
    assert np.allclose(D.jaro_batch(a, b, convention), [D.jaro_of(x, y, convention) for x, y in zip(a, b)])
    for most, floor in ((None, 0.0), (4, 0.7)):
        assert np.allclose(D.jaro_winkler_batch(a, b, 0.1, most, floor, convention), [D.jaro_winkler_of(x, y, 0.1, most, floor, convention) for x, y in zip(a, b)])
    for unequal in ("pad", "reject", "prefix"):
        assert D.hamming_batch(a, b, unequal) == [D.hamming_of(x, y, unequal) for x, y in zip(a, b)]


def test_long_strings_stay_apart_and_do_not_overflow():
    long = "ab" * 16_600
    assert D.osa_batch([long, "a"], ["b", long]).tolist() == [33_199, 33_199]
    a = pd.Series(["abc", None, "x" * 30_000, "abd"] * 500)
    b = pd.Series(["acb", "a", "x" * 29_999, ""] * 500)
    got = D._batched(a, b, lambda x, y: D.within_batch(x, y, 1))
    assert got.tolist() == [True, None, True, False] * 500


def test_larger_side_streams_in_many_tasks(spark):
    left = spark.createDataFrame([(i, f"{i:05}") for i in range(300)], "id long, s string").coalesce(1)
    right = spark.createDataFrame([(i, f"{i:05}") for i in range(200)], "id long, s string").coalesce(1)
    for a, b, side in ((left, right, "BuildRight"), (right, left, "BuildLeft")):
        plan = match(a, b, FieldSpec("digits"), "sig")
        assert side in plan._jdf.queryExecution().executedPlan().toString()
        assert plan.rdd.getNumPartitions() > 1
