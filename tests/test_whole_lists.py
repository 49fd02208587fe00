"""Registered operators take whole lists, not the sample of the experiments."""

import random

import pytest

from sigmatch.catalog import ORACLE, QUERIES
from sigmatch.operators.match import dedup


@pytest.fixture(scope="module")
def many(spark, tmp_path_factory):
    """6,000 words: 3,000 far apart, each with a neighbour that differs in its last letter."""
    rng = random.Random(4)
    base = {"".join(rng.choice("ABCDEFGHIJKLMNOPQRSTUVWXY") for _ in range(11)) for _ in range(3000)}
    path = tmp_path_factory.mktemp("lists")
    text = " ".join(w + x for w in base for x in "AZ")
    spark.createDataFrame([(0, text, "en")], "doc_id long, text string, lang string").write.parquet(str(path / "documents.parquet"))
    return str(path), 2 * len(base)


def test_operators_take_every_string(spark, many):
    path, n = many
    assert QUERIES["dedup_pairs"](spark, path).count() == n // 2
    parts = QUERIES["dedup_components"](spark, path)
    assert (parts.count(), parts.select("component").distinct().count()) == (n, n // 2)
    assert QUERIES["best_match_per_record"](spark, path).count() == n
    assert QUERIES["unmatched_records"](spark, path).count() == 0


def test_only_samples_have_all_pairs_sql():
    assert "sample_dedup_pairs" in ORACLE and "dedup_pairs" not in ORACLE


def test_dedup_follows_long_chains(spark):
    df = spark.createDataFrame([(i, "A" * i) for i in range(1, 81)], "id long, s string")
    assert {tuple(r) for r in dedup(df).collect()} == {(i, 1) for i in range(1, 81)}
