import random

import pytest
from pyspark.sql import functions as F

from sigmatch import plans
from sigmatch.functions.distance import osa_batch, osa_within_one
from sigmatch.operators import candidates, linkage, measures
from sigmatch.operators.match import EXACT, FieldSpec, TooManyPairs, dedup, match
from sigmatch.streaming import lookups


@pytest.fixture(scope="module")
def words(spark):
    rng = random.Random(6)
    rows = [(i, "".join(rng.choice("ABCD") for _ in range(rng.randint(1, 6)))) for i in range(120)]
    return spark.createDataFrame(rows, "id long, s string"), rows


def brute(rows, k, upper=False):
    return {(i, j) for i, a in rows for j, b in rows if (not upper or i < j) and osa_batch([a], [b])[0] <= k}


def pairs(df):
    got = [tuple(r) for r in df.select("id1", "id2").collect()]
    assert len(got) == len(set(got))
    return set(got)


@pytest.mark.parametrize("method", EXACT)
def test_exact_methods_agree(words, method):
    df, rows = words
    assert pairs(match(df, df, FieldSpec(), method)) == brute(rows, 1)


@pytest.mark.parametrize("k", [1, 2])
def test_key_plans_lose_nothing(words, k):
    df, rows = words
    got = pairs(match(df, df, FieldSpec(k=k), "sig_banded", plan="keys"))
    assert got == brute(rows, k)
    near = osa_within_one(F.col("s1"), F.col("s2"))
    if k == 1:
        assert pairs(candidates.band_pairs(df, df, 1, "letters").where(near)) == pairs(candidates.length_bucket_pairs(df, df, 1).where(near)) == brute(rows, 1)


def test_labels_scope_and_guard(words):
    df, rows = words
    labels = match(df, df, FieldSpec(), emit="labels", scope="upper")
    assert labels.count() == 120 * 119 // 2
    assert labels.where("is_match").count() == len(brute(rows, 1, True))
    with pytest.raises(TooManyPairs):
        match(df, df, max_pairs=100)


def test_plan_filters_in_the_join_and_verifies_above(words):
    df, _ = words
    plan = match(df, df, FieldSpec("digits"), "sig_banded")
    assert plans.filter_in_join(plan) and plans.verifier_above_join(plan)
    assert not plans.all_pairs(match(df, df, plan="keys"))
    assert not plans.all_pairs(match(df, df, method="soundex"))


def test_dedup_finds_components(spark):
    df = spark.createDataFrame([(1, "AAAA"), (2, "AAAB"), (3, "AABB"), (4, "ZZZZ"), (5, "ZZZZ"), (6, None)], "id long, s string")
    assert {tuple(r) for r in dedup(df).collect()} == {(1, 1), (2, 1), (3, 1), (4, 4), (5, 4)}


def test_measures(words):
    df, rows = words
    row = measures.confusion(match(df, df), 120, "sig_banded", 1).head()
    assert (row.tp, row.fn) == (120, 0) and row.tp + row.fp == len(brute(rows, 1)) and row.fp + row.tn == 120 * 119
    stages = {r.stage: r.pairs for r in measures.cascade_counts(df, df, FieldSpec()).collect()}
    assert stages["all"] == 14400 and stages["len_sig"] <= min(stages["len"], stages["sig"])
    assert measures.length_pass_count(df, df, 1).head()[0] == stages["len"]
    a, b, c = measures.fit_quadratic([1, 2, 3, 4], [6, 11, 18, 27])
    assert (round(a, 6), round(b, 6), round(c, 6)) == (1, 2, 3)


def test_linkage_counts_points_and_ignores_nulls(spark):
    cols = "rec_id long, first_name string, last_name string, address string, phone string, gender string, ssn string, birthdate string"
    a = spark.createDataFrame([(1, "ANN", "SMITH", "1 ELM", "2125551234", "F", None, "01021990"), (2, "BOB", "JONES", "2 OAK", "3125551234", "M", "123456789", "03041980")], cols)
    b = spark.createDataFrame([(1, "ANN", "SMIHT", "1 ELM", "2125551234", "F", None, "01021990"), (2, None, None, None, None, None, "123456789", "03041980")], cols)
    for m in ("osa", "sig_banded"):
        assert {tuple(r) for r in linkage.link_records(a, b, linkage.with_method(linkage.RULES, m)).collect()} == {(1, 1, 14)}


def test_stream_equals_batch(spark, tmp_path):
    from datetime import datetime

    events = spark.createDataFrame([(1, datetime(2024, 1, 1), "ABCD"), (2, datetime(2024, 1, 2), "ABDC"), (3, datetime(2024, 1, 3), "XXXX")], "event_id long, ts timestamp, s string")
    events.write.parquet(str(tmp_path / "in"))
    kept = spark.createDataFrame([(7, "ABCD"), (8, "ABC")], "id long, s string")
    live = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    got = lookups.run_available(spark, lookups.match_stream(live, kept), str(tmp_path / "out"))
    want = {(1, 7), (1, 8), (2, 7), (2, 8)}
    assert {(r.event_id, r.id) for r in got.collect()} == {p for p in want if p != (2, 8)} | ({(2, 8)} if osa_batch(["ABDC"], ["ABC"])[0] <= 1 else set())
    again = lookups.run_available(spark, lookups.match_stream(live, kept), str(tmp_path / "out"))
    assert again.count() == got.count()
