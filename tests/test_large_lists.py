"""Lists whose pairs are too many to compare one by one: the same results, without all pairs."""

import random

import pytest

from sigmatch.catalog import QUERIES
from sigmatch.operators import candidates, measures
from sigmatch.operators import match as matching
from sigmatch.operators.match import ITEMS, FieldSpec, match


@pytest.fixture(scope="module")
def numbers(spark):
    rng = random.Random(3)
    rows = [(i, "".join(rng.choice("0123") for _ in range(rng.randint(1, 7)))) for i in range(150)] + [(900, None), (901, ""), (902, "0000000")]
    return spark.createDataFrame(rows, "id long, s string").repartition(2)


def pairs(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("method", (*ITEMS, "native_one", "len_sig"))
def test_large_lists_give_the_matches_of_all_pairs(numbers, monkeypatch, method):
    field = FieldSpec("digits", 2 if method != "native_one" else 1, convention="classic", max_prefix=4, boost_floor=0.7)
    want = pairs(match(numbers, numbers, field, method))
    monkeypatch.setattr(matching, "NESTED", 0)
    assert pairs(match(numbers, numbers, field, method, plan="auto", max_pairs=10)) == want


def test_large_confusions_count_by_value(numbers, monkeypatch):
    field = FieldSpec("digits", 1, convention="classic", max_prefix=4, boost_floor=0.7)
    want = pairs(measures.confusion_table(numbers, numbers, field, ("banded", "jaro_winkler", "hamming", "sig")))
    monkeypatch.setattr(matching, "NESTED", 0)
    assert pairs(measures.confusion_table(numbers, numbers, field, ("banded", "jaro_winkler", "hamming", "sig"))) == want


@pytest.fixture(scope="module")
def customers(spark, tmp_path_factory):
    """64,000 customers: over 4,000,000,000 pairs, which the nested plan refuses."""
    path = tmp_path_factory.mktemp("many")
    spark.range(64_000).selectExpr("id as c_custkey", "'Customer#' || lpad(id, 9, '0') as c_name").write.parquet(str(path / "customer.parquet"))
    return str(path)


@pytest.mark.parametrize("query", ["ssn_k1_native_one"])
def test_numbers_of_many_customers(spark, customers, query):
    assert QUERIES[query](spark, customers).where("id1 = id2").count() == 64_000


def test_bands_meet_only_within_reach(spark):
    """Both hold 111222, so that a band and the number of bits agree; six bits of the others differ."""
    df = spark.createDataFrame([(1, "111222333"), (2, "111222999"), (3, "111222339")], "id long, s string")
    assert (1, 2) not in {(r.id1, r.id2) for r in candidates.band_pairs(df, df, 1).collect()}


def test_length_buckets_meet_only_within_reach(spark):
    """Both hold 111222, so that a band and the number of bits agree; six bits of the others differ."""
    df = spark.createDataFrame([(1, "111222333"), (2, "111222999"), (3, "111222339")], "id long, s string")
    assert (1, 2) not in {(r.id1, r.id2) for r in candidates.length_bucket_pairs(df, df, 1, "digits").collect()}


def test_keys_are_not_broadcast(spark, tmp_path):
    """A small file may hold many keys: no side is sent to the driver because the file is small."""
    spark.range(50).selectExpr("id", "cast(123456 + 7 * id as string) as s").write.parquet(str(tmp_path / "s"))
    df = spark.read.parquet(str(tmp_path / "s"))
    assert "Broadcast" not in candidates.deletion_key_pairs(df, df, 1)._jdf.queryExecution().executedPlan().toString()


def test_dedup_keeps_its_plan_short_without_a_checkpoint_folder(spark, monkeypatch):
    monkeypatch.setattr(type(spark.sparkContext), "getCheckpointDir", lambda self: None)
    parts = matching.dedup(spark.createDataFrame([(i, "A" * i) for i in range(1, 6)], "id long, s string"))
    assert parts._jdf.queryExecution().analyzed().toString().count("Join ") <= 3
    assert {tuple(r) for r in parts.collect()} == {(i, 1) for i in range(1, 6)}


@pytest.mark.parametrize("method", ["jaro", "jaro_winkler"])
@pytest.mark.parametrize("most, floor", [(4, 0.7), (None, 0.0), (2, 0.0)])
def test_places_lose_no_pair(spark, method, most, floor):
    rng = random.Random(8)
    rows = [(i, "".join(rng.choice("012-") for _ in range(rng.choice((0, 1, 2, 5, 9, 9, 9, 12, 12, 13))))) for i in range(120)]
    df, field = spark.createDataFrame(rows, "id long, s string"), FieldSpec("digits", 1, convention="classic", max_prefix=most, boost_floor=floor)
    assert pairs(match(df, df, field, method, plan="classes")) == pairs(match(df, df, field, method))


def test_digits_out_of_reach_are_not_compared(spark):
    """All nine digits are shared, but few in reach of each other."""
    df = spark.createDataFrame([(1, "123456789"), (2, "789456123"), (3, "123456798")], "id long, s string")
    field = FieldSpec("digits", 1, convention="classic", max_prefix=4, boost_floor=0.7)
    for method in ("jaro", "jaro_winkler"):
        got = {(r.id1, r.id2) for r in matching._placed_pairs(df, df, field, method).collect()}
        assert (1, 3) in got and (1, 2) not in got


def test_dedup_of_long_chains_keeps_few_things_with_the_driver(spark, monkeypatch):
    """Checkpoints hand on what the planner infers of a plan, twice as much each round; staged files do not."""
    def refuse(self, *args):
        raise AssertionError("checkpointed")

    monkeypatch.setattr(type(spark.range(1)), "checkpoint", refuse)
    monkeypatch.setattr(type(spark.range(1)), "localCheckpoint", refuse)
    parts = matching.dedup(spark.createDataFrame([(i, "A" * i) for i in range(1, 41)] + [(50, None), (51, "B"), (52, "AAA")], "id long, s string"))
    assert {tuple(r) for r in parts.collect()} == {(i, 1) for i in range(1, 41)} | {(51, 1), (52, 1)}
