"""Jaro measures of numbers by tiles against the pair by pair functions, and the tables of all methods that use them."""

import random

import pytest

from sigmatch.catalog import QUERIES
from sigmatch.functions import distance
from sigmatch.operators import candidates, jaro_tiles
from sigmatch.operators import match as matching
from sigmatch.operators.match import FieldSpec, match


def numbers(seed):
    rng = random.Random(seed)
    return ["".join(rng.choice("0123" if rng.random() < 0.8 else "0123456789") for _ in range(rng.choice((1, 2, 5, 9, 9, 9, 12, 16)))) for _ in range(120)]


@pytest.mark.parametrize("least, convention, boost", [(0.8, "classic", None), (0.6, "pairs", None), (0.0, "pairs", None), (0.8, "classic", (0.1, 4, 0.7)), (0.75, "pairs", (0.1, None, 0.0)), (0.99, "classic", (0.1, 2, 0.7))])
def test_tiles_score_as_the_functions_do(least, convention, boost):
    x, y = numbers(1), numbers(2)
    score = (lambda s, t: distance.jaro_of(s, t, convention)) if boost is None else (lambda s, t: distance.jaro_winkler_of(s, t, *boost, convention))
    got = sorted((u, v) for u, vs in jaro_tiles.similar(x, y, least, convention, boost) for v in vs.tolist())
    assert got == [(i, j) for i, s in enumerate(x) for j, t in enumerate(y) if score(s, t) >= least]


@pytest.mark.parametrize("method", ["jaro", "jaro_winkler"])
def test_blocks_meet_once_and_other_strings_are_kept(spark, monkeypatch, method):
    monkeypatch.setattr(jaro_tiles, "LEFT", 30)
    monkeypatch.setattr(jaro_tiles, "RIGHT", 50)
    monkeypatch.setattr(jaro_tiles, "ROWS", 7)
    rows = list(enumerate([*numbers(3), *numbers(3)[:20], None, "", "12-34", "12345678901234567", "1234567890123456\n", "١٢٣٤٥"]))
    df, field = spark.createDataFrame(rows, "id long, s string"), FieldSpec("digits", 1, convention="classic", max_prefix=4, boost_floor=0.7)
    pairs = lambda plan: sorted(tuple(r) for r in match(df, df, field, method, plan=plan).collect())
    want = pairs("nested")
    assert pairs("classes") == want
    assert matching.accepted(df, df, field, method).collect()[0].pairs == len(want)


@pytest.mark.parametrize("query", ["ssn_k1_jaro", "ssn_k1_jaro_winkler"])
def test_numbers_are_not_compared_in_a_nested_loop(spark, many, monkeypatch, query):
    monkeypatch.setattr(matching, "NESTED", 0)
    assert "NestedLoopJoin" not in QUERIES[query](spark, many)._jdf.queryExecution().executedPlan().toString()


@pytest.fixture(scope="module")
def many(spark, tmp_path_factory):
    path = tmp_path_factory.mktemp("many")
    spark.range(1, 400).selectExpr("id as c_custkey", "'Customer#' || lpad(id, 9, '0') as c_name").write.parquet(str(path / "customer.parquet"))
    return str(path)


def one_table(spark, many, monkeypatch, query):
    """The table of a query by value and by all pairs, and how often deletion keys were joined for the former."""
    want = sorted(tuple(r) for r in QUERIES[query](spark, many).collect())
    made, joined = candidates.deletion_key_pairs, []
    monkeypatch.setattr(candidates, "deletion_key_pairs", lambda *args: joined.append(1) or made(*args))
    monkeypatch.setattr(matching, "NESTED", 0)
    return sorted(tuple(r) for r in QUERIES[query](spark, many).collect()), want, len(joined)


def test_ssn_k1_confusion_joins_keys_once(spark, many, monkeypatch):
    got, want, joined = one_table(spark, many, monkeypatch, "ssn_k1_confusion")
    assert got == want and joined == 1


def test_phone_k1_confusion_joins_keys_once(spark, many, monkeypatch):
    got, want, joined = one_table(spark, many, monkeypatch, "phone_k1_confusion")
    assert got == want and joined == 1


def test_ssn_k2_confusion_joins_keys_once(spark, many, monkeypatch):
    got, want, joined = one_table(spark, many, monkeypatch, "ssn_k2_confusion")
    assert got == want and joined == 1
