import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from sigmatch.functions import distance as D
from sigmatch.functions import signature as S


def osa(a, b):
    return int(D.osa_batch([a], [b])[0])


def within(a, b, k, **flags):
    return bool(D.within_batch([a], [b], k, **flags)[0])


@pytest.mark.parametrize("a, b, d", [("Saturday", "Sunday", 3), ("Sat", "Sun", 2), ("CA", "ABC", 3), ("SMITH", "SMIHT", 1), ("31", "122", 3), ("", "A", 1), ("", "", 0)])
def test_distance_examples(a, b, d):
    assert osa(a, b) == d == osa(b, a)


def test_banded_equals_distance_and_its_flags_change_nothing():
    rng = random.Random(4)
    pairs = [("".join(rng.choice("abc") for _ in range(rng.randint(1, 7))), "".join(rng.choice("abc") for _ in range(rng.randint(1, 7)))) for _ in range(3000)]
    a, b = map(list, zip(*pairs))
    d = D.osa_batch(a, b)
    for k in (1, 2, 3):
        for strip, stop, gate in itertools.product((True, False), repeat=3):
            assert np.array_equal(D.within_batch(a, b, k, strip=strip, early_stop=stop, length_gate=gate), d <= k)


def test_banded_rejects_empty_strings_unless_asked():
    assert not within("", "A", 1)
    assert within("", "A", 1, empty="distance")
    assert not within("31", "122", 1)


def test_cells_of_the_banded_check():
    assert D.dp_cells_of("Sunday", "Saturday", 2) == (17, 15, 16)
    assert D.dp_cells_of("Sunday", "Saturday", 1, length_gate=False)[0] == 8
    assert D.dp_cells_of("Sunday", "Saturday", 1) == (0, 0, 0)


def test_similarities():
    assert round(D.jaro_of("SMITH", "SMIHT"), 3) == 0.967
    assert round(D.jaro_winkler_of("SMITH", "SMIHT"), 3) == 0.977
    assert round(D.jaro_of("SMITH", "SMIHT", "classic"), 3) == 0.933
    assert D.jaro_of("SMITH", "JONES") == 0.0
    assert D.jaro_winkler_of("abcdefghijkl", "abcdefghijkx") <= 1
    assert (D.hamming_of("abc", "abd"), D.hamming_of("abc", "ab"), D.hamming_of("abc", "ab", "reject"), D.hamming_of("abc", "ab", "prefix")) == (1, 1, None, 0)


def test_signatures(spark):
    df = spark.createDataFrame([("SMITH", "8005551212")], "a string, d string")
    row = df.select(S.letter_signature(F.col("a"), 1).alias("a"), S.digit_signature(F.col("d")).alias("d"), S.letter_signature(F.lit("smith"), 1).alias("low")).head()
    assert (row.a, row.d, row.low) == (790912, 17006811, 790912)
    pairs = [("213-333-3333", "213-333-4444", 3), ("13245", "12345", 0), ("123456", "12345", 1), ("1234", "12345", 1), ("12346", "12345", 2), ("123456", "1234566", 1)]
    got = spark.createDataFrame(pairs, "a string, b string, d int").select("d", S.diff_bits(S.digit_signature(F.col("a")), S.digit_signature(F.col("b"))).alias("n"), S.diff_bits_loop(S.digit_signature(F.col("a")).cast("bigint"), S.digit_signature(F.col("b")).cast("bigint")).alias("loop")).collect()
    assert all(r.d == r.n == r.loop for r in got)


def test_filters_lose_nothing_and_flags_are_unsafe(spark):
    rng = random.Random(5)
    words = [("".join(rng.choice("ABC1") for _ in range(rng.randint(1, 6))), "".join(rng.choice("ABC1") for _ in range(rng.randint(1, 6)))) for _ in range(2000)] + [("ABC", "ABB")]
    df = spark.createDataFrame([(a, b, osa(a, b)) for a, b in words], "a string, b string, d int")
    a, b = F.col("a"), F.col("b")
    for cap in (1, 2):
        assert df.where(S.diff_bits(S.letter_signature(a, cap), S.letter_signature(b, cap)) + S.diff_bits(S.digit_signature(a), S.digit_signature(b)) > 2 * F.col("d")).count() == 0
    wide = S.diff_bits(S.letter_signature(a, 3), S.letter_signature(b, 3), wide=True)
    assert df.where(wide > 2 * F.col("d")).count() == 0
    assert df.where(S.two_sided_excess(S.letter_signature(a), S.letter_signature(b)) > F.col("d")).count() == 0
    assert df.where(D.osa_within_one(a, b) != (F.col("d") <= 1)).count() == 0
    flags = df.where("a = 'ABC' and b = 'ABB'").select(S.signature_flags(a).alias("x"), S.signature_flags(b).alias("y"), S.diff_bits(S.letter_signature(a), S.letter_signature(b)).alias("n")).head()
    assert flags.n + (flags.x.equal_neighbours != flags.y.equal_neighbours) == 3  # one edit, more than two bits


def test_nulls_and_unicode(spark):
    df = spark.createDataFrame([(None, "a"), ("straße", "strasse"), ("é", "e")], "a string, b string")
    assert [r.d for r in df.select(D.osa_distance("a", "b").alias("d")).collect()] == [None, 2, 1]


def test_dp_cells_column(spark):
    rows = spark.createDataFrame([("Sunday", "Saturday"), (None, "a"), ("", "a")], "a string, b string")
    got = rows.select(D.dp_cells(2)("a", "b").alias("c")).select("c.inside", "c.outside", "c.after_stop").collect()
    assert [tuple(r) for r in got] == [(17, 15, 16), (None, None, None), (0, 0, 0)]
