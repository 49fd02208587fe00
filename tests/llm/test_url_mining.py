"""Rules are mined from all tokens of a URL, and of any length."""

from itertools import product

from pyspark.sql import functions as F

from sigmatch.llm import urlrules

ROWS = "tokens array<string>, verdict string, n long"


def rules(spark, rows):
    df = spark.createDataFrame(rows, ROWS).withColumn("tokens", F.array_sort("tokens"))
    return {(tuple(r.antecedent), r.verdict) for r in urlrules.mine(df).collect()}


def test_long_urls_lose_no_token(spark):
    filler = [f"p:w{i:02}" for i in range(24)]
    got = rules(spark, [([*filler, "p:zz"], "block", 50), (filler, "allow", 50)])
    assert (("p:zz",), "block") in got and all(len(a) == 1 for a, _ in got)


def test_four_tokens_that_tell_together(spark):
    some = [([t for t, on in zip("abcd", bits) if on], "block" if all(bits) else "allow", 10) for bits in product((0, 1), repeat=4)]
    assert (("a", "b", "c", "d"), "block") in rules(spark, some)


def test_tokens_of_the_same_urls_each_judge(spark):
    got = rules(spark, [(["h:bad", "d:bad.net"], "block", 30), (["h:good", "d:good.net"], "allow", 30)])
    assert got == {(("h:bad",), "block"), (("d:bad.net",), "block"), (("h:good",), "allow"), (("d:good.net",), "allow")}
