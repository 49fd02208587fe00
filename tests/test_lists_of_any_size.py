"""Number lists with more pairs than ``max_pairs`` are planned, not refused (TooManyPairs before)."""

import pytest
from pyspark.sql import functions as F

from sigmatch.operators.match import FieldSpec, match

QUERIES = {"ssn_k1_hamming": ("hamming", 1), "ssn_k1_native_one": ("native_one", 1), "ssn_k1_osa": ("osa", 1), "ssn_k1_sig": ("sig", 1), "ssn_k1_sig_banded": ("sig_banded", 1), "ssn_k1_sig_osa": ("sig_osa", 1), "ssn_k2_banded": ("banded", 2), "ssn_k2_osa": ("osa", 2)}


@pytest.mark.parametrize("query", QUERIES)
def test_ninety_thousand_numbers_are_not_refused(spark, query):
    method, k = QUERIES[query]
    numbers = spark.range(90_000).select("id", F.lpad(F.col("id").cast("string"), 9, "0").alias("s"))
    got = match(numbers, numbers, FieldSpec("digits", k), method, plan="auto", sizes=(90_000, 90_000))
    assert got.columns == ["id1", "id2"]
    assert "NestedLoopJoin" not in got._jdf.queryExecution().executedPlan().toString() or method == "sig"
