"""The example queries work on the numbers of a given table, every one of them."""

import pytest

from sigmatch.catalog import QUERIES


@pytest.mark.parametrize("query", ["jaro_pairs_examples", "worked_examples", "dp_cells"])
def test_examples_follow_the_customers(spark, tmp_path, query):
    for n in (3, 40):
        path = str(tmp_path / str(n))
        spark.range(n).selectExpr("id as c_custkey", "'Customer#' || lpad(id, 9, '0') as c_name").write.parquet(f"{path}/customer.parquet")
        got = [(r.id, r.shift) for r in QUERIES[query](spark, path).collect()]
        assert sorted(got) == sorted([(i, 0) for i in range(n)] + [(i, 1) for i in range(n - 1)])
