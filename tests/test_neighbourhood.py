"""The sorted neighbourhood is one order over all rows."""

import random

from sigmatch.operators import candidates


def test_neighbourhood_is_one_order(spark):
    rows = [(i, c + d) for i, (c, d) in enumerate((c, d) for c in "ABCDEFGH" for d in "XYZ")]
    shuffled = random.Random(2).sample(rows, len(rows))
    df = spark.createDataFrame(shuffled, "id long, s string").repartition(5)
    got = [tuple(r) for r in candidates.block_sorted_neighbourhood(df, 4).collect()]
    assert sorted(got) == [(i, j) for i in range(24) for j in range(i + 1, min(i + 4, 24))]
