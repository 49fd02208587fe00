"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Each figure is the mean of $BENCH_RUNS runs (3) after one that is not counted, as the paper reports means of repeated runs.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from sigmatch.operators.match import FieldSpec, counts, match
    from sigmatch.sources.populations import KIND, population
    from sigmatch.sources.tables import signed

    def lists(name: str, n: int):
        a, b = population(spark, sf, name, n=n), population(spark, sf, name, n=n, error=True)
        return a.where(f"id < {n}").persist(), b.where(f"id < {n}").persist()

    plans, signed_lists = {}, {}
    for name, n, methods in (
        ("ssn", 5000, ("sig", "sig_banded", "sig_osa")),
        ("lastname", 5000, ("sig_banded", "len_sig_banded")),
        ("address", 5000, ("sig_banded", "len_sig_banded")),
        ("ssn", 1500, ("osa", "banded", "sig_banded")),
    ):
        a, b = lists(name, n)
        sizes = counts(a, b)
        if n == 5000:
            signed_lists[name] = (a, b)
        for m in methods:
            plans[f"{name}_{n}_{m}"] = lambda a=a, b=b, m=m, sizes=sizes, kind=KIND[name]: match(a, b, FieldSpec(kind), m, sizes=sizes)
        plans[f"{name}_{n}_keys"] = lambda a=a, b=b, kind=KIND[name]: match(a, b, FieldSpec(kind), "native_one", plan="keys")
    runs = int(os.environ.get("BENCH_RUNS", "3"))
    took = {}
    for key, plan in plans.items():
        each = []
        for _ in range(runs + 1):  # the first run, which also compiles, does not count
            began = time.perf_counter()
            plan().write.format("noop").mode("overwrite").save()
            each.append(time.perf_counter() - began)
        took[key] = round(sum(each[1:]) / runs, 3)
    # Signatures of both lists, which the paper times apart.
    for name in ("ssn", "lastname", "address"):
        a, b = signed_lists[name]
        began = time.perf_counter()
        for df in (a, b):
            signed(df, KIND[name]).write.format("noop").mode("overwrite").save()
        took[f"{name}_5000_gen"] = round(time.perf_counter() - began, 3)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
