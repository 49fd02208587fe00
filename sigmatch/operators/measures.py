"""Accuracy, cost and growth measures."""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.signature import signature
from . import match as matching
from .match import FieldSpec, accepted, accepted_twins, counts, match, near_by_keys, signature_filter, weighed


def confusion(pred: DataFrame, n: int | DataFrame, method: str, k: int) -> DataFrame:
    """(method, k, tp, fn, fp, tn): a pair is true if its ids are equal; ``n`` entries in each list.  TN is arithmetic."""
    hit = pred.agg(F.coalesce(F.sum(F.expr("cast(id1 = id2 as bigint)")), F.lit(0)).alias("tp"), F.coalesce(F.sum(F.expr("cast(id1 <> id2 as bigint)")), F.lit(0)).alias("fp"))
    size = n if isinstance(n, DataFrame) else pred.sparkSession.range(1).select(F.lit(n).cast("bigint").alias("n"))
    out = hit.crossJoin(F.broadcast(size))  # one row each
    return out.select(F.lit(method).alias("method"), F.lit(k).alias("k"), "tp", (F.col("n") - F.col("tp")).alias("fn"), "fp", (F.col("n") * F.col("n") - F.col("n") - F.col("fp")).alias("tn"))


def rates(table: DataFrame) -> DataFrame:
    return table.withColumns({"sensitivity": F.round(F.col("tp") / (F.col("tp") + F.col("fn")), 6), "precision": F.round(F.col("tp") / F.nullif(F.col("tp") + F.col("fp"), F.lit(0)), 6)})


def confusion_table(left: DataFrame, right: DataFrame, field: FieldSpec, methods: Sequence[str]) -> DataFrame:
    """Up to ``NESTED`` pairs all are compared; beyond, accepted pairs are counted by value and those of equal ids by id.
    The candidates of the edit distances are made once."""
    left, right = left.persist(), right.persist()
    sizes = counts(left, right)
    n, k, out = F.lit(sizes[0]), F.lit(field.k), None
    near = near_by_keys(weighed(left), weighed(right), field.k).persist() if sizes[0] * sizes[1] > matching.NESTED else None
    for m in methods:
        if sizes[0] * sizes[1] <= matching.NESTED:
            part = confusion(match(left, right, field, m, sizes=sizes), sizes[0], m, field.k)
        else:
            both = accepted(left, right, field, m, near).crossJoin(F.broadcast(accepted_twins(left, right, field, m).select(F.col("pairs").alias("tp"))))
            fp = F.col("pairs") - F.col("tp")
            part = both.select(F.lit(m).alias("method"), k.alias("k"), "tp", (n - F.col("tp")).alias("fn"), fp.alias("fp"), (n.cast("bigint") * n - n - fp).alias("tn"))
        out = part if out is None else out.unionByName(part)
    return out


def cascade_counts(left: DataFrame, right: DataFrame, field: FieldSpec) -> DataFrame:
    """(stage, pairs): pairs in all, past the length test, past the signature test, past both."""
    near = F.abs(F.col("len1") - F.col("len2")) <= field.k
    small = signature_filter(F.col("g1"), F.col("g2"), field)
    sign = lambda df, n: df.select(F.col("s").alias(f"s{n}"), F.length("s").alias(f"len{n}"), signature(F.col("s"), field.kind, field.cap).alias(f"g{n}"))
    pairs = sign(left, 1).join(sign(right, 2), F.lit(True))
    row = pairs.agg(F.count(F.lit(1)).alias("all"), F.count_if(near).alias("len"), F.count_if(small).alias("sig"), F.count_if(near & small).alias("len_sig"))
    return row.select(F.expr("stack(4, 'all', `all`, 'len', len, 'sig', sig, 'len_sig', len_sig) as (stage, pairs)"))


def length_histogram(df: DataFrame) -> DataFrame:
    return df.groupBy(F.length("s").cast("bigint").alias("len")).agg(F.count(F.lit(1)).alias("n"))


def length_stats(df: DataFrame) -> DataFrame:
    n = F.length("s")
    return df.agg(F.min(n).cast("bigint").alias("shortest"), F.max(n).cast("bigint").alias("longest"), F.round(F.avg(n), 6).alias("mean"))


def length_pass_count(left: DataFrame, right: DataFrame, k: int) -> DataFrame:
    """How many pairs the length test passes, from the two histograms alone."""
    a, b = length_histogram(left).alias("a"), length_histogram(right).alias("b")
    near = a.select("len", "n").withColumn("len", F.explode(F.sequence(F.col("len") - k, F.col("len") + k))).alias("a")
    return near.join(b, F.col("a.len") == F.col("b.len")).agg(F.coalesce(F.sum(F.col("a.n") * F.col("b.n")), F.lit(0)).alias("pairs"))


def lossless(filtered: DataFrame, verified: DataFrame) -> DataFrame:
    """Pairs that verify but do not pass the filter: none, if it is lossless."""
    return verified.exceptAll(filtered)


def timed(make: Callable[[], DataFrame], runs: int = 5, trim: int = 0) -> float:
    """Mean seconds of running a plan into a sink that keeps nothing, without the ``trim`` fastest and slowest."""
    took = []
    for _ in range(runs):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    took.sort()
    return float(np.mean(took[trim : len(took) - trim]))


def speedup(times: dict[str, float], base: str = "osa") -> dict[str, float]:
    return {m: times[base] / t for m, t in times.items()}


def ratio_matrix(times: DataFrame, main: str = "sig_banded") -> DataFrame:
    """Times (field, method, ms) -> a row per method, a column per field: its time over that of ``main``."""
    t = times.alias("t").join(times.where(F.col("method") == main).select("field", F.col("ms").alias("own")).alias("m"), "field")
    return t.groupBy("method").pivot("field").agg(F.round(F.first(F.col("t.ms") / F.col("own")), 4))


def ns_per_pair(seconds: float, pairs: int) -> float:
    return seconds * 1e9 / pairs


def fit_quadratic(n: Sequence[float], ms: Sequence[float]) -> tuple[float, float, float]:
    """Least squares a n^2 + b n + c."""
    a, b, c = np.polyfit(np.asarray(n, float), np.asarray(ms, float), 2)
    return float(a), float(b), float(c)


def project(fit: tuple[float, float, float], n: float) -> float:
    return fit[0] * n * n + fit[1] * n + fit[2]


def growth_table(curves: dict[str, dict[int, float]], base: str = "osa", main: str = "sig_banded") -> dict[int, float]:
    return {n: curves[base][n] / t for n, t in curves[main].items() if n in curves[base]}
