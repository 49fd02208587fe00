"""What the physical plans must look like."""

from __future__ import annotations

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def filter_in_join(df: DataFrame) -> bool:
    """Is the signature test part of the join operator?"""
    return any("bit_count" in x and ("BroadcastNestedLoopJoin" in x or "CartesianProduct" in x or "HashJoin" in x or "SortMergeJoin" in x) for x in physical(df).split("\n"))


def verifier_above_join(df: DataFrame) -> bool:
    text = physical(df)
    join = min((text.find(x) for x in ("BroadcastNestedLoopJoin", "CartesianProduct", "SortMergeJoin", "BroadcastHashJoin") if x in text), default=-1)
    return -1 < text.find("ArrowEvalPython") < join


def all_pairs(df: DataFrame) -> bool:
    return any(x in physical(df) for x in ("BroadcastNestedLoopJoin", "CartesianProduct"))
