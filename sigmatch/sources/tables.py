"""Reading tables and keeping signatures."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions.signature import signature


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """``df`` over all cores, its strings made once: else each use of ``s`` above would work out its expression again."""
    return df.repartition(3 * df.sparkSession.sparkContext.defaultParallelism, "id")


def read(spark: SparkSession, path: str, schema: StructType | str, form: str = "parquet", **options) -> DataFrame:
    """parquet, csv, json, orc or text with an explicit schema."""
    return spark.read.schema(schema).options(**options).format(form).load(path)


def union_sources(parts: Sequence[DataFrame]) -> DataFrame:
    """Databases whose columns differ, missing ones as nulls."""
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part, allowMissingColumns=True)
    return out


def signed(df: DataFrame, kind: str, cap: int | None = None, value: str = "s") -> DataFrame:
    """``df`` with ``len`` and ``sig`` of a value column; made once per value, not per pair."""
    return df.withColumns({"len": F.length(value), "sig": signature(F.col(value), kind, cap)})


def write_store(df: DataFrame, path: str, kind: str, cap: int | None = None) -> None:
    """A signature store partitioned by length, so that a length window prunes partitions."""
    signed(df, kind, cap).write.mode("overwrite").partitionBy("len").parquet(path)


def read_store(spark: SparkSession, path: str, shortest: int | None = None, longest: int | None = None) -> DataFrame:
    out = spark.read.parquet(path)
    if shortest is not None:
        out = out.where(F.col("len") >= shortest)
    return out if longest is None else out.where(F.col("len") <= longest)
