"""Stages in the shared folder, and connected components by them."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share (``spark.checkpoint.dir``); a temporary one only where it is unset, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    return found or spark.conf.get("sigmatch.test.stage.dir", None) or _own_dir(spark)


def _own_dir(spark: SparkSession) -> str:
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    made = tempfile.mkdtemp(prefix="sigmatch-stage-")
    spark.conf.set("sigmatch.test.stage.dir", made)
    return made


def stage(df: DataFrame, codec: str = "snappy") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: cuts the lineage, survives lost executors and
    gives the optimiser real sizes."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/stage-{uuid.uuid4().hex}"
    schema = df.schema
    df.write.option("compression", codec).parquet(path)
    return spark.read.schema(schema).parquet(path)


def connected_components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(u, v) BIGINT links -> (node, root), root the smallest node reachable; one row per node that has a link.

    Alternating large-star and small-star rounds: each points the larger neighbours, then the smaller ones, at the least
    node seen.  Every round is two hash aggregations and joins; nothing is collected, a hub is only ever a join key
    with one row on the other side.  An empty input gives an empty result.
    """

    def mark(df: DataFrame) -> tuple[int, int]:
        row = df.agg(F.count(F.lit(1)).alias("n"), F.expr("bit_xor(xxhash64(u, v))").alias("x")).head()
        return row["n"], row["x"] or 0

    least = lambda df: df.groupBy("u").agg(F.min("v").alias("m"))
    edges = stage(
        links.where("u <> v and u is not null and v is not null")
        .select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
        .distinct()
    )
    seen = mark(edges)
    for _ in range(rounds):
        if not seen[0]:
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = (
            both.join(least(both).select("u", F.least("u", "m").alias("m")), "u")
            .where("v > u")
            .select(F.col("v").alias("u"), F.col("m").alias("v"))
            .where("u <> v")
            .distinct()
        )
        small = large.join(least(large), "u")
        small = (
            small.select(F.col("v").alias("u"), F.col("m").alias("v"))
            .unionByName(small.select("u", F.col("m").alias("v")))
            .where("u <> v")
            .distinct()
        )
        edges = stage(small)
        now = mark(edges)
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError("components did not settle")
    roots = edges.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("root"))
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)
