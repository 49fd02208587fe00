"""Client lookups as a stream: each typed value is matched with the kept list, natively, as it arrives."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.distance import osa_within_one
from ..operators.candidates import deletions


def match_stream(stream: DataFrame, kept: DataFrame) -> DataFrame:
    """(event_id, ts, id) of a stream (event_id, ts, s) and a static list (id, s) within one edit.  The static side joins on
    deletion keys, so that a batch costs its own size; a pair is kept under its least common key only, without state."""
    a = stream.withColumns({"mine": deletions(F.col("s"), 1)}).withColumn("key", F.explode("mine"))
    b = kept.select("id", F.col("s").alias("kept"), deletions(F.col("s"), 1).alias("theirs")).withColumn("key", F.explode("theirs"))
    met = a.join(b, "key").where(F.col("key") == F.array_min(F.array_intersect("mine", "theirs")))
    return met.where(osa_within_one(F.col("s"), F.col("kept"))).select("event_id", "ts", "id")


def windowed_counts(matches: DataFrame, late: str = "1 hour", width: str = "1 day", slide: str | None = None) -> DataFrame:
    """Matches per window; events later than ``late`` behind the newest are dropped, repeats of an event within it too."""
    once = matches.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id", "id"])
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return once.groupBy(window).agg(F.count(F.lit(1)).alias("matches")).select("window.start", "window.end", "matches")


def sessions(matches: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return matches.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "id").agg(F.count(F.lit(1)).alias("matches"))


def run_available(spark: SparkSession, out: DataFrame, path: str | None = None, mode: str = "append") -> DataFrame:
    """Drive a streaming plan over what is there now, into Parquet; exactly once by its checkpoint."""
    base = path or f"{(spark.conf.get('spark.checkpoint.dir', None) or tempfile.mkdtemp()).rstrip('/')}/stream-{uuid.uuid4().hex}"
    query = out.writeStream.format("parquet").option("path", f"{base}/data").option("checkpointLocation", f"{base}/log").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{base}/data")


def match_incremental(base: DataFrame, delta: DataFrame, k: int = 1) -> DataFrame:
    """(id1, id2) of new rows against old ones and each other; old rows are never compared with old rows."""
    from ..operators.match import FieldSpec, match

    field = FieldSpec(k=k)
    return match(delta, base, field, "sig_banded", plan="keys").unionByName(match(delta, delta, field, "sig_banded", plan="keys", scope="upper"))
