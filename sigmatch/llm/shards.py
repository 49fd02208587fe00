"""Uniform shuffle into shards of exact size by a hypergeometric communication matrix.

Rows are dealt into blocks by a hash.  How many rows of each block go to each shard is drawn once, so that rows and
columns of the matrix have the exact sums and the distribution is that of a uniform permutation cut into shards
(multivariate hypergeometric).  Each block then permutes its rows and sends the drawn numbers; each shard permutes what
it got.  Only the block counts (``16 ** digits`` numbers) come to the driver.  All work on rows is native; no task sorts
more than a block, or a hash range of a shard.
"""

from __future__ import annotations

import json
import math
import random

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import free, hex_key, packed, stage, unpacked


def hypergeometric(rng: random.Random, good: int, bad: int, drawn: int) -> int:
    """An exact draw of how many of ``drawn`` balls out of ``good + bad`` are good, for counts of any size: inversion
    that walks outward from the mode, in steps of about the standard deviation."""
    low, high = max(0, drawn - bad), min(good, drawn)
    if low == high:
        return low
    lg = math.lgamma
    mode = min(high, max(low, (drawn + 1) * (good + 1) // (good + bad + 2)))

    def mass(k: int) -> float:
        choose = lambda n, m: lg(n + 1) - lg(m + 1) - lg(n - m + 1)
        return math.exp(choose(good, k) + choose(bad, drawn - k) - choose(good + bad, drawn))

    left = rng.random() - mass(mode)
    if left <= 0:
        return mode
    up, down = mode, mode
    p_up = p_down = mass(mode)
    while up < high or down > low:
        if up < high:
            p_up *= (good - up) * (drawn - up) / ((up + 1) * (bad - drawn + up + 1))
            up += 1
            left -= p_up
            if left <= 0:
                return up
        if down > low:
            p_down *= down * (bad - drawn + down) / ((good - down + 1) * (drawn - down + 1))
            down -= 1
            left -= p_down
            if left <= 0:
                return down
    return mode


def communication_matrix(blocks: list[int], shards: list[int], seed: int) -> list[list[int]]:
    """``m[b][s]``: rows that block ``b`` sends to shard ``s``; sums by row and by column are exact."""
    rng, room, out = random.Random(seed), list(shards), []
    for size in blocks:
        row, left, total = [], size, sum(room)
        for i, free in enumerate(room):
            total -= free
            got = hypergeometric(rng, free, total, left)
            row.append(got)
            left -= got
        room = [a - b for a, b in zip(room, row, strict=True)]
        out.append(row)
    return out


def shard(docs: DataFrame, *, n_shards: int = 24, doc_id: str = "doc_id", text: str = "text", seed: int = 20, digits: int | None = None, names: tuple[str, str] = ("__shard", "__slot")) -> DataFrame:
    """``docs`` plus two columns called ``names``: shard (0 to n_shards - 1) and slot (0, 1, ... within the shard).

    Counts of shards are at most one apart.  Keys hash id and content: copies with ids of their own spread, repeated rows
    are interchangeable, and the multiset of results is the same in every rerun.  Null ids and texts count as values.
    An empty table gives none; with fewer rows than shards some stay empty.  A name that ``docs`` has already gets ``_`` behind
    it.  ``16 ** digits`` blocks; unless given, as many digits as keep a block near a million rows, 4 at most.
    """
    parts = [F.col(f"row.`{doc_id}`").cast("string"), F.xxhash64(F.col(f"row.`{text}`")).cast("string")]
    rows = docs.select(packed(docs)).withColumn("key", hex_key(F.lit(f"s{seed}"), *parts))
    if digits is None:
        total = rows.count()
        digits = 2 if total <= 1 << 28 else 3 if total <= 1 << 32 else 4
    rows = rows.withColumn("block", F.substring("key", 1, digits))
    counts = {r["block"]: r["n"] for r in rows.groupBy("block").agg(F.count(F.lit(1)).alias("n")).collect()}  # 16 ** digits rows at most
    blocks = [f"{i:0{digits}x}" for i in range(16**digits)]
    total = sum(counts.values())
    sizes = [total // n_shards + (i < total % n_shards) for i in range(n_shards)]
    matrix = communication_matrix([counts.get(n, 0) for n in blocks], sizes, seed)
    upto = []
    for row in matrix:
        run = 0
        upto.append([run := run + n for n in row])
    literal = F.from_json(F.lit(json.dumps(dict(zip(blocks, upto, strict=True)))), "map<string,array<bigint>>")
    table = docs.sparkSession.range(1).select(F.explode(literal).alias("block", "upto"))
    rows = rows.withColumn("rank", F.row_number().over(Window.partitionBy("block").orderBy("key", *parts)))
    sent = rows.join(F.broadcast(table), "block")  # 16 ** digits rows of n_shards numbers
    sent = sent.select("row", F.expr("cast(size(filter(upto, x -> x < rank)) as int)").alias("shard"))
    sent = sent.withColumn("key", hex_key(F.lit(f"t{seed}"), *parts)).withColumn("range", F.substring("key", 1, digits))
    sums = sent.groupBy("shard", "range").agg(F.count(F.lit(1)).alias("n"))
    sums = sums.select("shard", "range", (F.sum("n").over(Window.partitionBy("shard").orderBy("range")) - F.col("n")).alias("offset"))
    within = F.row_number().over(Window.partitionBy("shard", "range").orderBy("key", *parts))
    out = sent.withColumn("in", within).join(sums, ["shard", "range"])
    named = [free(n, docs.columns) for n in names]
    return out.select(*unpacked(docs), F.col("shard").alias(named[0]), (F.col("offset") + F.col("in") - 1).cast("bigint").alias(named[1]))


def shard_ids(docs: DataFrame, *, n_shards: int = 24, seed: int = 20, digits: int | None = None) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard) for every row; only ids, sizes and hashes travel.

    ``size``: UTF-8 bytes of the text (none for null) plus 8; ``text_crc32``: of the same bytes, so 0 for null; the law is
    ``rows``.
    """
    bytes_ = F.coalesce(F.col("text").cast("string").cast("binary"), F.lit(b""))
    slim = docs.select("doc_id", (F.octet_length(bytes_) + 8).cast("bigint").alias("size"), F.crc32(bytes_).alias("text_crc32"), F.xxhash64("text").alias("text"))
    dealt = shard(stage(slim), n_shards=n_shards, seed=seed, digits=digits, names=("shard", "slot"))
    return dealt.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def write_shards(docs: DataFrame, path: str, **settings) -> None:
    """Parquet by shard, in slot order within each file."""
    dealt = shard(docs, **settings)
    number, slot = dealt.columns[-2:]
    dealt.repartition(number).sortWithinPartitions(number, slot).write.partitionBy(number).parquet(path)
