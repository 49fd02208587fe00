"""Candidate generators: equi-join keys that no pair within ``k`` edits escapes, and the lossy blocking family."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.signature import diff_bits
from ..sources.tables import signed, spread
from . import tiles


def deletions(s: Column, k: int) -> Column:
    """All strings that up to ``k`` deletions make of ``s``, itself included; '' stays in, or short strings would be lost."""
    out = F.array(s)
    for _ in range(k):
        shorter = F.flatten(F.transform(out, lambda x: F.when(F.length(x) > 0, F.transform(F.sequence(F.lit(1), F.length(x)), lambda p: F.concat(F.substr(x, F.lit(1), p - 1), F.substr(x, p + 1)))).otherwise(F.array().cast("array<string>"))))
        out = F.array_distinct(F.concat(out, shorter))
    return out


def deletion_key_pairs(left: DataFrame, right: DataFrame, k: int, scope: str = "full") -> DataFrame:
    """(id1, s1, id2, s2), each pair once: strings within ``k`` edits share a string that ``k`` deletions make of both.

    Only hashes of strings and keys meet (equal hashes of unequal strings make a pair more, none less); the strings come back
    by hash.  Sizes after ``explode`` are unknown to the planner, which must not broadcast them: hence the merge joins."""
    def rows(df: DataFrame, n: int) -> DataFrame:
        return df.where("s is not null").select("id", "s").distinct().select(F.col("id").alias(f"id{n}"), F.col("s").alias(f"s{n}"), F.xxhash64("s").alias(f"v{n}"))

    def keys(df: DataFrame, n: int) -> DataFrame:
        values = df.where("s is not null").select("s").distinct()
        return values.select(F.xxhash64("s").alias(f"v{n}"), F.explode(F.transform(deletions(F.col("s"), k), lambda x: F.xxhash64(x))).alias("key"))

    met = keys(left, 1).hint("merge").join(keys(right, 2), "key").select("v1", "v2").distinct()
    met = met.hint("merge").join(rows(left, 1), "v1").hint("merge").join(rows(right, 2), "v2")
    if scope == "upper":
        met = met.where("id1 < id2")
    return met.select("id1", "s1", "id2", "s2")


def _expand(met: DataFrame, left: DataFrame, right: DataFrame, kind: str) -> DataFrame:
    """(id1, s1, id2, s2) of the members of pairs of classes (len1, sig1, len2, sig2); the pairs may be many, so that neither
    side is broadcast."""
    side = lambda df, n: signed(spread(df.where("s is not null").select("id", "s")), kind).select(*[F.col(c).alias(f"{c}{n}") for c in ("id", "s", "len", "sig")])
    met = met.hint("merge").join(side(left, 1), ["len1", "sig1"]).hint("merge").join(side(right, 2), ["len2", "sig2"])
    return met.select("id1", "s1", "id2", "s2")


def _signatures(df: DataFrame, kind: str) -> DataFrame:
    return signed(spread(df.where("s is not null").select("id", "s")), kind).select("len", "sig").distinct()


def length_bucket_pairs(left: DataFrame, right: DataFrame, k: int, kind: str = "letters", salt: int = 8) -> DataFrame:
    """Pairs of near lengths with near numbers of signature bits, by an equi-join on both buckets.  Few lengths hold most
    strings, so the left side is dealt over ``salt`` parts and the right side repeated.  Classes of equal length and signature
    meet, not strings, and only those within ``2 k`` bits are expanded."""
    bucket = (F.bit_count("sig") / F.lit(2 * k + 1)).cast("int")
    a = _signatures(left, kind).select(F.col("len").alias("len1"), F.col("sig").alias("sig1"), "len", bucket.alias("ones"), F.pmod(F.xxhash64("sig"), F.lit(salt)).alias("part"))
    b = _signatures(right, kind).select(F.col("len").alias("len2"), F.col("sig").alias("sig2"), F.explode(F.sequence(F.col("len") - k, F.col("len") + k)).alias("len"), bucket.alias("o"))
    b = b.select("len2", "sig2", "len", F.explode(F.array(F.col("o") - 1, F.col("o"), F.col("o") + 1)).alias("ones")).withColumn("part", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salt - 1).cast("bigint"))))
    met = a.hint("merge").join(b, ["len", "ones", "part"]).where(diff_bits(F.col("sig1"), F.col("sig2"), kind) <= 2 * k)
    return _expand(met.select("len1", "sig1", "len2", "sig2"), left, right, kind)


def bands(sig: Column, width: int, k: int) -> Column:
    """``2 k + 1`` ranges of a signature of ``width`` bits as (band, bits): within 2 k differing bits one range is equal."""
    n = 2 * k + 1
    edge = [round(i * width / n) for i in range(n + 1)]
    return F.array(*[F.struct(F.lit(i).alias("band"), F.shiftright(sig.cast("bigint"), edge[i]).bitwiseAND(F.lit((1 << (edge[i + 1] - edge[i])) - 1)).alias("bits")) for i in range(n)])


def band_pairs(left: DataFrame, right: DataFrame, k: int, kind: str = "digits") -> DataFrame:
    """Pairs that agree in a band and differ in ``2 k`` bits at most, kept in the first band they agree in, so that none comes
    twice.  Classes of equal signature meet; the strings of those within reach are paired afterwards."""
    width = 30 if kind == "digits" else 52

    def side(df: DataFrame, n: int) -> DataFrame:
        return _signatures(df, kind).withColumn("b", bands(F.col("sig"), width, k)).select(F.col("len").alias(f"len{n}"), F.col("sig").alias(f"sig{n}"), F.col("b").alias(f"b{n}"), F.explode("b").alias("key"))

    near = (F.abs(F.col("len1") - F.col("len2")) <= k) & (diff_bits(F.col("sig1"), F.col("sig2"), kind) <= 2 * k)
    met = side(left, 1).hint("merge").join(side(right, 2), "key").where(near)
    first = F.filter(F.arrays_zip("b1", "b2"), lambda z: z["b1"] == z["b2"])[0]["b1"]["band"]
    return _expand(met.where(first == F.col("key.band")).select("len1", "sig1", "len2", "sig2"), left, right, kind)


def block_standard(df: DataFrame, key: Column) -> DataFrame:
    return df.withColumn("block", key)


def block_sorted_neighbourhood(df: DataFrame, window: int = 5) -> DataFrame:
    """(id1, id2) of rows at most ``window - 1`` apart in one sorted order of all rows.  Rows are numbered by range
    partition and offset, and neighbours met by number, so that no task sorts all."""
    low = F.monotonically_increasing_id()
    dealt = df.select("id", "s").repartitionByRange("s", "id").sortWithinPartitions("s", "id").select("id", F.shiftright(low, 33).alias("part"), low.bitwiseAND(F.lit((1 << 33) - 1)).alias("at"))
    dealt = dealt.checkpoint() if df.sparkSession.sparkContext.getCheckpointDir() else dealt.persist()
    sizes = dealt.groupBy("part").agg(F.count(F.lit(1)).alias("n"))  # a row per partition
    before = sizes.alias("p").join(sizes.alias("q"), F.expr("q.part < p.part"), "left").groupBy("p.part").agg(F.coalesce(F.sum("q.n"), F.lit(0)).alias("before"))
    rows = dealt.join(F.broadcast(before), "part").select("id", (F.col("before") + F.col("at")).alias("number"))
    ahead = rows.select(F.col("id").alias("id1"), F.explode(F.sequence(F.col("number") + 1, F.col("number") + (window - 1))).alias("number"))
    return ahead.join(rows.withColumnRenamed("id", "id2"), "number").select("id1", "id2")


def grams(s: Column, q: int = 2) -> Column:
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.greatest(F.length(s) - (q - 1), F.lit(1))), lambda p: F.substr(s, p, F.lit(q))))


def block_bigram(left: DataFrame, right: DataFrame, least: float = 0.6) -> DataFrame:
    """Pairs that share at least ``least`` of the bigrams of the one with fewer, found by the rarest bigrams of that one."""
    return tiles.tiled(left, right, tiles.overlap(least, 2))


def qgram_prefix_join(left: DataFrame, right: DataFrame, least: float = 0.5, q: int = 2) -> DataFrame:
    """Set-similarity join by prefix filtering (Jaccard of q-grams >= ``least``), for comparison: it may lose edit matches."""
    return tiles.tiled(left, right, tiles.jaccard(least, q))


def block_canopy(df: DataFrame, loose: float = 0.3, q: int = 3) -> DataFrame:
    """(id1, id2) whose tf-idf cosine over q-grams is at least ``loose``.  The weights of the distinct grams go to all tasks by
    way of the driver."""
    df = df.where("s is not null").select("id", "s").persist()
    n = df.count()
    grammed = df.select(F.explode(grams(F.col("s"), q)).alias("g")).groupBy("g").agg(F.log(F.lit(float(n + 1)) / F.count(F.lit(1))).alias("w")).toArrow()
    return tiles.tiled(df, None, tiles.cosine(loose, q, grammed["g"].to_pylist(), grammed["w"].to_numpy()))
