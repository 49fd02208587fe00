"""Texts whose shingle sets have a Jaccard similarity of ``least`` or more, exactly; near-dedup (``neardup``) takes the sets and
the check of pairs from here, and is compared with the join in tests.

Each text's distinct shingles are put in one order over all texts, rare ones first.  Two sets that similar share a shingle
among the first ``n - ceil(least * n) + 1`` of each, so texts meet under those alone; of these keys only such travel as come
more than once.  Rarity comes from counts of a sample of the texts; any order is exact, a bad one only slower.
In ``rounds`` each text is compared with one text under each of its keys, and only texts that those links do not connect are
then compared with each other, so that large groups of copies cost a few rows a text.
A pair must share so many of those first shingles as its similarity implies (``_close``), and every link rests on the complete
sets, which are made again for the texts of the pairs left.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bitmap, connected_components, in_bitmap, passes, stage
from .simhash import grams_of

COUNT_BITS = 18
SAMPLED = 8  # one text in so many is counted


def shingle_set(text: str | None, shingle: int) -> np.ndarray:
    grams = grams_of(text, shingle)
    return np.unique(np.frombuffer(b"".join(map(xxhash.xxh64_digest, grams)), np.uint64))


def prefix_length(n: int, least: float) -> int:
    return n - math.ceil(least * n - 1e-9) + 1


def _lists(arrays: list[np.ndarray]) -> pa.ListArray:
    ends = np.cumsum([0, *map(len, arrays)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.uint64), *arrays]).view(np.int64)))


def _node(shingles: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(shingles.tobytes())


def _counts(own: DataFrame, shingle: int) -> np.ndarray:
    """Shingles of the sample by their first ``COUNT_BITS`` bits: a table of fixed size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(1 << COUNT_BITS, np.int64)
        for batch in batches:
            for t in batch.column(0):
                np.add.at(table, (shingle_set(t.as_py(), shingle) >> np.uint64(64 - COUNT_BITS)).astype(np.int64), 1)
        at = np.flatnonzero(table)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(table[at])], names=["at", "n"])

    some = own.where(F.pmod("text_hash", F.lit(SAMPLED)) == 0).select("text")
    got = some.mapInArrow(run, "at int, n bigint").groupBy("at").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(1 << COUNT_BITS, np.uint32)
    if got.num_rows:
        out[got["at"].to_numpy()] = np.minimum(got["n"].to_numpy(), 2**32 - 1)
    return out


def _signed(own: DataFrame, shingle: int, least: float) -> DataFrame:
    """(doc_id, text_hash, node, n, keys): ``node`` is a hash of the set, so that copies share it; ``keys`` its rarest shingles."""
    counts = own.sparkSession.sparkContext.broadcast(_counts(own, shingle))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            node, size, keys = [], [], []
            for t in batch.column(2):
                s = shingle_set(t.as_py(), shingle)
                often = counts.value[(s >> np.uint64(64 - COUNT_BITS)).astype(np.int64)]
                node.append(_node(s))
                size.append(len(s))
                keys.append(s[np.argsort(often, kind="stable")[: prefix_length(len(s), least)]])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(np.array(node, np.uint64).view(np.int64)), pa.array(size, pa.int32()), _lists(keys)],
                names=["doc_id", "text_hash", "node", "n", "keys"],
            )

    kind = own.schema["doc_id"].dataType.simpleString()
    return stage(own.mapInArrow(run, f"doc_id {kind}, text_hash bigint, node bigint, n int, keys array<bigint>"))


def _filed(signed: DataFrame) -> DataFrame:
    """(key, node, n, place): each set under those of its keys that come more than once, as far as a bitmap can tell."""
    top = F.shiftleft(F.shiftrightunsigned("key", 24), 24)  # 40 bits of a key will do for it
    often = signed.select(F.explode("keys").alias("key")).groupBy(top.alias("key")).agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    bits = signed.sparkSession.sparkContext.broadcast(bitmap(signed.sparkSession, often, "key"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(2)
            flat = lists.flatten().to_numpy()
            size = np.diff(lists.offsets.to_numpy())
            row = np.repeat(np.arange(len(size)), size)
            place = np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size)
            use = in_bitmap(bits.value, flat.view(np.uint64))
            at = pa.array(row[use])
            yield pa.RecordBatch.from_arrays([pa.array(flat[use]), batch.column(0).take(at), batch.column(1).take(at), pa.array(place[use].astype(np.int32))], names=["key", "node", "n", "place"])

    return stage(signed.select("node", "n", "keys").mapInArrow(run, "key bigint, node bigint, n int, place int").distinct())


def _close(pairs: DataFrame, signed: DataFrame, least: float) -> DataFrame:
    """(u, v, shared) of the pairs whose keys allow the similarity.

    ``need`` shingles must be shared in all, so at most n - need of either's keys may be missing in the other.  Of the two
    key lists take the one that ends first in the common order: what it shares lies among the other's keys.  Keys are
    compared by 32 bits, one key of slack being left for chance."""
    nodes = pairs.select(F.col("u").alias("node")).unionByName(pairs.select(F.col("v").alias("node"))).distinct()
    short = F.expr("transform(keys, k -> cast(shiftright(k, 32) as int))")
    some = signed.join(nodes, "node", "left_semi").select("node", "n", short.alias("keys")).dropDuplicates(["node"])
    some = stage(some)
    a, b = some.select(F.col("node").alias("u"), F.col("n").alias("m"), F.col("keys").alias("x")), some.select(F.col("node").alias("v"), "n", F.col("keys").alias("y"))
    met = pairs.join(a, "u").join(b.select("v", "n"), "v").where(F.least("m", "n") >= F.lit(least) * F.greatest("m", "n") - F.lit(1e-6)).drop("n")
    met = met.join(b, "v").withColumn("shared", F.size(F.array_intersect("x", "y")))
    need = F.lit(least / (1 + least)) * (F.col("m") + F.col("n"))
    bound = need + F.least(F.size("x") - F.col("m"), F.size("y") - F.col("n")) - F.lit(1 + 1e-6)
    return stage(met.where((F.col("shared") > 0) & (F.col("shared") >= bound)).select("u", "v", "shared"))


def _verified(pairs: DataFrame, own: DataFrame, signed: DataFrame, shingle: int, least: float) -> DataFrame:
    """The pairs whose complete sets are similar enough."""
    nodes = stage(pairs.select(F.col("u").alias("node")).unionByName(pairs.select(F.col("v").alias("node"))).distinct())
    texts = signed.join(nodes, "node", "left_semi").groupBy("node").agg(F.min("text_hash").alias("text_hash"))
    wanted = passes(own.sparkSession.sparkContext.broadcast(bitmap(own.sparkSession, texts, "text_hash")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sets = [shingle_set(t.as_py(), shingle) for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([pa.array(np.array([_node(s) for s in sets], np.uint64).view(np.int64)), _lists(sets)], names=["node", "shingles"])

    some = own.where(wanted("text_hash")).select("text").mapInArrow(run, "node bigint, shingles array<bigint>")
    some = stage(some.join(nodes, "node", "left_semi").dropDuplicates(["node"]))
    a, b = some.select(F.col("node").alias("u"), F.col("shingles").alias("x")), some.select(F.col("node").alias("v"), F.col("shingles").alias("y"))
    shared = F.size(F.array_intersect("x", "y"))
    return stage(pairs.select("u", "v").join(a, "u").join(b, "v").where(shared * (1 + least) >= F.lit(least) * (F.size("x") + F.size("y")) - F.lit(1e-6)).select("u", "v"))


def similar(docs: DataFrame, *, shingle: int = 5, least: float = 0.8, rounds: int = 2) -> DataFrame:
    """(doc_id, text_hash, component_id, component_text): the smallest id reachable over links of similarity ``least`` or more,
    the row's own included, and the smallest hash of a text under that id.  For texts with words; an empty table gives an
    empty result."""
    own = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.col("text").cast("string").alias("text"))
    signed = _signed(own, shingle, least)
    filed = _filed(signed)
    links, parts, tried = None, None, None
    rooted = filed.withColumn("root", F.col("node"))
    for turn in range(rounds):
        # Each text is held against one text of each of its keys, and of these against the one that shares most keys with it.
        lead = F.min_by(F.struct("node", "root"), F.struct(F.xxhash64("node", F.lit(turn)), F.col("node")))
        leads = rooted.groupBy("key").agg(lead.alias("lead"), F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("key", "lead")
        star = rooted.join(leads, "key").where("root <> lead.root").select(F.greatest("node", "lead.node").alias("u"), F.least("node", "lead.node").alias("v")).distinct()
        star = stage(star if tried is None else star.join(tried, ["u", "v"], "left_anti"))
        near = _close(star, signed, least)
        sides = near.select("u", "v", "shared", F.explode(F.array("u", "v")).alias("node"))
        best = sides.groupBy("node").agg(F.max_by(F.struct("u", "v"), F.struct("shared", "u", "v")).alias("p")).select("p.u", "p.v").distinct()
        best = stage(best)
        new = _verified(best, own, signed, shingle, least)
        tried = best if tried is None else tried.unionByName(best)
        links = new if links is None else links.unionByName(new)
        if turn and not new.head(1):
            break
        parts = stage(connected_components(links))
        rooted = stage(filed.join(parts, "node", "left").withColumn("root", F.coalesce("root", "node")))
    # What is not connected by now is compared pair by pair.
    mixed = rooted.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low <> high").select("key")
    rooted = rooted.join(mixed, "key", "left_semi")
    member = F.struct("node", "n", "place")
    x, y = rooted.select("key", member.alias("a"), F.col("root").alias("ra")), rooted.select("key", member.alias("b"), F.col("root").alias("rb"))
    need = F.lit(least / (1 + least)) * (F.col("a.n") + F.col("b.n")) - F.lit(1e-6)
    may = F.least(F.col("a.n") - F.col("a.place"), F.col("b.n") - F.col("b.place")) >= need
    rest = x.join(y, "key").where("a.node > b.node and ra <> rb").where(may).select(F.col("a.node").alias("u"), F.col("b.node").alias("v")).distinct()
    more = _close(stage(rest.join(tried, ["u", "v"], "left_anti")), signed, least)
    if more.head(1):
        more = _verified(more, own, signed, shingle, least)
        if more.head(1):
            parts = stage(connected_components(links.unionByName(more)))
    named = signed.groupBy("node").agg(F.min(F.struct("doc_id", "text_hash")).alias("first")).join(parts, "node", "left")
    lowest = named.where("root is not null").groupBy("root").agg(F.min("first").alias("lowest"))
    named = stage(named.join(lowest, "root", "left").select("node", F.coalesce("lowest", "first").alias("best")))
    return signed.select("doc_id", "text_hash", "node").join(named, "node").select("doc_id", "text_hash", F.col("best.doc_id").alias("component_id"), F.col("best.text_hash").alias("component_text"))
