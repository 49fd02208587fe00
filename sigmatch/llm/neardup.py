"""Near-duplicate texts by SimHash: candidates by multi-index hashing, links checked on the complete shingle sets.

The fingerprint of a text is the majority vote of its distinct shingles' hashes, 128 bits.  It is cut into eight segments of
16 bits, and files itself under the Hamming ball of radius one around each: fingerprints whose segments differ in two bits at
most meet in a bucket.  All pairs within 23 bits do so for certain (pigeonhole), and at a Jaccard similarity of 0.8, where
about 19 bits differ, all but two in a thousand by the binomial law.  Met pairs of up to ``radius`` bits are candidates.

The high bits of a segment are flipped before the shuffle, the low ones within a task, so that a fingerprint is sent a few
times, not once for each member of the ball.  A key sends links that connect what its candidates connect, not every pair, so
that a group of near copies costs a few rows a text.  Texts that candidates connect are a group; its texts meet in one task (in
blocks, every two in a task of their own, if they are many), and links that connect what similar pairs of complete sets
connect are all that leaves it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bitmap, connected_components, mix64, passes, small_batches, stage
from .shingles import _node, shingle_set
from .simhash import _forest, _vote

SEGMENTS, BITS = 8, 16


def fingerprint(shingles: np.ndarray) -> bytes:
    """16 bytes of a set of 64-bit hashes."""
    return _vote(shingles.tobytes(), 8) + _vote(mix64(shingles + np.uint64(1)).tobytes(), 8)


def _signed(own: DataFrame, shingle: int) -> DataFrame:
    """(doc_id, text_hash, node, n, w0, w1): ``node`` is a hash of the shingle set, so that copies share it, ``n`` its size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            node, size, made = [], [], []
            for t in batch.column(2):
                s = shingle_set(t.as_py(), shingle)
                node.append(_node(s))
                size.append(len(s))
                made.append(fingerprint(s))
            w = np.frombuffer(b"".join(made), np.int64).reshape(-1, 2)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(np.array(node, np.uint64).view(np.int64)), pa.array(size, pa.int64()), pa.array(w[:, 0]), pa.array(w[:, 1])], names=["doc_id", "text_hash", "node", "n", "w0", "w1"])

    kind = own.schema["doc_id"].dataType.simpleString()
    return stage(own.mapInArrow(run, f"doc_id {kind}, text_hash bigint, node bigint, n bigint, w0 bigint, w1 bigint"))


def _filed(prints: DataFrame, high: int) -> DataFrame:
    """``prints`` once for each segment and each value within one bit of the ``high`` first bits of it."""
    keys = []
    for s in range(SEGMENTS):
        top = f"(shiftrightunsigned(w{s // 4}, {16 * (s % 4) + BITS - high}) & {(1 << high) - 1}L)"
        keys += [f"({s << BITS}L | {top})"] + [f"({s << BITS}L | ({top} ^ {1 << b}L))" for b in range(high)]
    return prints.select(F.expr(f"explode(array({', '.join(keys)}))").alias("key"), "node", "w0", "w1").repartition("key").sortWithinPartitions("key")


def _runs(key: int, w0: np.ndarray, w1: np.ndarray, high: int) -> tuple[np.ndarray, np.ndarray]:
    """(value, row) of the ball around a segment as far as it lies under ``key``, sorted by value."""
    segment, top, low = key >> BITS, key & ((1 << BITS) - 1), BITS - high
    value = ((w0 if segment < 4 else w1) >> np.uint64(16 * (segment % 4))) & np.uint64((1 << BITS) - 1)
    rest = (value & np.uint64((1 << low) - 1)).astype(np.int32)
    home = np.flatnonzero((value >> np.uint64(low)).astype(np.int64) == top)
    values = np.concatenate([rest, *[rest[home] ^ (1 << b) for b in range(low)]])
    rows = np.concatenate([np.arange(len(rest)), *[home] * low])
    order = np.argsort(values, kind="stable")
    return values[order], rows[order]


def _spanning(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Numbers of such of the links (a, b) as connect what all of them connect, one less than each part has members."""
    names, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    up, used = list(range(len(names))), []
    for i, (x, y) in enumerate(zip(ends[: len(a)].tolist(), ends[len(a) :].tolist(), strict=True)):
        while up[x] != x:
            up[x] = x = up[up[x]]
        while up[y] != y:
            up[y] = y = up[up[y]]
        if x != y:
            up[max(x, y)] = min(x, y)
            used.append(i)
    return np.array(used, np.int64)


def _candidates(key: int, cols: list[np.ndarray], high: int, radius: int, few: int, large: int) -> tuple[np.ndarray, np.ndarray]:
    """(u, v) that connect what the candidates under one key connect: all of them up to ``few`` a text, else a forest."""
    node, w0, w1 = cols[0], cols[1].view(np.uint64), cols[2].view(np.uint64)
    order = np.argsort(mix64(node.view(np.uint64)), kind="stable")  # the same under each key, so that forests have links in common
    node, w0, w1 = node[order], w0[order], w1[order]
    value, row = _runs(key, w0, w1, high)
    again = np.lexsort((row, value))
    value, row = value[again], row[again]
    edge = np.flatnonzero(np.concatenate([[True], value[1:] != value[:-1]]))
    length = np.diff(np.append(edge, len(value)))
    deep = length > large
    x, y = [], []
    for at, n in zip(edge[deep], length[deep], strict=True):  # a run of a large group
        members = row[at : at + n]
        us, vs = _forest(members, [w0[members], w1[members]], radius)
        x += vs
        y += us
    at = np.flatnonzero(np.repeat(~deep & (length > 1), length))
    for step in range(1, int(length[~deep].max(initial=0))):
        at = at[at + step < len(value)]
        at = at[value[at] == value[at + step]]
        if not len(at):
            break
        i, j = row[at], row[at + step]
        near = np.bitwise_count(w0[i] ^ w0[j]).astype(np.int16) + np.bitwise_count(w1[i] ^ w1[j]) <= radius
        x.append(j[near])
        y.append(i[near])
    none = np.zeros(0, np.int64)
    a, b = np.concatenate([none, *x]), np.concatenate([none, *y])
    a, b = np.maximum(a, b), np.minimum(a, b)
    pair = np.unique(b * len(node) + a)  # by b, the first text of the order
    b, a = pair // max(len(node), 1), pair % max(len(node), 1)
    if len(a) > few * len(np.unique(np.concatenate([a, b]))):
        used = _spanning(a, b)
        a, b = a[used], b[used]
    return np.maximum(node[a], node[b]), np.minimum(node[a], node[b])


def _met(prints: DataFrame, high: int, radius: int, few: int, large: int) -> DataFrame:
    """(u, v): links that connect what candidates among ``prints`` (node, w0, w1) connect."""

    def settle(key: int, parts: list[list[np.ndarray]]) -> Iterator[pa.RecordBatch]:
        u, v = _candidates(key, [np.concatenate(c) for c in zip(*parts, strict=True)], high, radius, few, large)
        if len(u):
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []
        for batch in batches:
            key, *cols = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
            edge = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else key
            for at, end in zip(edge, np.append(edge[1:], len(key)), strict=True):
                if held and key[at] != now:
                    yield from settle(now, held)
                    held = []
                now = int(key[at])
                held.append([c[at:end].copy() for c in cols])
        if held:
            yield from settle(now, held)

    return stage(_filed(prints, high).mapInArrow(run, "u bigint, v bigint").distinct())


def similar_forest(sets: list[np.ndarray], least: float) -> tuple[list[int], list[int]]:
    """Links (places in ``sets``) that connect what pairs of a Jaccard similarity of ``least`` or more connect: each set is
    held against all that are not connected yet."""
    size = np.array([len(s) for s in sets], np.int64)
    start = np.cumsum(size) - size
    names, ids = np.unique(np.concatenate([np.zeros(0, np.uint64), *sets]), return_inverse=True)
    mark = np.zeros(len(names), bool)
    left, us, vs = np.flatnonzero(size), [], []
    while len(left):
        front, left = [int(left[0])], left[1:]
        while front and len(left):
            at = front.pop()
            n = size[left]
            fit = np.minimum(n, size[at]) >= least * np.maximum(n, size[at]) - 1e-6
            other, n = left[fit], n[fit]
            if not len(other):
                continue
            own = ids[start[at] : start[at] + size[at]]
            mark[own] = True
            first = np.cumsum(n) - n
            shared = np.add.reduceat(mark[ids[np.repeat(start[other] - first, n) + np.arange(n.sum())]], first, dtype=np.int64)
            mark[own] = False
            new = other[shared * (1 + least) >= least * (n + size[at]) - 1e-6]
            if len(new):
                us += [at] * len(new)
                vs += new.tolist()
                front += new.tolist()
                left = np.setdiff1d(left, new, assume_unique=True)
    return us, vs


def _linked(groups: DataFrame, own: DataFrame, signed: DataFrame, shingle: int, least: float, block: int) -> DataFrame:
    """(u, v): links within the groups (node, root).  One text of each node is sent, to as many tasks as its group has other
    blocks of about ``block`` shingles."""
    spark = own.sparkSession
    one = signed.join(groups, "node").groupBy("root", "node").agg(F.min(F.struct("doc_id", "text_hash")).alias("first"), F.min("n").alias("n"))
    one = stage(one.select("root", "node", "first.*", "n"))
    sizes = one.groupBy("root").agg(F.ceil(F.sum("n") / F.lit(block)).alias("blocks"))
    one = one.join(sizes, "root").withColumn("b", F.pmod(F.xxhash64("node"), F.col("blocks")))
    others = F.filter(F.sequence(F.lit(0).cast("bigint"), F.col("blocks") - 1), lambda c: (c != F.col("b")) | (F.col("blocks") == 1))
    key = lambda d: F.xxhash64(d["doc_id"], d["text_hash"])
    wanted = passes(spark.sparkContext.broadcast(bitmap(spark, one.select(key(one).alias("key")), "key")))
    some = own.where(wanted(key(own)))
    o, t = one.withColumn("c", F.explode(others)).alias("o"), some.alias("t")
    met = t.join(o, F.expr("t.text_hash = o.text_hash and t.doc_id <=> o.doc_id")).select("o.root", F.least("o.b", "o.c").alias("x"), F.greatest("o.b", "o.c").alias("y"), "o.node", "t.text")

    def settle(node: list[int], sets: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        us, vs = similar_forest(sets, least)
        if us:
            made = np.array(node, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(made[us]), pa.array(made[vs])], names=["u", "v"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, node, sets = None, [], []
        for batch in batches:
            for *here, name, text in zip(*(batch.column(i).to_pylist() for i in range(4)), batch.column(4), strict=True):
                if here != now:
                    yield from settle(node, sets)
                    now, node, sets = here, [], []
                if not node or node[-1] != name:  # not the same row again
                    node.append(name)
                    sets.append(shingle_set(text.as_py(), shingle))
        yield from settle(node, sets)

    dealt = met.repartition("root", "x", "y").sortWithinPartitions("root", "x", "y", "node")
    return stage(dealt.mapInArrow(run, "u bigint, v bigint"))


def near_texts(docs: DataFrame, *, shingle: int = 5, least: float = 0.8, radius: int = 30, few: int = 2, own_large: int = 64, per_key: int = 1 << 14, block: int = 1 << 20) -> DataFrame:
    """(doc_id, text_hash, component_id, component_text): the smallest id reachable over links, the row's own included, and
    the smallest hash of a text under that id.  For texts with words; an empty table gives an empty result."""
    own = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.col("text").cast("string").alias("text"))
    with small_batches(docs.sparkSession, 500):
        signed = _signed(own, shingle)
    prints = stage(signed.groupBy("node").agg(F.min("w0").alias("w0"), F.min("w1").alias("w1")))
    n = prints.count()
    high = min(12, max(0, (n // per_key).bit_length()))
    large = max(own_large, 4 * (17 * n >> BITS))  # above what unrelated texts bring together
    groups = stage(connected_components(_met(prints, high, radius, few, large)))
    with small_batches(docs.sparkSession, 500):
        links = _linked(groups, own, signed, shingle, least, block)
    parts = stage(connected_components(links))
    named = signed.groupBy("node").agg(F.min(F.struct("doc_id", "text_hash")).alias("first")).join(parts, "node", "left")
    lowest = named.where("root is not null").groupBy("root").agg(F.min("first").alias("lowest"))
    named = stage(named.join(lowest, "root", "left").select("node", F.coalesce("lowest", "first").alias("best")))
    return signed.select("doc_id", "text_hash", "node").join(named, "node").select("doc_id", "text_hash", F.col("best.doc_id").alias("component_id"), F.col("best.text_hash").alias("component_text"))
