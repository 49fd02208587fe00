"""SimHash near-duplicate detection by multi-index hashing.

A text's fingerprint takes a majority vote of its word shingles' hashes, bit by bit.  To find all pairs within ``radius``
bits, each fingerprint is cut into segments; with ``m`` segments and a radius up to ``3 m - 1`` some segment of such a
pair differs in two bits at most (pigeonhole).  Each fingerprint files itself under the Hamming ball of radius one around
each of its segments; two segments at distance two or less have a ball value in common, so such a pair meets in a bucket,
and there its complete distance is verified.  64-bit fingerprints in two segments of 32 bits give 66 rows each and buckets
that stay small; 128-bit ones in six segments reach 17 bits.

Work is on distinct fingerprints, so a group of copies costs one row.  A bucket is a run of a sorted partition.  Small runs
compare all neighbours; larger ones grow a spanning forest (a link per fingerprint, not a row per pair); runs above
``hot_run`` go to a second stage that deals them in blocks, every two blocks of a run being compared in a task of their own.
All links between groups survive as connections; none is dropped.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate, repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bitmap, connected_components, packed, passes, sortable, stage, unpacked, utf8

#: byte value -> eight byte-wide counters, bit 7 (the first in print) in the lowest byte
_SPREAD = np.array([sum(((v >> (7 - j)) & 1) << (8 * j) for j in range(8)) for v in range(256)], dtype=np.uint64)


def _vote(digests: bytes, width: int) -> bytes:
    """Majority of each bit over ``width``-byte digests; a bit set in exactly half of them is 0."""
    raw = np.frombuffer(digests, np.uint8).reshape(-1, width)
    n = len(raw)
    counts = np.zeros(width * 8, np.int64)
    for at in range(0, n, 255 * 64):
        part = _SPREAD[raw[at : at + 255 * 64]]
        if pad := -len(part) % 255:
            part = np.concatenate([part, np.zeros((pad, width), np.uint64)])
        packed = part.reshape(-1, 255, width).sum(axis=1)
        counts += packed.view(np.uint8).reshape(len(packed), width * 8).sum(axis=0, dtype=np.int64)
    return np.packbits(counts * 2 > n).tobytes()


def grams_of(text: str | None, shingle: int) -> list[bytes]:
    """Word shingles in lower case, none of a text without words; the whole sequence is the shingle of a shorter text."""
    ws = utf8(text).lower().split()
    if not ws:
        return []
    whole = b" ".join(ws)
    if len(ws) <= shingle:
        return [whole]
    ends = list(accumulate(len(w) + 1 for w in ws))
    return [whole[s : e - 1] for s, e in zip([0, *ends], ends[shingle - 1 :], strict=False)]


def fingerprint_bytes(text: str | None, shingle: int = 4, words: int = 1) -> bytes:
    """8 * ``words`` bytes; zero for a text without words; the whole sequence is the shingle of a shorter text."""
    grams = grams_of(text, shingle)
    if not grams:
        return bytes(8 * words)
    if words == 1:
        return _vote(b"".join(map(xxhash.xxh64_digest, grams, repeat(42))), 8)
    return _vote(b"".join(map(xxhash.xxh3_128_digest, grams, repeat(42))), 16)


def fingerprints(docs: DataFrame, text: str = "text", *, shingle: int = 4, words: int = 1) -> DataFrame:
    """``docs`` without its text, plus the fingerprint as BIGINT columns ``w0`` (and ``w1``)."""
    keep = [c for c in docs.columns if c != text]
    columns = [f"w{i}" for i in range(words)]
    if clash := set(columns) & set(keep):
        raise ValueError(f"rename {sorted(clash)} first")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = b"".join(fingerprint_bytes(t.as_py(), shingle, words) for t in batch.column(len(keep)))
            out = np.frombuffer(made, ">i8").astype(np.int64).reshape(-1, words)
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(keep))), *(pa.array(out[:, i]) for i in range(words))], names=[*keep, *columns])

    read = docs.select(*[F.col(f"`{c}`") for c in keep], F.col(f"`{text}`").cast("string"))
    schema = docs.select(*[F.col(f"`{c}`") for c in keep]).schema
    for c in columns:
        schema = schema.add(c, "long")
    return read.mapInArrow(run, schema)


def _segments(words: int, segments: int) -> list[tuple[int, int, int]]:
    """(word, lowest bit, bits) of each segment; segments do not cross words."""
    each, out = segments // words, []
    for w in range(words):
        low = 0
        for i in range(each):
            bits = 64 // each + (i < 64 % each)
            out.append((w, low, bits))
            low += bits
    return out


def ball_keys(prints: DataFrame, words: int, segments: int) -> DataFrame:
    """(key, node, w*): each fingerprint under every value within one bit of each of its segments; native."""
    keys = []
    for number, (word, low, bits) in enumerate(_segments(words, segments)):
        value = f"(shiftrightunsigned(w{word}, {low}) & {(1 << bits) - 1}L)"
        tag = number << 48
        keys += [f"({value} | {tag}L)"] + [f"(({value} ^ {1 << b}L) | {tag}L)" for b in range(bits)]
    return prints.select(F.expr(f"explode(array({', '.join(keys)}))").alias("key"), "node", *[f"w{i}" for i in range(words)])


def _distance(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    return sum(np.bitwise_count(x ^ y).astype(np.int16) for x, y in zip(a, b, strict=True))


def _forest(node: np.ndarray, prints: list[np.ndarray], radius: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Links that join what distances up to ``radius`` connect: at most one per node."""
    left, us, vs = np.arange(len(node)), [], []
    while len(left):
        front, left = [left[0]], left[1:]
        while front and len(left):
            at = front.pop()
            near = _distance([p[left] for p in prints], [p[at] for p in prints]) <= radius
            if near.any():
                new = left[near]
                left = left[~near]
                us.append(np.full(len(new), node[at]))
                vs.append(node[new])
                front.extend(new.tolist())
    return us, vs


def _meet(words: int, radius: int, small_run: int, hot_run: int):
    """Of partitions sorted by key: links within each run; rows of runs over ``hot_run`` are handed on."""
    names = ["hot", "u", "v", *[f"w{i}" for i in range(words)]]

    def links(us: list[np.ndarray], vs: list[np.ndarray]) -> pa.RecordBatch | None:
        if not us or not sum(map(len, us)):
            return None
        u, v = np.concatenate(us), np.concatenate(vs)
        pairs = np.unique(np.stack([np.maximum(u, v), np.minimum(u, v)]), axis=1)
        n = pairs.shape[1]
        return pa.RecordBatch.from_arrays([pa.array(np.zeros(n, bool)), pa.array(pairs[0]), pa.array(pairs[1]), *[pa.nulls(n, pa.int64())] * words], names=names)

    def hand_on(rows: list[np.ndarray]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.ones(len(rows[0]), bool)), *(pa.array(x) for x in rows)], names=names)

    def settle(rows: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        key, node, prints = rows[0], rows[1], [x.view(np.uint64) for x in rows[2:]]
        edge = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        length = np.diff(np.append(edge, len(key)))
        us, vs = [], []
        for i in np.flatnonzero(length > small_run):
            cut = slice(edge[i], edge[i] + length[i])
            if length[i] > hot_run:
                yield hand_on([x[cut] for x in rows])
            else:
                a, b = _forest(node[cut], [p[cut] for p in prints], radius)
                us += a
                vs += b
        at = np.flatnonzero(np.repeat((length > 1) & (length <= small_run), length))
        for step in range(1, small_run):
            at = at[at + step < len(key)]
            at = at[key[at] == key[at + step]]
            if not len(at):
                break
            near = at[_distance([p[at] for p in prints], [p[at + step] for p in prints]) <= radius]
            us.append(node[near])
            vs.append(node[near + step])
        if (batch := links(us, vs)) is not None:
            yield batch

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] | None = None
        hot_key = None
        for batch in batches:
            rows = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(2 + words)]
            if hot_key is not None:  # the rest of a run that has been handed on in part
                n = int(np.searchsorted(rows[0], hot_key, "right"))
                if n:
                    yield hand_on([x[:n] for x in rows])
                    rows = [x[n:] for x in rows]
                if not len(rows[0]):
                    continue
                hot_key = None
            if held is not None:
                rows = [np.concatenate([a, b]) for a, b in zip(held, rows, strict=True)]
                held = None
            if not len(rows[0]):
                continue
            last = int(np.searchsorted(rows[0], rows[0][-1], "left"))
            if last:
                yield from settle([x[:last] for x in rows])
            if len(rows[0]) - last > hot_run:
                hot_key = rows[0][-1]
                yield hand_on([x[last:] for x in rows])
            else:
                held = [x[last:] for x in rows]
        if held is not None:
            yield from settle(held)

    schema = "hot boolean, u bigint, v bigint, " + ", ".join(f"w{i} bigint" for i in range(words))
    return run, schema


def _block_pairs(hot: DataFrame, words: int, radius: int, block: int) -> DataFrame:
    """Links within runs too long for one task: rows are dealt by hash in blocks of about ``block``, and each two blocks
    of a run meet once."""
    member = F.struct(F.col("v").alias("node"), *[F.col(f"w{i}") for i in range(words)])
    count = hot.groupBy("u").agg(F.ceil(F.count(F.lit(1)) / block).alias("blocks"))
    dealt = hot.join(count, "u").withColumn("block", F.pmod(F.xxhash64("v"), F.col("blocks")))
    blocks = stage(dealt.groupBy("u", "block").agg(F.collect_list(member).alias("rows")))
    a, b = blocks.alias("a"), blocks.alias("b")
    met = a.join(b, F.expr("a.u = b.u and a.block <= b.block")).select(F.expr("case when a.block = b.block then a.rows else concat(a.rows, b.rows) end").alias("rows"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.column(0):
                fields = row.values.flatten()
                us, vs = _forest(fields[0].to_numpy(zero_copy_only=False), [f.to_numpy(zero_copy_only=False).view(np.uint64) for f in fields[1:]], radius)
                if us:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(us)), pa.array(np.concatenate(vs))], names=["u", "v"])

    return met.repartition(F.xxhash64("rows")).mapInArrow(run, "u bigint, v bigint")


def near_links(prints: DataFrame, *, words: int = 1, segments: int = 2, radius: int = 4, small_run: int = 24, hot_run: int = 8192, block: int = 4096) -> DataFrame:
    """(u, v) links between nodes of ``prints`` (node, w0..) that connect exactly what Hamming distances up to
    ``radius`` connect.  ``radius`` may not pass ``3 * segments - 1``."""
    if radius > 3 * segments - 1:
        raise ValueError(f"{segments} segments reach {3 * segments - 1} bits")
    keys = ball_keys(prints, words, segments).repartition("key").sortWithinPartitions("key")
    run, schema = _meet(words, radius, small_run, hot_run)
    found = stage(keys.mapInArrow(run, schema))
    cold = found.where("not hot").select("u", "v")
    hot = found.where("hot")
    if not hot.head(1):
        return cold
    return cold.unionByName(_block_pairs(hot, words, radius, block).select("u", "v"))


def near_duplicates(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", shingle: int = 4, words: int = 1, segments: int = 2, radius: int = 4) -> DataFrame:
    """Fingerprints and near-duplicate components of all rows: (doc_id, w0.., component_id).

    ``component_id`` is the smallest id reachable over links of up to ``radius`` bits, the row's own included.  Texts
    without words (null, empty, blank) have fingerprint zero and link like others.  Equal texts, repeated rows and
    repeated ids share fingerprints; a null id stays null and never becomes a component's id unless all of it are null.
    Other columns of ``docs`` are ignored; an empty table gives an empty result.
    """
    w = [f"w{i}" for i in range(words)]
    signed = stage(fingerprints(docs.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")), shingle=shingle, words=words))
    prints = stage(signed.groupBy(*w).agg(F.min("doc_id").alias("first")).withColumn("node", F.monotonically_increasing_id()))
    parts = connected_components(near_links(prints.select("node", *w), words=words, segments=segments, radius=radius))
    named = prints.join(parts, "node", "left")
    least = named.where("root is not null").groupBy("root").agg(F.min("first").alias("least"))
    named = named.join(least, "root", "left").select(*w, F.coalesce("least", "first").alias("component_id"))
    return signed.join(named, w).select("doc_id", *w, "component_id")


def fingerprint_hex(word: str = "w0") -> F.Column:
    return F.lower(F.lpad(F.hex(word), 16, "0"))


def keep_one(docs: DataFrame, *, shingle: int = 5, least: float = 0.8) -> DataFrame:
    """Rows of ``docs`` with one row of each near-duplicate group kept: that with the smallest doc_id.

    Linked are texts whose sets of five-word shingles have a Jaccard similarity of ``least`` or more, among those that
    multi-index hashing of their fingerprints brings together (``neardup``).  Rows without words hold
    nothing to compare and are kept; so are rows with a null doc_id.  Texts under one id are told apart by their hash; of
    repeated rows (id and text) that stay, the first by its columns remains.  Columns may have any name.

    Only rows that may go are shuffled: the others are told by a bitmap of fixed size.
    """
    from .neardup import near_texts

    spark = docs.sparkSession
    worded = F.coalesce(F.col("text"), F.lit("")).rlike(r"[^\x20\x09-\x0D]") & F.col("doc_id").isNotNull()
    best = near_texts(docs.where(worded).select("doc_id", "text"), shingle=shingle, least=least)
    stays = (F.col("doc_id") == F.col("component_id")) & (F.col("text_hash") == F.col("component_text"))
    told = best.groupBy("doc_id", "text_hash").agg(F.max(stays).alias("stays"), F.count(F.lit(1)).alias("copies"))
    told = stage(told.where("not stays or copies > 1").select("doc_id", "text_hash", "stays"))
    key = lambda a, b: F.xxhash64(a, b)
    bits = spark.sparkContext.broadcast(bitmap(spark, told.select(key("doc_id", "text_hash").alias("key")), "key"))
    rows = docs.select(packed(docs), F.xxhash64("text").alias("hash"), worded.alias("worded"))
    rows = rows.withColumn("maybe", F.col("worded") & passes(bits)(key(F.col("row.doc_id"), F.col("hash"))))
    t = told.select(F.col("doc_id").alias("id"), F.col("text_hash").alias("hash"), "stays")
    some = rows.where("maybe").join(t, (F.col("row.doc_id") == t["id"]) & (rows["hash"] == t["hash"]), "left").select("row", "id", rows["hash"], "stays")
    first = Window.partitionBy("id", "hash").orderBy(*[F.col(f"row.`{c}`") for c in sortable(docs)])
    one = some.where("stays").withColumn("nth", F.row_number().over(first)).where("nth = 1")
    left = rows.where("not maybe").select("row").unionByName(some.where("id is null").select("row")).unionByName(one.select("row"))
    return left.select(*unpacked(docs))
