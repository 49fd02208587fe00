"""Exact removal of passages that occur twice, by super-k-mers of words.

A window is ``width`` consecutive words.  Its minimiser is the least hash among its runs of ``seed`` words; consecutive
windows with the same minimiser, 60 at most, form a super-k-mer, which travels as one packed string to the bucket of its minimiser.
Equal windows have equal minimisers, so all occurrences of a window meet in one bucket, where sorting counts them.

1. Super-k-mers are counted by minimiser.  One whose minimiser occurs once can hold no repeated window and need not
   travel.  The others' minimisers fill a bitmap of fixed size (``common.bitmap``); chance passes only cost time.
2. Of the others first only hashes travel: where all super-k-mers of a minimiser are equal and there is more than one, all
   their windows are repeated.  Of the rest one super-k-mer of each set of equal ones, the one with the least ``_rank``,
   travels as a packed string, and the hashes bring the number of its copies.  In the bucket the windows are cut out, sorted
   and counted, and each packed string gets a mask of its repeated windows.  Windows of minimisers with more than ``hot``
   different strings are counted by their own hash before they meet, so that no bucket holds more than one task can
   take.  Windows are compared by 128 bits of hash, not word by word.
3. The masks go back to the documents, whose words under a repeated window are dropped.

Every window of every text takes part.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bitmap, in_bitmap, mix64, passes, runs_of, small_batches, stage, utf8, word_hashes

WIDTH, SEED, LONGEST = 35, 8, 60


def _least(hashes: np.ndarray, width: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """(value, place) of the least seed of each window of ``width`` words."""
    least, span, size = mix64(runs_of(hashes, seed)), width - seed + 1, 1
    place = np.arange(len(least))
    while size < span:  # sliding minimum by doubling
        step = min(size, span - size)
        later = least[step:] < least[:-step]
        place = np.where(later, place[step:], place[:-step])
        least = np.where(later, least[step:], least[:-step])
        size += step
    return least, place


def super_kmers(least: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(minimiser, first window, windows) of each run of windows that share the value of their minimiser, cut after
    ``LONGEST`` windows; ``inside``: does the window lie in one text?  Runs go by value, not place: words that repeat
    themselves would move the place at every step."""
    cut = np.flatnonzero(np.concatenate([[True], (least[1:] != least[:-1]) | (inside[1:] != inside[:-1])])) if len(least) else np.zeros(0, np.int64)
    count = np.diff(np.append(cut, len(least)))
    use = inside[cut]
    cut, count = cut[use], count[use]
    pieces = -(-count // LONGEST)
    nth = np.arange(int(pieces.sum())) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    first = np.repeat(cut, pieces) + nth * LONGEST
    return least[first], first, np.minimum(np.repeat(count, pieces) - nth * LONGEST, LONGEST)


def _places(least: np.ndarray, place: np.ndarray, inside: np.ndarray) -> np.ndarray:
    """A minimiser for each place that is one.  A window found twice has its minimiser in two places, be it in one
    super-k-mer, so that a minimiser that comes once here can hold no repeated window."""
    if not len(least):
        return least
    return least[inside & np.concatenate([[True], (place[1:] != place[:-1]) | ~inside[:-1]])]


GROUP = 1 << 18  # bytes of text that are cut at once


def pieces(line: bytes, width: int) -> Iterator[tuple[int, bytes]]:
    """(first word, bytes): a text whose words are joined by single spaces, in overlapping pieces of about ``GROUP`` bytes
    that hold each of its windows in just one."""
    at = first = 0
    while True:
        end = at + GROUP
        while end < len(line):
            end = line.find(b" ", end)
            end = len(line) if end < 0 else end
            if line.count(b" ", at, end) >= 2 * width:
                break
            end += GROUP
        part = line[at:end]
        yield first, part
        if end >= len(line):
            return
        back = end
        for _ in range(width - 1):
            back = line.rfind(b" ", at, back)
        first += part.count(b" ") + 1 - (width - 1)
        at = back + 1


def _groups(texts: pa.Array, width: int) -> Iterator[tuple[bytes, np.ndarray, np.ndarray, np.ndarray]]:
    """(bytes, row, first word, words) of groups of pieces of texts of at least ``width`` words; row, first word and number
    of words are given by piece."""
    held, rows, firsts, sizes, size = [], [], [], [], 0
    for i, t in enumerate(texts):
        line = b" ".join(utf8(t.as_py()).split())
        if line.count(b" ") + 1 < width:
            continue
        for first, part in pieces(line, width):
            held.append(part)
            rows.append(i)
            firsts.append(first)
            sizes.append(part.count(b" ") + 1)
            size += len(part)
            if size > GROUP:
                yield b" ".join(held), np.array(rows), np.array(firsts), np.array(sizes)
                held, rows, firsts, sizes, size = [], [], [], [], 0
    if held:
        yield b" ".join(held), np.array(rows), np.array(firsts), np.array(sizes)


def _windows(line: bytes, sizes: np.ndarray, width: int, seed: int) -> tuple[np.ndarray, ...]:
    """(minimiser, its place, lies in one piece, piece) by window, and the first byte of each word."""
    hashes, start = word_hashes(line)
    least, place = _least(hashes, width, seed)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    return least, place, owner[: len(least)] == owner[width - 1 :], owner, start


def _minimisers(width: int, seed: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for line, _, _, sizes in _groups(batch.column(0), width):
                least, place, inside, _, _ = _windows(line, sizes, width, seed)
                yield pa.RecordBatch.from_arrays([pa.array(_places(least, place, inside).view(np.int64))], names=["minimiser"])

    return run


#: Which of equal super-k-mers speaks for them, in SQL and in ``_chosen``.  Ties only send a string twice.
_RANK = "cast((shiftrightunsigned(text_hash, 33) ^ shiftleft(coalesce(doc_id, 0L), 5) ^ shiftleft(first, 14)) & 2147483647 as int)"
_CHOSEN = "pack_hash ^ shiftleft(cast(least_rank as bigint), 33)"


def _chosen(doc_id: pa.Array, text_hash: pa.Array, first: np.ndarray, pack_hash: np.ndarray) -> np.ndarray:
    """``_CHOSEN`` of super-k-mers whose own ``_RANK`` is the least."""
    doc, text = (x.fill_null(0).to_numpy(zero_copy_only=False).view(np.uint64) for x in (doc_id, text_hash))
    rank = (text >> np.uint64(33)) ^ (doc << np.uint64(5)) ^ (first.astype(np.uint64) << np.uint64(14))
    return pack_hash.view(np.uint64) ^ (rank << np.uint64(33))


def _travel(width: int, seed: int, bits: np.ndarray, chosen: np.ndarray | None = None, without: np.ndarray | None = None):
    """Super-k-mers whose minimiser passes ``bits`` and not ``without``: their places and hashes or, with ``chosen``, the
    words of those that it passes."""
    names = ["minimiser", "pack_hash", "packed"] if chosen is not None else ["doc_id", "text_hash", "first", "windows", "minimiser", "pack_hash"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for line, rows, firsts, sizes in _groups(batch.column(2), width):
                least, _, inside, owner, start = _windows(line, sizes, width, seed)
                mini, first, count = super_kmers(least, inside)
                some = in_bitmap(bits, mini)
                if without is not None:
                    some &= ~in_bitmap(without, mini)
                if not some.any():
                    continue
                mini, first, count = mini[some], first[some], count[some]
                stop = np.append(start, len(line) + 1)[first + count + width - 1] - 1
                packed = [line[a:b] for a, b in zip(start[first].tolist(), stop.tolist(), strict=True)]
                minis = pa.array(mini.view(np.int64))
                piece = owner[first]
                at = pa.array(rows[piece])
                word = first - (np.cumsum(sizes) - sizes)[piece] + firsts[piece]
                hashes = np.array([xxhash.xxh64_intdigest(x, 42) for x in packed], np.uint64).view(np.int64)
                if chosen is not None:
                    use = np.flatnonzero(in_bitmap(chosen, _chosen(batch.column(0).take(at), batch.column(1).take(at), word, hashes)))
                    words = pa.array([packed[i] for i in use.tolist()], pa.binary()).cast(pa.string())
                    yield pa.RecordBatch.from_arrays([minis.take(pa.array(use)), pa.array(hashes[use]), words], names=names)
                    continue
                yield pa.RecordBatch.from_arrays([batch.column(0).take(at), batch.column(1).take(at), pa.array(word), pa.array(count), minis, pa.array(hashes)], names=names)

    return run


def repeated_windows(docs: DataFrame, *, width: int = WIDTH, seed: int = SEED, hot: int = 4096) -> DataFrame:
    """(doc_id, text_hash, first, mask): bit ``i`` of ``mask`` says that the window at word ``first + i`` of that text
    starts somewhere else too.  ``docs`` has doc_id, text and text_hash; equal (doc_id, text_hash) mean equal rows."""
    spark = docs.sparkSession
    own = docs.select("doc_id", "text_hash", "text")
    minis = docs.select("text").mapInArrow(_minimisers(width, seed), "minimiser bigint")
    often = stage(minis.groupBy("minimiser").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("minimiser"))
    bits = spark.sparkContext.broadcast(bitmap(spark, often, "minimiser"))
    sent = stage(own.mapInArrow(lambda it: _travel(width, seed, bits.value)(it), "doc_id bigint, text_hash bigint, first bigint, windows bigint, minimiser bigint, pack_hash bigint"), "zstd")
    bits.unpersist()
    # (minimiser, pack_hash) are 128 bits that stand for a packed string, (h1, h2) 128 bits that stand for a window.
    packs = sent.groupBy("minimiser", "pack_hash").agg(F.count(F.lit(1)).alias("copies"), F.max("windows").alias("windows"), F.min(F.expr(_RANK)).alias("least_rank"))
    packs = stage(packs, "zstd")
    by = packs.groupBy("minimiser").agg(F.count(F.lit(1)).alias("packs"), F.sum("copies").alias("copies"), F.max("pack_hash").alias("pack_hash"), F.max("windows").alias("windows"))
    by = stage(by.withColumn("equal", F.expr("packs = 1 and copies > 1")), "zstd")
    whole = by.where("equal").select("minimiser", "pack_hash", F.expr("shiftleft(1L, cast(windows as int)) - 1").alias("mask"))
    other = by.where("not equal")
    asked = spark.sparkContext.broadcast(bitmap(spark, other, "minimiser"))
    heavy = other.where(F.col("packs") > hot).select("minimiser")
    some_heavy = bool(heavy.head(1))
    heavies = spark.sparkContext.broadcast(bitmap(spark, heavy, "minimiser") if some_heavy else np.zeros_like(asked.value))
    open_packs = stage(packs.select("minimiser", "pack_hash", "copies", "least_rank").mapInArrow(lambda it: _open(asked.value, heavies.value)(it), "minimiser bigint, pack_hash bigint, copies bigint, least_rank int, heavy boolean"), "zstd")
    chosen = spark.sparkContext.broadcast(bitmap(spark, open_packs.select(F.expr(_CHOSEN).alias("key")), "key"))

    def told(of_heavy: bool) -> DataFrame:
        """Strings and numbers of copies of the heavy minimisers, or of the others."""
        pick = (lambda it: _travel(width, seed, heavies.value, chosen.value)(it)) if of_heavy else (lambda it: _travel(width, seed, asked.value, chosen.value, heavies.value)(it))
        strings = own.mapInArrow(pick, "minimiser bigint, pack_hash bigint, packed string").withColumn("copies", F.lit(None).cast("bigint"))
        return strings.unionByName(open_packs.where(F.col("heavy") == of_heavy).select("minimiser", "pack_hash", F.lit(None).cast("string").alias("packed"), "copies"))

    found = _counted(_collapsed(told(False).repartition("minimiser")), width)
    if some_heavy:
        many = stage(_cut(_collapsed(told(True)), width), "zstd")
        often = many.groupBy("h1", "h2").agg(F.sum("copies").alias("n")).where("n > 1").select("h1", "h2")
        found = found.unionByName(many.join(often, ["h1", "h2"], "left_semi").select("minimiser", "pack_hash", "i"))
    masks = found.groupBy("minimiser", "pack_hash").agg(F.bit_or(F.expr("shiftleft(1L, i)")).alias("mask")).unionByName(whole)
    masks = masks.groupBy("minimiser", "pack_hash").agg(F.bit_or("mask").alias("mask"))
    return sent.select("doc_id", "text_hash", "first", "minimiser", "pack_hash").join(masks, ["minimiser", "pack_hash"]).select("doc_id", "text_hash", "first", "mask")


def _open(asked: np.ndarray, heavies: np.ndarray):
    """Packed strings whose minimiser passes ``asked``, and whether it passes ``heavies``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            mini = batch.column(0).to_numpy().view(np.uint64)
            at = np.flatnonzero(in_bitmap(asked, mini))
            kept = batch.take(pa.array(at))
            yield pa.RecordBatch.from_arrays([*kept.columns, pa.array(in_bitmap(heavies, mini[at]))], names=["minimiser", "pack_hash", "copies", "least_rank", "heavy"])

    return run


def _collapsed(told: DataFrame) -> DataFrame:
    """One row per packed string, with the number of its copies."""
    return told.groupBy("minimiser", "pack_hash").agg(F.max("packed").alias("packed"), F.max("copies").alias("copies"))


def _cut(bucket: DataFrame, width: int) -> DataFrame:
    """(minimiser, pack_hash, copies, i, h1, h2) by window of the packed strings."""
    window = f"array_join(slice(words, i + 1, {width}), ' ')"
    cut = bucket.select("minimiser", "pack_hash", "copies", F.split("packed", " ").alias("words"))
    cut = cut.select("minimiser", "pack_hash", "copies", F.expr(f"posexplode(transform(sequence(0, size(words) - {width}), i -> {window})) as (i, window)"))
    return cut.select("minimiser", "pack_hash", "copies", "i", F.xxhash64("window").alias("h1"), F.xxhash64(F.lit(7), "window").alias("h2"))


def _counted(bucket: DataFrame, width: int) -> DataFrame:
    """(minimiser, pack_hash, i) of the windows that occur more than once; ``bucket`` is dealt by minimiser."""
    n = F.sum("copies").over(Window.partitionBy("minimiser", "h1", "h2"))
    return _cut(bucket, width).withColumn("n", n).where("n > 1").select("minimiser", "pack_hash", "i")


def covered(n_words: int, first: np.ndarray, mask: np.ndarray, width: int) -> np.ndarray:
    """Which words lie under a marked window."""
    edge = np.zeros(n_words + 1, np.int64)
    for bit in range(62):
        at = first[(mask >> bit) & 1 == 1] + bit
        np.add.at(edge, at, 1)
        np.add.at(edge, at + width, -1)
        if not (mask >> (bit + 1)).any():
            break
    return np.cumsum(edge[:-1]) > 0


def remove_repeats(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", width: int = WIDTH, seed: int = SEED, hot: int = 4096) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_text): every row without the words that lie under a window of ``width`` words
    whose sequence also starts anywhere else, in the same row or another.

    Windows are judged on the input.  ``kept_text`` joins the kept words by single spaces; it is '' for null or blank
    texts.  Shorter texts lose nothing.  Repeated rows (same id and text) repeat each other and so are removed whole if
    they have ``width`` words; an empty table gives none.  Other columns are ignored.
    """
    own = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).cast("string").alias("text")).withColumn("text_hash", F.xxhash64("text"))
    with small_batches(docs.sparkSession):
        found = repeated_windows(own, width=width, seed=seed, hot=hot)
        marks = stage(found.groupBy("doc_id", "text_hash").agg(F.collect_set(F.struct("first", "mask")).alias("marks")), "zstd")
    # Only texts that may have marks are shuffled to them.
    marked = passes(docs.sparkSession.sparkContext.broadcast(bitmap(docs.sparkSession, marks, "text_hash")))("text_hash")
    a, b = own.where(marked).alias("a"), marks.alias("b")
    both = a.join(b, F.expr("a.doc_id <=> b.doc_id and a.text_hash = b.text_hash"), "left").select("a.doc_id", "a.text", "b.marks")
    both = both.unionByName(own.where(~marked).select("doc_id", "text", F.lit(None).cast(marks.schema["marks"].dataType).alias("marks")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total, gone, kept = [], [], []
            for t, m in zip(batch.column(1), batch.column(2), strict=True):
                ws = utf8(t.as_py()).split()
                total.append(len(ws))
                if m.is_valid:
                    first, mask = (x.to_numpy(zero_copy_only=False) for x in m.values.flatten())
                    cover = covered(len(ws), first, mask, width)
                    ws = [ws[i] for i in np.flatnonzero(~cover).tolist()]
                gone.append(total[-1] - len(ws))
                kept.append(b" ".join(ws))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.binary()).cast(pa.string())], names=["doc_id", "n_words", "n_removed", "kept_text"])

    return both.mapInArrow(run, "doc_id bigint, n_words bigint, n_removed bigint, kept_text string")


def brute_force(rows: list[tuple[int | None, str | None]], width: int = WIDTH) -> list[tuple[int | None, int, int, str]]:
    """The same by definition, for tests."""
    seen: dict[tuple, int] = {}
    split = [utf8(t).split() for _, t in rows]
    for ws in split:
        for i in range(len(ws) - width + 1):
            key = tuple(ws[i : i + width])
            seen[key] = seen.get(key, 0) + 1
    out = []
    for (doc, _), ws in zip(rows, split, strict=True):
        gone = set()
        for i in range(len(ws) - width + 1):
            if seen[tuple(ws[i : i + width])] > 1:
                gone.update(range(i, i + width))
        left = b" ".join(w for i, w in enumerate(ws) if i not in gone)
        out.append((doc, len(ws), len(gone), hashlib.sha256(left).hexdigest()))
    return out
