"""Benchmark decontamination by template canonicalisation.

Texts become templates: numbers, units and names turn into typed placeholders, a run of one type into one, the rest is
folded.  A capitalised word that starts a sentence may be a name or not, so a text is read both ways.  Windows of ``width``
template tokens of the documents are hash-joined to those of the benchmark items.  Where both readings of an item are mostly
slots, or the item is shorter than ``width``, its words themselves make the window.  Hits on one diagonal (document position
less item position), or on diagonals that lie near each other as values of other lengths shift them, align a copy; the values
that fill its slots must map consistently, one to one between benchmark and document, which tells a re-parameterised
question from text that merely has the same frame.

Only document windows whose hash passes a bitmap of the benchmark's hashes (fixed size, see ``common.bitmap``) leave the scan.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bitmap, in_bitmap, packed, runs_of, small_batches, stage, unpacked, utf8

WIDTH = 8
LITERAL, NUMBER, UNIT, NAME = 0, 1, 2, 3

NUMERAL = re.compile(r"[+-]?[$€£]?\d[\d.,:/]*(?:e[+-]?\d+)?(?:st|nd|rd|th|%)?")
NUMBER_WORDS = frozenset("zero one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty thirty forty fifty sixty seventy eighty ninety hundred thousand million billion".split())
UNITS = frozenset("mm cm m km kg g mg lb lbs oz ml l mph kmh km/h s sec secs second seconds min mins minute minutes hr hrs hour hours day days week weeks month months year years inch inches ft foot feet mile miles meter meters metre metres kilometer kilometers gram grams kilogram kilograms liter liters litre litres dollar dollars euro euros cent cents percent % $ € £ °c °f kb mb gb tb hz khz mhz ghz w kw v".split())
EDGE = ".,;:!?\"'()[]{}«»“”„…*#&|<>-_"


ENDS = "\"')]}»”*#%$&|<>"  # what may follow the mark that ends a sentence
KNOWN = {w.encode(): NUMBER for w in NUMBER_WORDS} | {w.encode(): UNIT for w in UNITS - NUMBER_WORDS}
SLOT = {NUMBER: xxhash.xxh64_digest(b"\x00number"), UNIT: xxhash.xxh64_digest(b"\x00unit")}
_EDGE, _ENDS = (c.encode("ascii", "ignore") for c in (EDGE, ENDS))


class Canon(dict):
    """token bytes -> 17 bytes: hashes of the canonical and of the folded token, and flags (kind, may be a name, ends a
    sentence, empty, ends a run).  Most tokens that are not in are rare words, so that plain ones take a short way."""

    limit = 100_000

    def __missing__(self, token: bytes) -> bytes:
        if len(self) >= self.limit:
            self.clear()
        if token.isalpha() and token.islower() and token not in KNOWN:  # bytes: ASCII letters only
            low = xxhash.xxh64_digest(token)
            self[token] = made = low + low + b"\0"
            return made
        core = token.strip(_EDGE)
        if token.isascii() and core.isalpha():
            folded = core.lower()
            kind = KNOWN.get(folded, LITERAL)
            ends = token[-1:] != core[-1:] and token.rstrip(_ENDS)[-1:] in (b".", b"!", b"?", b":")
            named = kind == LITERAL and len(core) > 1 and core[:1].isupper() and core[1:].islower()
            flags = kind | named << 2 | ends << 3 | (ends or token[-1:] in (b",", b";")) << 5
            low = xxhash.xxh64_digest(folded)
            self[token] = made = (SLOT[kind] if kind else low) + low + bytes([flags])
            return made
        self[token] = made = self.of(token.decode("utf-8", "replace"))
        return made

    @staticmethod
    def of(raw: str) -> bytes:
        """The value of any token."""
        core = raw.strip(EDGE)
        low = core.casefold()
        ends = raw.rstrip(ENDS)[-1:] in (".", "!", "?", ":")
        if not core and raw not in UNITS:
            kind, text = LITERAL, ""
        elif NUMERAL.fullmatch(core) or low in NUMBER_WORDS:
            kind, text = NUMBER, "\x00number"
        elif (low or raw) in UNITS:
            kind, text = UNIT, "\x00unit"
        else:
            kind, text = LITERAL, low
        named = kind == LITERAL and len(core) > 1 and core[:1].isupper() and core[1:].islower()
        flags = kind | named << 2 | ends << 3 | (not text) << 4 | (ends or raw[-1:] in (",", ";")) << 5
        return xxhash.xxh64_digest(text.encode()) + xxhash.xxh64_digest(low.encode()) + bytes([flags])


ROW = np.dtype([("h", "<u8"), ("l", "<u8"), ("f", "u1")])
NAME_HASH = np.frombuffer(xxhash.xxh64_digest(b"\x00name"), np.uint64)[0]


class Reading:
    """A text as template: hash and kind of each slot or word, its first token and the token after its last."""

    def __init__(self, hashes: np.ndarray, kind: np.ndarray, first: np.ndarray, n: int) -> None:
        self.hashes, self.kind, self.first, self.past = hashes, kind, first, np.append(first[1:], n)

    def windows(self, width: int) -> tuple[np.ndarray, np.ndarray]:
        """(window hashes, usable): a window of mostly slots says nothing and is not used."""
        runs = runs_of(np.ascontiguousarray(self.hashes), width)
        slots = np.concatenate([[0], np.cumsum(self.kind > 0)])
        return runs, (slots[width:] - slots[:-width]) * 2 <= width if len(runs) else np.zeros(0, bool)

    def slots(self, at: int, width: int, words: list[bytes]) -> list[str]:
        value = lambda j: " ".join(w.decode("utf-8", "replace").strip(EDGE).casefold() for w in words[self.first[j] : self.past[j]])
        return [f"{self.kind[j]}{j - at}:{value(j)}" for j in range(at, at + width) if self.kind[j]]


def readings(text: str | None, cache: Canon) -> tuple[list[Reading], Reading, list[bytes]]:
    """(templates, the words themselves, tokens).  A capitalised word is a name; the second template, made where it
    differs, takes those that start a sentence as words.  Runs of one kind within a sentence become one slot."""
    tokens = utf8(text).split()
    rows = np.frombuffer(b"".join(map(cache.__getitem__, tokens)), ROW)
    full = np.flatnonzero(rows["f"] & 16 == 0)
    if len(full) < len(tokens):
        # An empty token (a dash, a quote) may still end the sentence of the word before it.
        start = np.concatenate([[True], (rows["f"][:-1] & 8) > 0])[full]
        rows, tokens = rows[full], [tokens[i] for i in full.tolist()]
        start |= np.concatenate([[True], (rows["f"][:-1] & 8) > 0])[: len(rows)]
    else:
        start = np.concatenate([[True], (rows["f"][:-1] & 8) > 0])[: len(rows)]
    flags, n = rows["f"], len(rows)
    may = (flags & 4) > 0
    open_end = np.concatenate([[False], (flags[:-1] & 32) == 0])[:n]
    out = []
    for name in (may, may & ~start):
        kind = np.where(name, NAME, flags & 3).astype(np.int8)
        same = open_end & (kind > 0) & (kind == np.concatenate([[-1], kind[:-1]])[:n])
        first = np.flatnonzero(~same)
        out.append(Reading(np.where(name, NAME_HASH, rows["h"])[first], kind[first], first, n))
        if not (may & start).any():
            break
    return out, Reading(rows["l"].copy(), np.zeros(n, np.int8), np.arange(n), n), tokens


def _item_windows(text: str | None, cache: Canon, width: int) -> Iterator[tuple[int, int, int, int, list[str]]]:
    """(place, hash, size, literal width or 0, slots) of a benchmark item."""
    templates, words, tokens = readings(text, cache)
    n = len(tokens)
    if n < 3:
        return
    covered = np.zeros(n, bool)
    for r in templates:
        runs, use = r.windows(width)
        for a in np.flatnonzero(use).tolist():
            covered[r.first[a] : r.past[a + width - 1]] = True
            yield int(r.first[a]), int(runs[a]), n, 0, r.slots(a, width, tokens)
    # What no template window covers is matched word by word.
    wide = min(width, n)
    runs = runs_of(words.hashes, wide)
    for a in range(len(runs)):
        if not covered[a : a + wide].any():
            yield a, int(runs[a]), n, wide, []


def _emit(width: int, bits: np.ndarray | None, literal: tuple[int, ...] = ()):
    """Windows of items (``bits`` None) or, of documents, those whose hash may be an item's; ``literal`` are the widths of
    the items' windows of words."""
    names = ["id", "row_hash", "at", "hash", "size", "wide", "slots"]

    def of_document(text: str | None, cache: Canon) -> Iterator[tuple[int, int, int, int, list[str]]]:
        templates, words, tokens = readings(text, cache)
        for r in templates:
            runs, use = r.windows(width)
            if len(runs):
                for a in np.flatnonzero(use & in_bitmap(bits, runs)).tolist():
                    yield int(r.first[a]), int(runs[a]), len(tokens), 0, r.slots(a, width, tokens)
        for wide in literal:
            runs = runs_of(words.hashes, wide)
            if len(runs):
                for a in np.flatnonzero(in_bitmap(bits, runs)).tolist():
                    yield a, int(runs[a]), len(tokens), wide, []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Canon()
        for batch in batches:
            owner, found = [], []
            for i, t in enumerate(batch.column(2)):
                made = list(_item_windows(t.as_py(), cache, width) if bits is None else of_document(t.as_py(), cache))
                owner += [i] * len(made)
                found += made
            if owner:
                at, hashes, size, wide, slots = zip(*found, strict=True)
                rows = pa.array(owner, pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(rows), batch.column(1).take(rows), pa.array(at, pa.int64()), pa.array(np.array(hashes, np.uint64).view(np.int64)), pa.array(size, pa.int64()), pa.array(wide, pa.int64()), pa.array(slots, pa.list_(pa.string()))],
                    names=names,
                )

    return run


SCHEMA = "id bigint, row_hash bigint, at bigint, hash bigint, size bigint, wide bigint, slots array<string>"
SALT = 16
SLACK = 3  # how far apart neighbouring diagonals of one copy may be


def find_leaks(docs: DataFrame, benchmark: DataFrame, *, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = WIDTH, least_share: float = 0.3, least_run: int = 5) -> DataFrame:
    """(doc_id, row_hash, item_id, n_windows, item_windows, share, n_slots, inconsistent, reparameterised): copies of items.

    A document leaks an item if, on one diagonal or a chain of near ones, ``least_run`` windows or ``least_share`` of the
    item's windows match and their slots map consistently: at most half of the item's slot values may have two values in
    the document or share theirs with another value of the item.  One row per document and item (the line with most windows).
    ``reparameterised``: some slot has another value than in the item.  Items of fewer than ``width`` template tokens match
    by their own words, those of fewer than three, null and empty ones match nothing; null and empty documents leak nothing.
    Repeated rows give equal leaks once.
    """
    spark = docs.sparkSession
    items = benchmark.select(F.col(item_id).cast("bigint").alias("id"), F.lit(0).cast("bigint").alias("row_hash"), F.col(item_text).cast("string").alias("text"))
    with small_batches(spark, 500):
        known = stage(items.mapInArrow(_emit(width, None), SCHEMA))
    bits = spark.sparkContext.broadcast(bitmap(spark, known.select("hash").distinct(), "hash"))
    rows = docs.select(F.col(doc_id).cast("bigint").alias("id"), F.xxhash64(text).alias("row_hash"), F.col(text).cast("string").alias("text"))
    literal = tuple(r["wide"] for r in known.where("wide > 0").select("wide").distinct().collect())  # ``width`` values at most
    with small_batches(spark, 500):
        sent = stage(rows.mapInArrow(lambda it: _emit(width, bits.value, literal)(it), SCHEMA))
    return _align(sent, known, least_share, least_run)


def _align(sent: DataFrame, known: DataFrame, least_share: float, least_run: int) -> DataFrame:
    have = known.groupBy("id").agg(F.count_distinct("at").alias("item_windows"))
    # A window that a benchmark and very many documents share is dealt over SALT parts; the benchmark's side is repeated.
    k = known.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1)))).alias("k")
    s = sent.distinct().withColumn("part", F.pmod(F.xxhash64("id", "at"), F.lit(SALT)).cast("int")).alias("s")
    met = s.join(k, F.expr("s.hash = k.hash and s.wide = k.wide and s.part = k.part")).select(
        "s.id", "s.row_hash", F.col("k.id").alias("item_id"), (F.col("s.at") - F.col("k.at")).alias("diagonal"),
        F.col("k.at").alias("at"), F.col("s.slots").alias("here"), F.col("k.slots").alias("there"),
    )
    # Diagonals of a document and item in order; a step of more than SLACK starts a new chain.
    lines = met.select("id", "row_hash", "item_id", "diagonal").distinct()
    order = Window.partitionBy("id", "row_hash", "item_id").orderBy("diagonal")
    lines = lines.withColumn("new", F.coalesce(F.col("diagonal") - F.lag("diagonal").over(order) > SLACK, F.lit(False)).cast("int"))
    lines = lines.withColumn("chain", F.sum("new").over(order)).drop("new")
    m, c = met.alias("m"), lines.alias("c")
    met = m.join(c, F.expr("m.id <=> c.id and m.row_hash = c.row_hash and m.item_id <=> c.item_id and m.diagonal = c.diagonal")).select("m.*", "c.chain")
    both = F.array(F.struct(F.lit(0).alias("kind"), F.col("diagonal").alias("number")), F.struct(F.lit(1).alias("kind"), F.col("chain").alias("number")))
    met = stage(met.withColumn("diagonal", F.explode(both)).drop("chain"))
    line = ["id", "row_hash", "item_id", "diagonal"]
    runs = met.groupBy(*line).agg(F.count_distinct("at").alias("n_windows"))
    pairs = met.where("size(here) > 0").select(*line, F.explode(F.arrays_zip("here", "there")).alias("z"))
    value = lambda c: F.regexp_replace(c, "^([0-9])[0-9]+:", "$1:")
    pairs = pairs.select(*line, value(F.col("z.there")).alias("there"), value(F.col("z.here")).alias("here")).distinct()
    # One to one: no item value has two values here, and no value here stands for two of the item.
    images, sources = (F.count(F.lit(1)).over(Window.partitionBy(*line, c)) for c in ("there", "here"))
    pairs = pairs.withColumns({"images": images, "sources": sources})
    clash = F.count_distinct(F.when((F.col("images") > 1) | (F.col("sources") > 1), F.col("there")))
    slots = pairs.groupBy(*line).agg(F.count_distinct("there").alias("n_slots"), clash.alias("inconsistent"), F.max(F.expr("cast(here <> there as int)")).alias("changed"))
    r, q = runs.alias("r"), slots.alias("q")
    on = "r.id <=> q.id and r.row_hash = q.row_hash and r.item_id <=> q.item_id and r.diagonal = q.diagonal"
    joined = r.join(q, F.expr(on), "left").select("r.*", F.coalesce("q.n_slots", F.lit(0)).alias("n_slots"), F.coalesce("q.inconsistent", F.lit(0)).alias("inconsistent"), (F.coalesce("q.changed", F.lit(0)) > 0).alias("reparameterised"))
    h = have.withColumnRenamed("id", "__item")
    joined = joined.join(h, F.expr("item_id <=> __item")).withColumn("share", F.col("n_windows") / F.col("item_windows"))
    good = joined.where((F.col("inconsistent") * 2 <= F.col("n_slots")) & ((F.col("n_windows") >= least_run) | (F.col("share") >= least_share)))
    best = Window.partitionBy("id", "row_hash", "item_id").orderBy(F.desc("n_windows"), "inconsistent", "diagonal")
    out = good.withColumn("rank", F.row_number().over(best)).where("rank = 1")
    return out.select(F.col("id").alias("doc_id"), "row_hash", "item_id", "n_windows", "item_windows", "share", F.col("n_slots").cast("bigint").alias("n_slots"), F.col("inconsistent").cast("bigint").alias("inconsistent"), "reparameterised")


def remove_leaks(docs: DataFrame, benchmark: DataFrame, **settings) -> DataFrame:
    """The rows of ``docs`` that leak no benchmark item; columns may have any name."""
    bad = stage(find_leaks(docs, benchmark, **settings).select(F.col("doc_id").alias("id"), F.col("row_hash").alias("hash")).distinct())
    d = docs.select(packed(docs), F.xxhash64("text").alias("text_hash"))
    return d.join(bad, F.expr("id <=> cast(row.doc_id as bigint) and hash = text_hash"), "left_anti").select(*unpacked(docs))
