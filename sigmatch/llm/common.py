"""Pieces the corpus operators share: staging, word splitting, fixed-size bitmaps, connected components.

Words are maximal runs of characters other than space, tab, LF, VT, FF and CR.  ``bytes.split()`` without arguments
splits on exactly these six bytes, so the Python stages work on UTF-8 bytes and agree with ``WORD`` in SQL.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pandas as pd
import xxhash
from pyspark import Broadcast
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DataType, MapType, StructType

from ..sources.staging import connected_components, shared_dir, stage  # noqa: F401

WORD = r"[^\x20\x09-\x0D]+"
MASK64 = (1 << 64) - 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1000) -> Iterator[None]:
    """Jobs run inside send whole texts to Python ``rows`` at a time, so that a batch of them stays small."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def packed(docs: DataFrame) -> Column:
    """The caller's columns as one struct, so that their names cannot clash with an operator's own."""
    return F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")


def unpacked(docs: DataFrame) -> list[Column]:
    return [F.col(f"row.`{c}`") for c in docs.columns]


def free(name: str, taken: list[str]) -> str:
    """``name``, with as many ``_`` behind it as it takes to differ from the names taken (in any case of letters)."""
    low = {t.lower() for t in taken}
    while name.lower() in low:
        name += "_"
    return name


def _sorts(kind: DataType) -> bool:
    if isinstance(kind, ArrayType):
        return _sorts(kind.elementType)
    if isinstance(kind, StructType):
        return all(_sorts(f.dataType) for f in kind.fields)
    return not isinstance(kind, MapType) and kind.typeName() not in ("variant", "interval")


def sortable(docs: DataFrame) -> list[str]:
    """The columns of ``docs`` that have an order (maps have none)."""
    return [f.name for f in docs.schema.fields if _sorts(f.dataType)]


def utf8(text: str | None) -> bytes:
    return b"" if text is None else text.encode("utf-8", "surrogatepass")


class Digests(dict):
    """word -> 8 bytes of XXH64; a cache of bounded size."""

    limit = 100_000

    def __missing__(self, word: bytes) -> bytes:
        if len(self) >= self.limit:
            self.clear()
        self[word] = made = xxhash.xxh64_digest(word)
        return made


def mix64(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


_CHUNK = 1 << 18
_POWER = np.cumprod(np.full(4096, 0x9E3779B97F4A7C15, np.uint64))


def word_hashes(line: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(hash, first byte) of each word of a text whose words are joined by single spaces, without an object per word; in
    chunks, so that the memory beyond the result does not grow with the text."""
    hashes, starts, at = [], [], 0
    while at < len(line):
        end = line.find(b" ", at + _CHUNK) if len(line) - at > _CHUNK else -1
        end = len(line) if end < 0 else end
        part = np.frombuffer(line, np.uint8, end - at, at)
        gap = np.flatnonzero(part == 32)
        start = np.concatenate([[0], gap + 1])
        length = np.diff(np.append(start, len(part) + 1))
        place = np.arange(len(part)) - np.repeat(start, length)[: len(part)]
        value = (part.astype(np.uint64) + np.uint64(1)) * _POWER[place & 4095]
        value[gap] = 0
        hashes.append(mix64(np.add.reduceat(value, start) + length.astype(np.uint64)))
        starts.append(start + at)
        at = end + 1
    return np.concatenate([np.zeros(0, np.uint64), *hashes]), np.concatenate([np.zeros(0, np.int64), *starts])


#: Odd multipliers of the rolling combination, any will do.
ODD = (0xBF58476D1CE4E5B9, 0x94D049BB133111EB, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3)


def runs_of(hashes: np.ndarray, width: int) -> np.ndarray:
    """One 64-bit hash for each run of ``width`` neighbours, by doubling: O(n log width)."""
    if len(hashes) < width:
        return hashes[:0]
    parts: list[tuple[int, np.ndarray]] = [(1, hashes)]
    while parts[-1][0] * 2 <= width:
        size, h = parts[-1]
        parts.append((size * 2, mix64(h[: len(h) - size] * np.uint64(ODD[len(parts) % len(ODD)]) + h[size:])))
    n, out, at = len(hashes) - width + 1, None, 0
    for size, h in reversed(parts):
        if at + size <= width:
            part = h[at : at + n]
            out = part if out is None else mix64(out * np.uint64(ODD[-1]) + part)
            at += size
    return mix64(out + np.uint64(width))


BITMAP_BITS = 26


def bitmap(spark: SparkSession, hashes: DataFrame, column: str, bits: int = BITMAP_BITS) -> np.ndarray:
    """A membership bitmap of fixed size (2**bits bits, 8 MB by default) of one BIGINT column, OR-ed on the executors.
    It may pass a value that is not in, never the reverse; an exact join follows wherever it is used, so that a bitmap
    that fills up costs time and no rows."""
    word = F.shiftrightunsigned(F.col(column), 64 - bits + 6)
    bit = F.expr(f"shiftleft(1L, cast(shiftrightunsigned({column}, {64 - bits}) & 63 as int))")
    words = hashes.select(word.alias("word"), bit.alias("bit")).groupBy("word").agg(F.bit_or("bit").alias("bits"))
    got = words.toArrow()
    out = np.zeros(1 << (bits - 6), dtype=np.uint64)
    if got.num_rows:
        out[got["word"].to_numpy()] = got["bits"].to_numpy().view(np.uint64)
    return out


def in_bitmap(words: np.ndarray, hashes: np.ndarray) -> np.ndarray:
    bits = int(len(words)).bit_length() - 1 + 6
    at = hashes >> np.uint64(64 - bits)
    return (words[(at >> np.uint64(6)).astype(np.int64)] >> (at & np.uint64(63))) & np.uint64(1) == 1


def passes(words: Broadcast) -> Callable[[Column | str], Column]:
    """A Boolean column function: may the BIGINT be in the bitmap that was broadcast?"""

    @F.pandas_udf("boolean")
    def test(values: pd.Series) -> pd.Series:
        known = values.notna().to_numpy()
        out = np.zeros(len(values), bool)
        out[known] = in_bitmap(words.value, values[known].to_numpy(np.int64).view(np.uint64))
        return pd.Series(out)

    return test


def same(a: Column, b: Column) -> Column:
    return a.eqNullSafe(b)


def hex_key(*parts: Column | str) -> Column:
    """A uniform 32-digit hexadecimal key of the given columns (null and '' apart), the same in Spark and DuckDB."""
    return F.md5(F.concat_ws("|", *[F.coalesce(F.col(p).cast("string") if isinstance(p, str) else p, F.lit("~")) for p in parts]))
