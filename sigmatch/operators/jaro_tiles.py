"""Jaro measures of long lists of numbers, exact, in tiles of two blocks.

Left strings are dealt by the digits they hold, in whatever order, so that those that hold the same digits meet the same
right ones.  For a left string the places of its characters in all right strings that hold enough of them are words of 16
bits, and each step of the greedy matching is a few operations on arrays of such words.  What a pair scores depends on its
lengths, matched and moved characters and common prefix alone, and is looked up.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SHORT = 16  # digits of a string whose places fit a word
LEFT, RIGHT = 1 << 15, 1 << 19  # rows of a block, about
ROWS = 1 << 19  # pairs sent together
NEVER = 255

Found = Iterator[tuple[int, np.ndarray]]


def short(s: Column) -> Column:
    return s.rlike(rf"\A[0-9]{{1,{SHORT}}}\z")


class Scores:
    """Which pairs of two lengths are similar enough, by (matched, moved, common prefix); ``need``: the least number of
    matched characters by prefix."""

    def __init__(self, m: int, n: int, min_sim: float, convention: str, boost: tuple[float, int | None, float] | None) -> None:
        most = min(m, n)
        self.levels = 0 if boost is None else most if boost[1] is None else min(boost[1], most)
        count = np.arange(most + 1)[:, None]
        r = np.arange(most + 1) // 2 / (2 if convention == "pairs" else 1)
        base = np.where(count > 0, (count / m + count / n + (count - r) / np.maximum(count, 1)) / 3, 0.0)[:, :, None]
        if boost is not None:
            p, _, floor = boost
            base = np.where(base <= floor, base, np.minimum(1.0, base + np.arange(self.levels + 1) * p * (1 - base)))
        self.good = base >= min_sim
        self.flat = self.good.ravel()
        some = self.good.any(axis=1)
        self.need = np.where(some.any(axis=0), some.argmax(axis=0), NEVER).astype(np.uint8)
        self.reach = max(max(m, n) // 2 - 1, 0)

    def test(self, matched: np.ndarray, moved: np.ndarray, level: np.ndarray | int) -> np.ndarray:
        """The same by one number for the three."""
        _, wide, deep = self.good.shape
        return self.flat.take((matched.astype(np.int64) * wide + moved) * deep + level)

    def window(self, i: int, n: int) -> np.uint16:
        low, high = max(0, i - self.reach), min(n, i + self.reach + 1)
        return np.uint16((1 << high) - (1 << low) if high > low else 0)


def _digits(strings: list[str]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """length -> (rows, their digits)."""
    size = np.fromiter(map(len, strings), np.int64, len(strings))
    data, begin = np.frombuffer("".join(strings).encode("ascii"), np.uint8) - np.uint8(48), np.cumsum(size) - size
    rows = {n: np.flatnonzero(size == n) for n in np.unique(size).tolist()}
    return {n: (r, data[begin[r][:, None] + np.arange(n)]) for n, r in rows.items()}


def _held(digits: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(order of the rows by what digits they hold, first of each class, its size, count of each digit by class)."""
    counts = np.stack([(digits == d).sum(axis=1, dtype=np.uint8) for d in range(10)])
    key = np.zeros(len(digits), np.int64)
    for d in range(10):
        key |= counts[d].astype(np.int64) << (5 * d)
    order = np.argsort(key, kind="stable")
    _, first, size = np.unique(key[order], return_index=True, return_counts=True)
    return order, first, size, np.ascontiguousarray(counts[:, order[first]])


def _places(digits: np.ndarray) -> np.ndarray:
    """By digit and row, the places that hold it as bits."""
    out = np.zeros((10, len(digits)), np.uint16)
    for j in range(digits.shape[1]):
        out[digits[:, j], np.arange(len(digits))] |= np.uint16(1 << j)
    return out


def _matched(s: list[int], at: dict[int, np.ndarray], window: list[np.uint16]) -> np.ndarray:
    """How many characters of ``s`` are matched, by lane."""
    lanes = len(at[s[0]])
    out, t, hit = np.zeros(lanes, np.uint8), np.empty(lanes, np.uint16), np.empty(lanes, bool)
    left = {}  # of a digit that comes again, the places that are free
    for i, c in enumerate(s):
        np.bitwise_and(left.get(c, at[c]), window[i], out=t)
        np.not_equal(t, 0, out=hit)
        np.add(out, hit.view(np.uint8), out=out)
        if c in s[i + 1 :]:
            left[c] = left.get(c, at[c]) ^ (t & -t)
    return out


def _moved(s: list[int], at: dict[int, np.ndarray], window: list[np.uint16], matched: np.ndarray) -> np.ndarray:
    """How many of the matched characters meet another one when both strings' are taken in order, by lane."""
    used, spare, hits = np.zeros(len(matched), np.uint16), np.empty(len(matched), np.uint16), []
    for i, c in enumerate(s):
        t = at[c] & window[i]
        if c in s[:i]:
            t &= ~used
        np.bitwise_and(t, np.negative(t, out=spare), out=t)
        used |= t
        hits.append(t != 0)
    out = matched.copy()
    for hit, c in zip(hits, s, strict=True):
        np.bitwise_and(used, np.negative(used, out=spare), out=spare)
        spare *= hit
        used ^= spare
        spare &= at[c]
        out -= spare != 0
    return out


def similar(x: list[str], y: list[str], min_sim: float, convention: str, boost: tuple[float, int | None, float] | None) -> Found:
    """(place in ``x``, places in ``y``) of the pairs of strings of digits whose similarity is ``min_sim`` at least; ``boost``:
    weight, longest prefix and floor of the prefix's bonus, none for the plain measure."""
    theirs = []
    for n, (rows, digits) in _digits(y).items():
        order, first, size, counts = _held(digits)
        by_digits = rows[order], digits[order, 0], _places(digits[order]), first, size, counts
        value = digits.astype(np.int64) @ 10 ** np.arange(n - 1, -1, -1)
        order = np.argsort(value, kind="stable") if boost is not None else order[:0]
        theirs.append((n, by_digits, (rows[order], value[order], _places(digits[order]))))
    for m, (rows, digits) in _digits(x).items():
        order, first, size, counts = _held(digits)
        for n, by_digits, by_value in theirs:
            scores = Scores(m, n, min_sim, convention, boost)
            window = [scores.window(i, n) for i in range(m)]
            for k, (begin, end) in enumerate(zip(first.tolist(), (first + size).tolist(), strict=True)):
                members = order[begin:end]
                strings = digits[members].tolist()
                yield from _unlike(rows[members].tolist(), strings, counts[:, k], window, scores, by_digits)
                if scores.levels:
                    for u, s in zip(rows[members].tolist(), strings, strict=True):
                        yield from _alike(u, s, n, window, scores, by_value)


def _unlike(us: list[int], strings: list[list[int]], held: np.ndarray, window: list[np.uint16], scores: Scores, theirs: tuple) -> Found:
    """Pairs that a prefix does not help: strings of one class meet the classes that hold enough of their digits."""
    rows, head, places, first, size, counts = theirs
    need = scores.need[0]
    if need == NEVER:
        return
    shared = np.zeros(counts.shape[1], np.uint8)
    for d in np.flatnonzero(held).tolist():
        shared += np.minimum(counts[d], held[d])
    some = np.flatnonzero(shared >= need)
    c = size[some]
    lanes = np.repeat(first[some] - (np.cumsum(c) - c), c) + np.arange(int(c.sum()))
    if not len(lanes):
        return
    at = {d: places[d].take(lanes) for d in np.flatnonzero(held).tolist()}
    for u, s in zip(us, strings, strict=True):
        matched = _matched(s, at, window)
        keep = np.flatnonzero(matched >= need)
        if scores.levels:
            keep = keep[head[lanes[keep]] != s[0]]
        if len(keep):
            matched = matched.take(keep)
            moved = _moved(s, {d: w.take(keep) for d, w in at.items()}, window, matched)
            yield u, rows[lanes[keep[scores.test(matched, moved, 0)]]]


def _alike(u: int, s: list[int], n: int, window: list[np.uint16], scores: Scores, theirs: tuple) -> Found:
    """Pairs with a common prefix: strings in order of value, so that each further character is a range in the last."""
    rows, value, places = theirs
    ranges, prefix = [], 0
    for q in range(1, scores.levels + 1):
        prefix, unit = prefix * 10 + s[q - 1], 10 ** (n - q)
        begin, end = np.searchsorted(value, (prefix * unit, (prefix + 1) * unit)).tolist()
        if begin == end:
            break
        ranges.append((begin, end))
    if not ranges:
        return
    low, high = ranges[0]
    at = {d: places[d][low:high] for d in set(s)}
    matched = _matched(s, at, window)
    enough = matched >= scores.need[1]
    for q, (begin, end) in enumerate(ranges[1:], 2):
        inner = slice(begin - low, end - low)
        np.greater_equal(matched[inner], scores.need[q], out=enough[inner])
    keep = np.flatnonzero(enough)
    if len(keep):
        matched = matched.take(keep)
        moved = _moved(s, {d: w.take(keep) for d, w in at.items()}, window, matched)
        level = np.ones(len(keep), np.int64)
        for q, (begin, end) in enumerate(ranges[1:], 2):
            level[slice(*np.searchsorted(keep, (begin - low, end - low)))] = q
        yield u, rows[low + keep[scores.test(matched, moved, level)]]


def tiled(left: DataFrame, right: DataFrame, found: Callable[[list[str], list[str]], Found], sizes: tuple[int, int], count: bool = False) -> DataFrame:
    """(id1, id2) of the pairs of places that ``found`` gives for the strings of two blocks, or (pairs) of each tile: the sum
    of the products of their ids, which are how often a string comes."""
    cores = left.sparkSession.sparkContext.defaultParallelism
    m = max(1, -(-sizes[1] // RIGHT))
    n = max(1, -(-sizes[0] // LEFT), min(sizes[0] // 512, 6 * cores // m))
    every = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    home = lambda x, k: F.pmod(F.xxhash64(x), F.lit(k)).cast("int")
    kinds = [df.schema["id"].dataType.simpleString() for df in (left, right)]
    none = [F.lit(None).cast(k) for k in kinds]
    a = left.select(F.col("id").alias("id1"), none[1].alias("id2"), "s", home(F.sort_array(F.split("s", "")), n).alias("i"), F.lit(True).alias("mine")).withColumn("j", every(m))
    b = right.select(none[0].alias("id1"), F.col("id").alias("id2"), "s", every(n).alias("i"), F.lit(False).alias("mine")).withColumn("j", home(F.col("s"), m))

    def tile(batches: Iterator[pa.RecordBatch]) -> tuple[list[list[str]], list[pa.Array]]:
        held = pa.Table.from_batches(list(batches))
        sides = [held.filter(held["mine"]), held.filter(pa.compute.invert(held["mine"]))]
        return [t["s"].to_pylist() for t in sides], [pa.concat_arrays(t[c].chunks) if t.num_rows else pa.array([], t[c].type) for t, c in zip(sides, ("id1", "id2"), strict=True)]

    def pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        strings, ids = tile(batches)
        us, vs, rows = [], [], 0

        def batch() -> pa.RecordBatch:
            u = np.repeat(np.array(us, np.int64), [len(v) for v in vs])
            return pa.RecordBatch.from_arrays([ids[0].take(pa.array(u)), ids[1].take(pa.array(np.concatenate([np.zeros(0, np.int64), *vs])))], names=["id1", "id2"])

        for u, v in found(*strings) if all(strings) else ():
            us.append(u)
            vs.append(v)
            rows += len(v)
            if rows >= ROWS:
                yield batch()
                us, vs, rows = [], [], 0
        yield batch()

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        strings, ids = tile(batches)
        one, two = (i.to_numpy(zero_copy_only=False).astype(np.int64) for i in ids)
        got = sum(int(one[u]) * int(two[v].sum()) for u, v in found(*strings)) if all(strings) else 0
        yield pa.RecordBatch.from_arrays([pa.array([got], pa.int64())], names=["pairs"])

    tiles = a.unionByName(b).repartition(4 * n * m, "i", "j").groupBy("i", "j")
    return tiles.applyInArrow(total, "pairs bigint") if count else tiles.applyInArrow(pairs, f"id1 {kinds[0]}, id2 {kinds[1]}")
