"""Set joins of long lists of short strings over their distinct q-grams, without a row for each shared gram.

Both lists are dealt into blocks by a hash of the id, and each pair of blocks is joined by one Python task: what travels are
the strings, once for each block of the other list, and the pairs found.  Within a tile grams are numbered, rarest first, so
that an inverted index over the first grams of each set finds every pair that the measure can accept; it is then counted on
the complete sets.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK = 1 << 16  # rows of a block, about
CHUNK = 1 << 20  # pairs looked at together
KEYS = 1 << 22  # keys sorted together

Pairs = tuple[np.ndarray, np.ndarray]


def tiled(left: DataFrame, right: DataFrame | None, kernel: Callable[[list[str], list[str]], Iterator[Pairs]]) -> DataFrame:
    """(id1, id2) of the pairs of places that ``kernel`` gives for the strings of two blocks.  Without ``right`` the list meets
    itself, each pair once, the smaller id first.  Null strings take no part."""
    own = left.where("s is not null").select("id", "s").persist()
    other = own if right is None else right.where("s is not null").select("id", "s").persist()
    n, m = (max(1, -(-df.count() // BLOCK)) for df in (own, other))
    home = lambda k: F.pmod(F.xxhash64("id"), F.lit(k)).cast("int")
    every = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    a = own.select("id", "s", home(n).alias("i"), every(m).alias("j"))
    b = other.select("id", "s", every(n).alias("i"), home(m).alias("j"))
    if right is None:
        a, b = a.where("i <= j"), b.where("i <= j")
    kinds = [df.schema["id"].dataType.simpleString() for df in (own, other)]
    alone = right is None

    def run(x: pa.Table, y: pa.Table) -> pa.Table:
        ids = [t["id"].combine_chunks() for t in (x, y)]
        got = [[], []]
        for u, v in kernel(x["s"].to_pylist(), y["s"].to_pylist()):
            one, two = ids[0].take(pa.array(u)), ids[1].take(pa.array(v))
            if alone:
                p, q = one.to_numpy(), two.to_numpy()
                keep = p < q if x["i"][0] == x["j"][0] else p != q
                one, two = pa.array(np.minimum(p, q)[keep], one.type), pa.array(np.maximum(p, q)[keep], two.type)
            got[0].append(one)
            got[1].append(two)
        return pa.table([pa.chunked_array(g, i.type) for g, i in zip(got, ids, strict=True)], names=["id1", "id2"])

    parts = 4 * n * m
    dealt = [df.repartition(parts, "i", "j").groupBy("i", "j") for df in (a, b)]
    return dealt[0].cogroup(dealt[1]).applyInArrow(run, f"id1 {kinds[0]}, id2 {kinds[1]}")


def gram_numbers(strings: list[str], q: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, number of a gram), each gram of a row once; a string shorter than ``q`` is a gram itself."""
    size = np.fromiter(map(len, strings), np.int64, len(strings))
    chars = np.append(np.frombuffer("".join(strings).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64) + 1, np.zeros(q, np.int64))
    count = np.maximum(size - (q - 1), 1)
    row, end = np.repeat(np.arange(len(size)), count), np.repeat(np.cumsum(size), count)
    first = np.repeat(np.cumsum(size) - size, count) + np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
    code = np.zeros(len(row), np.int64)
    for k in range(q):
        code = code << 21 | np.where(first + k < end, chars[np.minimum(first + k, len(chars) - 1)], 0)
        if k > 1 or k == q - 1:  # three characters fill a number
            code = np.unique(code, return_inverse=True)[1]
    most = int(code.max(initial=0)) + 1
    return np.divmod(np.unique(row * most + code), most)


class Sets:
    """Rows of gram numbers in ascending order, and the same as bits."""

    def __init__(self, row: np.ndarray, gram: np.ndarray, rows: int, most: int) -> None:
        self.most, self.gram = most, gram
        self.n = np.bincount(row, minlength=rows)
        self.at = np.cumsum(self.n) - self.n
        self.bits = np.zeros((most + 63) // 64 * rows, np.uint64).reshape(-1, rows)
        np.bitwise_or.at(self.bits, (gram >> 6, row), np.uint64(1) << (gram & 63).astype(np.uint64))

    def keys(self, first: np.ndarray, pairs: bool) -> Iterator[Pairs]:
        """(key, row) of each gram, or each two, among the ``first[row]`` first of a row, some rows at a time."""
        for n in np.unique(first[first > pairs]).tolist():
            rows = np.flatnonzero(first == n)
            i, j = np.triu_indices(n, 1) if pairs else (np.arange(n), None)
            step = max(1, KEYS // len(i))
            for k in range(0, len(rows), step):
                some = rows[k : k + step]
                g = self.gram[self.at[some][:, None] + np.arange(n)]
                yield (g[:, i] * self.most + g[:, j] if pairs else g[:, i]).ravel(), np.repeat(some, len(i))


def _together(parts: Iterator[Pairs]) -> Iterator[Pairs]:
    held, size = [], 0
    for part in parts:
        held.append(part)
        size += len(part[0])
        if size >= KEYS:
            yield tuple(map(np.concatenate, zip(*held, strict=True)))
            held, size = [], 0
    if held:
        yield tuple(map(np.concatenate, zip(*held, strict=True)))


def meet(a: Sets, b: Sets, first: tuple[np.ndarray, np.ndarray], pairs: bool, test: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray]) -> Iterator[Pairs]:
    """(row of a, row of b) that ``test`` (shared, n1, n2) accepts, found by the first two grams they share (``pairs``) or by the
    only one; each once, as the key must be exactly those."""
    for key_b, row_b in _together(b.keys(first[1], pairs)):
        order = np.argsort(key_b)
        key_b, row_b = key_b[order], row_b[order]
        for key_a, row_a in _together(a.keys(first[0], pairs)):
            low, high = np.searchsorted(key_b, key_a, "left"), np.searchsorted(key_b, key_a, "right")
            some = np.flatnonzero(high > low)
            low, count, row, key = low[some], (high - low)[some], row_a[some], key_a[some]
            edge = np.searchsorted(np.cumsum(count), np.arange(CHUNK, int(count.sum()) + CHUNK, CHUNK), "left") + 1
            begin = 0
            for end in np.unique(np.minimum(edge, len(count))).tolist():
                c = count[begin:end]
                u = np.repeat(row[begin:end], c)
                v = row_b[np.repeat(low[begin:end] - (np.cumsum(c) - c), c) + np.arange(int(c.sum()))]
                k = np.repeat(key[begin:end], c)
                begin = end
                n1, n2 = a.n[u], b.n[v]
                can = test(np.minimum(n1, n2), n1, n2)
                u, v, k, n1, n2 = u[can], v[can], k[can], n1[can], n2[can]
                shared = np.zeros(len(u), np.int64)
                for w in range(len(a.bits)):
                    shared += np.bitwise_count(a.bits[w][u] & b.bits[w][v])
                good = test(shared, n1, n2) & (shared > 1 if pairs else shared == 1)
                u, v, last = u[good], v[good], k[good] % a.most
                if pairs:  # no shared gram before the second of the key but the first
                    before = np.zeros(len(u), np.int64)
                    for w in range(len(a.bits)):
                        mask = (np.uint64(1) << np.clip(last - 64 * w, 0, 63).astype(np.uint64)) - np.uint64(1)
                        mask = np.where(last >= 64 * (w + 1), ~np.uint64(0), mask)
                        before += np.bitwise_count(a.bits[w][u] & b.bits[w][v] & mask)
                    u, v = u[before == 1], v[before == 1]
                yield u, v


def two_sets(x: list[str], y: list[str], q: int) -> tuple[Sets, Sets]:
    """The gram sets of both, numbered together, rarest first."""
    row, gram = gram_numbers(x + y, q)
    count = np.bincount(gram)
    rank = np.empty(len(count), np.int64)
    rank[np.argsort(count, kind="stable")] = np.arange(len(count))
    row, gram = np.divmod(np.sort(row * len(count) + rank[gram]), len(count))
    cut = np.searchsorted(row, len(x))
    return Sets(row[:cut], gram[:cut], len(x), len(count)), Sets(row[cut:] - len(x), gram[cut:], len(y), len(count))


def _prefix(n: np.ndarray, least: float, shared: int) -> np.ndarray:
    """How many of the first grams hold the first ``shared`` of any ``least * n`` or more of them."""
    need = np.maximum(np.ceil(least * n - 1e-9).astype(np.int64), shared)
    return np.where(n >= need, n - need + shared, 0)


def overlap(least: float, q: int) -> Callable[[list[str], list[str]], Iterator[Pairs]]:
    """Pairs that share at least ``least`` of the grams of the one with fewer, one gram at least."""

    def kernel(x: list[str], y: list[str]) -> Iterator[Pairs]:
        a, b = two_sets(x, y, q)
        few = [np.where(np.ceil(least * s.n - 1e-9) <= 1, s.n, 0) for s in (a, b)]
        up = lambda shared, n1, n2: (n1 <= n2) & (shared >= least * n1)
        down = lambda shared, n1, n2: (n2 < n1) & (shared >= least * n2)
        yield from meet(a, b, (_prefix(a.n, least, 2), b.n), True, up)
        yield from meet(a, b, (few[0], b.n), False, up)
        yield from meet(a, b, (a.n, _prefix(b.n, least, 2)), True, down)
        yield from meet(a, b, (a.n, few[1]), False, down)

    return kernel


def jaccard(least: float, q: int) -> Callable[[list[str], list[str]], Iterator[Pairs]]:
    """Pairs whose sets have a Jaccard similarity of ``least`` or more, and one gram in common at least."""

    def kernel(x: list[str], y: list[str]) -> Iterator[Pairs]:
        a, b = two_sets(x, y, q)
        few = [np.where(np.ceil(least * s.n - 1e-9) <= 1, s.n, 0) for s in (a, b)]
        test = lambda shared, n1, n2: shared >= least * (n1 + n2 - shared)
        yield from meet(a, b, (_prefix(a.n, least, 2), _prefix(b.n, least, 2)), True, test)
        yield from meet(a, b, (few[0], few[1]), False, test)

    return kernel


def cosine(least: float, q: int, grams: list[str], weights: np.ndarray) -> Callable[[list[str], list[str]], Iterator[Pairs]]:
    """Pairs whose vectors of ``weights`` over grams, all grams given, have a cosine of ``least`` or more, ``least`` positive."""

    def kernel(x: list[str], y: list[str]) -> Iterator[Pairs]:
        row, gram = gram_numbers(x + y + grams, q)
        tail = row >= len(x) + len(y)
        w = np.zeros(int(gram.max(initial=0)) + 1)
        w[gram[tail]] = weights[row[tail] - len(x) - len(y)]
        row, gram = row[~tail], gram[~tail]
        value = w[gram] / np.sqrt(np.bincount(row, w[gram] ** 2, len(x) + len(y)))[row]
        cut = np.searchsorted(row, len(x))
        order = np.argsort(gram[cut:], kind="stable")
        theirs, weight = row[cut:][order] - len(x), value[cut:][order]
        low, high = (np.searchsorted(gram[cut:][order], gram[:cut], side) for side in ("left", "right"))
        step = max(1, CHUNK // max(len(y), 1))
        for begin in range(0, len(x), step):
            e = slice(*np.searchsorted(row[:cut], (begin, begin + step)))
            c = high[e] - low[e]
            at = np.repeat(low[e] - (np.cumsum(c) - c), c) + np.arange(int(c.sum()))
            sums = np.bincount(np.repeat((row[:cut][e] - begin) * len(y), c) + theirs[at], np.repeat(value[:cut][e], c) * weight[at])
            u, v = np.divmod(np.flatnonzero(sums >= least), len(y))
            yield u + begin, v

    return kernel
