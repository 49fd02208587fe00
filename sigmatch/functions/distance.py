"""String distances as Arrow functions, vectorised across the rows of a batch.

``osa``: least number of substitutions, insertions, deletions and swaps of neighbours, no substring edited twice.
``banded``: is it at most k?  computed in a strip of 2 k + 1 diagonals, stopping where no row of the batch can still succeed.
Nulls give null (Boolean functions: null, which a filter drops).
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

FAR = 10_000


def codes(strings: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(characters by position and row, lengths)."""
    lengths = np.fromiter(map(len, strings), np.int64, len(strings))
    width = max(int(lengths.max(initial=0)), 1)
    return np.array(strings, f"<U{width}").view(np.uint32).reshape(len(strings), width).T.copy(), lengths


def osa_batch(a: list[str], b: list[str]) -> np.ndarray:
    # The shorter string gives the rows of the table; the distance is symmetric.
    a, b = zip(*((x, y) if len(x) <= len(y) else (y, x) for x, y in zip(a, b, strict=True)), strict=True) if len(a) else ((), ())
    (s, m), (t, n) = codes(a), codes(b)
    rows, width = int(m.max(initial=0)), int(n.max(initial=0))
    kind = np.int16 if max(rows, width) < 16_000 else np.int32
    out = np.where(m == 0, n, 0).astype(np.int32)
    above2 = None
    above = np.repeat(np.arange(width + 1, dtype=kind)[:, None], len(a), axis=1)
    at = np.arange(len(a))
    for i in range(1, rows + 1):
        here = np.empty_like(above)
        here[0] = i
        for j in range(1, width + 1):
            cost = (s[i - 1] != t[j - 1]).astype(kind)
            best = np.minimum(np.minimum(above[j], here[j - 1]) + 1, above[j - 1] + cost)
            if above2 is not None and j > 1:
                swap = (s[i - 1] == t[j - 2]) & (s[i - 2] == t[j - 1])
                best = np.where(swap, np.minimum(best, above2[j - 2] + 1), best)
            here[j] = best
        done = m == i
        if done.any():
            out[done] = here[n[done], at[done]]
        above2, above = above, here
    return out


def within_batch(a: list[str], b: list[str], k: int, *, strip: bool = True, early_stop: bool = True, length_gate: bool = True, empty: str = "reject") -> np.ndarray:
    m, n = (np.fromiter(map(len, x), np.int64, len(x)) for x in (a, b))
    live = np.ones(len(a), bool)
    if empty == "reject":
        live &= (m > 0) & (n > 0)
    if length_gate:
        live &= np.abs(m - n) <= k
    out = np.zeros(len(a), bool)
    if empty != "reject":
        none = live & ((m == 0) | (n == 0))
        out[none] = np.maximum(m, n)[none] <= k
        live &= ~none
    pick = np.flatnonzero(live)
    if not len(pick):
        return out
    # Only what the gates pass is laid out.
    (s, m), (t, n) = codes([a[i] for i in pick.tolist()]), codes([b[i] for i in pick.tolist()])
    rows, width, far = int(m.max()), int(n.max()), k + 1
    above2, above = None, np.repeat(np.minimum(np.arange(width + 1), far).astype(np.int16)[:, None], len(pick), axis=1)
    for i in range(1, rows + 1):
        low, high = (max(1, i - k), min(width, i + k)) if strip else (1, width)
        here = np.full_like(above, far)  # outside the strip nothing can win
        here[0] = min(i, far) if low == 1 else far
        near = here[0] <= k
        for j in range(low, high + 1):
            cost = (s[i - 1] != t[j - 1]).astype(np.int16)
            best = np.minimum(np.minimum(above[j], here[j - 1]) + 1, above[j - 1] + cost)
            if above2 is not None and j > 1:
                swap = (s[i - 1] == t[j - 2]) & (s[i - 2] == t[j - 1])
                best = np.where(swap, np.minimum(best, above2[j - 2] + 1), best)
            here[j] = np.minimum(best, far)
            near = near | (best <= k)
        done = m == i
        if done.any():
            out[pick[done]] = here[n[done], np.flatnonzero(done)] <= k
        above2, above = above, here
        stay = m > i
        if early_stop:
            stay &= near
        if not stay.any():
            break
        if stay.sum() * 2 < len(stay):  # the rows that are settled leave the batch
            s, t, m, n, pick, above, above2 = s[:, stay], t[:, stay], m[stay], n[stay], pick[stay], above[:, stay], above2[:, stay]
        elif early_stop:
            m = np.where(stay, m, 0)
    return out


def _sets(s: str, t: str) -> tuple[int, int]:
    """(matching characters, matching characters out of order) within the window of the Jaro measure."""
    reach = max(max(len(s), len(t)) // 2 - 1, 0)
    free, mine = [True] * len(t), []
    for i, c in enumerate(s):
        for j in range(max(0, i - reach), min(len(t), i + reach + 1)):
            if free[j] and t[j] == c:
                free[j] = False
                mine.append(c)
                break
    theirs = [c for c, f in zip(t, free, strict=True) if not f]
    return len(mine), sum(x != y for x, y in zip(mine, theirs, strict=True))


def jaro_of(s: str, t: str, convention: str = "pairs") -> float:
    """``pairs`` counts swapped pairs and halves them once more; ``classic`` halves the characters out of order once."""
    m, out = _sets(s, t)
    if not m:
        return 1.0 if convention == "classic" and not s and not t else 0.0
    r = out // 2 / (2 if convention == "pairs" else 1)
    return (m / len(s) + m / len(t) + (m - r) / m) / 3


def jaro_winkler_of(s: str, t: str, p: float = 0.1, max_prefix: int | None = None, boost_floor: float = 0.0, convention: str = "pairs") -> float:
    base, prefix = jaro_of(s, t, convention), 0
    for x, y in zip(s, t, strict=False):
        if x != y or prefix == max_prefix:
            break
        prefix += 1
    return base if base <= boost_floor else min(1.0, base + prefix * p * (1 - base))


def hamming_of(s: str, t: str, unequal: str = "pad") -> int | None:
    if unequal == "reject" and len(s) != len(t):
        return None
    return sum(x != y for x, y in zip(s, t, strict=False)) + (abs(len(s) - len(t)) if unequal == "pad" else 0)


def jaro_batch(a: list[str], b: list[str], convention: str = "pairs") -> np.ndarray:
    """``jaro_of`` for all rows of a batch at once."""
    (s, m), (t, n) = codes(a), codes(b)
    reach = np.maximum(np.maximum(m, n) // 2 - 1, 0)
    widest, rows = int(reach.max(initial=0)), len(a)
    free = np.arange(len(t))[:, None] < n
    hit = np.zeros((len(s), rows), bool)
    for i in range(int(m.max(initial=0))):
        open_ = i < m
        for j in range(max(0, i - widest), min(len(t), i + widest + 1)):
            ok = open_ & free[j] & (s[i] == t[j]) & (abs(i - j) <= reach)
            free[j] &= ~ok
            open_ &= ~ok
            hit[i] |= ok
    used = ~free & (np.arange(len(t))[:, None] < n)

    def in_order(chars: np.ndarray, where: np.ndarray) -> np.ndarray:
        out = np.zeros((min(len(s), len(t)), rows), np.uint32)
        nth = np.cumsum(where, axis=0) - 1
        i, r = np.nonzero(where)
        out[nth[i, r], r] = chars[i, r]
        return out

    count = hit.sum(axis=0)
    moved = (in_order(s, hit) != in_order(t, used)).sum(axis=0)
    r = moved // 2 / (2 if convention == "pairs" else 1)
    some = np.maximum(count, 1)
    out = np.where(count > 0, (count / np.maximum(m, 1) + count / np.maximum(n, 1) + (count - r) / some) / 3, 0.0)
    return np.where((m == 0) & (n == 0), 1.0, out) if convention == "classic" else out


def jaro_winkler_batch(a: list[str], b: list[str], p: float = 0.1, max_prefix: int | None = None, boost_floor: float = 0.0, convention: str = "pairs") -> np.ndarray:
    base, ((s, m), (t, n)) = jaro_batch(a, b, convention), (codes(a), codes(b))
    width = min(len(s), len(t))
    same = (s[:width] == t[:width]) & (np.arange(width)[:, None] < np.minimum(m, n))
    prefix = np.cumprod(same, axis=0).sum(axis=0)
    if max_prefix is not None:
        prefix = np.minimum(prefix, max_prefix)
    return np.where(base <= boost_floor, base, np.minimum(1.0, base + prefix * p * (1 - base)))


def hamming_batch(a: list[str], b: list[str], unequal: str = "pad") -> list[int | None]:
    (s, m), (t, n) = codes(a), codes(b)
    width = min(len(s), len(t))
    out = ((s[:width] != t[:width]) & (np.arange(width)[:, None] < np.minimum(m, n))).sum(axis=0)
    if unequal == "pad":
        out = out + np.abs(m - n)
    return [None if unequal == "reject" and x != y else int(d) for d, x, y in zip(out, m, n, strict=True)]


def dp_cells_of(s: str, t: str, k: int, length_gate: bool = True) -> tuple[int, int, int]:
    """(cells evaluated, cells outside the strip, cells after the stop) of the banded check, ``s`` giving the rows."""
    m, n = len(s), len(t)
    if not m or not n or (length_gate and abs(m - n) > k):
        return 0, 0, 0
    d = [[j if i == 0 else i if j == 0 else FAR for j in range(n + 1)] for i in range(m + 1)]
    inside = outside = 0
    for i in range(1, m + 1):
        near = 0
        for j in range(1, n + 1):
            if abs(i - j) > k:
                outside += 1
                continue
            inside += 1
            d[i][j] = min(d[i - 1][j] + 1, d[i][j - 1] + 1, d[i - 1][j - 1] + (s[i - 1] != t[j - 1]))
            if i > 1 and j > 1 and s[i - 1] == t[j - 2] and s[i - 2] == t[j - 1]:
                d[i][j] = min(d[i][j], d[i - 2][j - 2] + 1)
            near += d[i][j] <= k
        if not near:
            break
    return inside, outside, m * n - inside - outside


def _known(a: pd.Series, b: pd.Series) -> np.ndarray:
    return np.flatnonzero(a.notna().to_numpy() & b.notna().to_numpy())


CELLS = 1 << 21  # characters laid out at once


def _batched(a: pd.Series, b: pd.Series, made: Callable[[list[str], list[str]], np.ndarray]) -> pd.Series:
    """``made`` on the rows without nulls, shorter strings apart from longer ones, so that one long value does not widen all."""
    out = pd.Series([None] * len(a), dtype=object)
    at = _known(a, b)
    if not len(at):
        return out
    x, y = a.to_numpy(object)[at], b.to_numpy(object)[at]
    width = np.fromiter((max(len(p), len(q), 1) for p, q in zip(x, y, strict=True)), np.int64, len(at))
    if int(width.max()) * len(at) <= CELLS:
        out.iloc[at] = list(made(x.tolist(), y.tolist()))
        return out
    order = np.argsort(width, kind="stable")
    begin = 0
    while begin < len(order):
        end = begin + 1
        limit = max(2 * int(width[order[begin]]), 64)
        while end < len(order) and width[order[end]] <= limit and (end - begin + 1) * int(width[order[end]]) <= CELLS:
            end += 1
        rows = order[begin:end]
        out.iloc[at[rows]] = list(made(x[rows].tolist(), y[rows].tolist()))
        begin = end
    return out


def _column(kind: str, made: Callable[[list[str], list[str]], np.ndarray]) -> Callable[[Column | str, Column | str], Column]:
    @F.pandas_udf(kind)
    def apply(a: pd.Series, b: pd.Series) -> pd.Series:
        return _batched(a, b, made)

    return apply


@F.pandas_udf(IntegerType())
def osa_distance(a: pd.Series, b: pd.Series) -> pd.Series:
    return _batched(a, b, osa_batch)


def osa_within(k: int, **flags) -> Callable[[Column | str, Column | str], Column]:
    @F.pandas_udf("boolean")
    def made(a: pd.Series, b: pd.Series) -> pd.Series:
        return _batched(a, b, lambda x, y: within_batch(x, y, k, **flags))

    return made


def lev_distance(a: Column | str, b: Column | str) -> Column:
    """Without swaps; built in."""
    return F.levenshtein(a, b)


def jaro(convention: str = "pairs") -> Callable[..., Column]:
    return _column("double", lambda x, y: jaro_batch(x, y, convention))


def jaro_winkler(p: float = 0.1, max_prefix: int | None = None, boost_floor: float = 0.0, convention: str = "pairs") -> Callable[..., Column]:
    return _column("double", lambda x, y: jaro_winkler_batch(x, y, p, max_prefix, boost_floor, convention))


def hamming(unequal: str = "pad") -> Callable[..., Column]:
    return _column("int", lambda x, y: hamming_batch(x, y, unequal))


def dp_cells(k: int, length_gate: bool = True) -> Callable[..., Column]:
    names = ["inside", "outside", "after_stop"]

    @F.pandas_udf("struct<inside:int,outside:int,after_stop:int>")
    def made(a: pd.Series, b: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([(None,) * 3 if x is None or y is None else dp_cells_of(x, y, k, length_gate) for x, y in zip(a, b, strict=True)], columns=names, dtype=object)

    return made


def osa_within_one(a: Column, b: Column) -> Column:
    """OSA <= 1 without Python: one edit without swap, or two substitutions that swap neighbours.  Empty strings fail."""
    swapped = F.exists(F.sequence(F.lit(1), F.greatest(F.length(a) - 1, F.lit(1))), lambda p: F.concat(F.substr(a, F.lit(1), p - 1), F.substr(a, p + 1, F.lit(1)), F.substr(a, p, F.lit(1)), F.substr(a, p + 2)) == b)
    lev = F.levenshtein(a, b, 2)
    return (F.length(a) > 0) & (F.length(b) > 0) & (lev.between(0, 1) | ((lev == 2) & (F.length(a) == F.length(b)) & (F.length(a) > 1) & swapped))


def register_functions(spark) -> None:
    """The SQL face: ``sig_diff`` stays native, distances are Arrow functions."""
    spark.udf.register("osa_distance", osa_distance)
    for k in (1, 2):
        spark.udf.register(f"osa_within_{k}", osa_within(k))
    spark.udf.register("jaro", jaro())
    spark.udf.register("jaro_winkler", jaro_winkler())
    spark.udf.register("hamming", hamming())
    spark.sql("create or replace temporary function sig_diff(a bigint, b bigint) returns int return bit_count(a ^ b)")
