"""List matching: native filters in the join, an Arrow verifier above it.

Each method is a cascade: filters (length, signature) become conjuncts of the join condition, so that failing pairs never
become rows; the verifier only sees survivors.  ``plan='nested'`` compares all pairs and is guarded by ``max_pairs``;
``plan='keys'`` joins on deletion keys (see ``candidates``) and returns the same matches without looking at all pairs.
``plan='auto'`` compares all pairs up to ``NESTED`` of them; beyond, it returns the same matches by deletion keys (edit
distances, Hamming) or by classes of equal signature (signature tests, Jaro), whose members meet only if their classes may;
the Jaro measures of numbers go by tiles (``jaro_tiles``).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import distance
from ..functions.signature import common_bits, diff_bits, signature
from ..sources.staging import connected_components, stage
from ..sources.tables import signed, spread
from . import candidates, jaro_tiles


@dataclass(frozen=True)
class FieldSpec:
    """What a field holds (digits, letters, mixed), the edits allowed and how it is compared."""

    kind: str = "letters"
    k: int = 1
    cap: int | None = None
    min_sim: float = 0.8
    convention: str = "pairs"
    unequal: str = "pad"
    max_prefix: int | None = None
    boost_floor: float = 0.0


Verifier = Callable[[FieldSpec], Callable[[Column, Column], Column]]
_OSA: Verifier = lambda f: lambda a, b: distance.osa_distance(a, b) <= f.k
_BANDED: Verifier = lambda f: distance.osa_within(f.k)
_JARO: Verifier = lambda f: lambda a, b: distance.jaro(f.convention)(a, b) >= f.min_sim
_WINKLER: Verifier = lambda f: lambda a, b: distance.jaro_winkler(0.1, f.max_prefix, f.boost_floor, f.convention)(a, b) >= f.min_sim
_HAMMING: Verifier = lambda f: lambda a, b: distance.hamming(f.unequal)(a, b) <= f.k
_NATIVE: Verifier = lambda f: lambda a, b: distance.osa_within_one(a, b)

#: What they accept lies within ``k`` edits, so that no pair escapes the deletion keys.
_BY_KEYS = (_OSA, _BANDED, _NATIVE, _HAMMING)

#: method -> (filters in order, verifier)
METHODS: dict[str, tuple[tuple[str, ...], Verifier | None]] = {
    "osa": ((), _OSA), "banded": ((), _BANDED), "jaro": ((), _JARO), "jaro_winkler": ((), _WINKLER), "hamming": ((), _HAMMING),
    "sig_osa": (("sig",), _OSA), "sig_banded": (("sig",), _BANDED), "sig": (("sig",), None),
    "len_osa": (("len",), _OSA), "len_banded": (("len",), _BANDED), "len": (("len",), None),
    "len_sig_osa": (("len", "sig"), _OSA), "len_sig_banded": (("len", "sig"), _BANDED), "len_sig": (("len", "sig"), None),
    "native_one": (("len", "sig"), _NATIVE), "exact": ((), None), "soundex": ((), None),
}
NESTED = 500_000_000  # pairs up to which ``plan='auto'`` compares all
EXACT = tuple(m for m, (_, v) in METHODS.items() if v in (_OSA, _BANDED))
ITEMS = ("osa", "banded", "jaro", "jaro_winkler", "hamming", "sig_osa", "sig_banded", "sig")
LENGTH_ITEMS = ("len_osa", "len_banded", "len", "len_sig_osa", "len_sig_banded", "len_sig")


def length_filter(a: Column, b: Column, k: int) -> Column:
    return F.abs(F.length(a) - F.length(b)) <= k


def signature_filter(a: Column, b: Column, field: FieldSpec) -> Column:
    """Passes every pair within ``k`` edits: an edit moves two bits at most."""
    return diff_bits(a, b, field.kind, bool(field.cap and field.cap > 2 and field.kind != "digits")) <= 2 * field.k


def guarded(verifier: Callable[[Column, Column], Column], *filters: Column) -> Callable[[DataFrame, str, str], DataFrame]:
    """A drop-in guard for any comparison: filters first, as a step of its own (a branch in one expression would run the
    verifier on every row)."""

    def apply(pairs: DataFrame, a: str, b: str) -> DataFrame:
        for f in filters:
            pairs = pairs.where(f)
        return pairs.where(verifier(F.col(a), F.col(b)))

    return apply


class TooManyPairs(ValueError):
    pass


def counts(left: DataFrame, right: DataFrame) -> tuple[int, int]:
    """Rows of both, in one job."""
    n = lambda df, side: df.agg(F.count(F.lit(1)).alias("n")).withColumn("side", F.lit(side))
    got = {r["side"]: r["n"] for r in n(left, 1).unionByName(n(right, 2)).collect()}
    return got[1], got[2]


def _pairs(left: DataFrame, right: DataFrame, field: FieldSpec, filters: tuple[str, ...], scope: str, block_on: list[str], max_pairs: int | None, sizes: tuple[int, int] | None, keep_all: bool = False) -> tuple[DataFrame, Column]:
    """(pairs of the scope, condition of the filters on them).

    Without blocks the smaller list, at most the root of ``max_pairs`` rows, is broadcast; the larger is spread over
    all cores and streams past it."""

    def prepare(df: DataFrame, n: str) -> DataFrame:
        df = signed(df, field.kind, field.cap) if "sig" in filters else df.withColumn("len", F.length("s"))
        names = ("id", "s", "len", *(("sig",) if "sig" in filters else ()), *block_on)
        return df.select(*[F.col(c).alias(c + n) for c in names])

    a, b = prepare(left, "1"), prepare(right, "2")
    on = F.lit(True)
    for c in block_on:
        on = on & (F.col(c + "1") == F.col(c + "2"))
    if scope == "upper":
        on = on & (F.col("id1") < F.col("id2"))
    passed = F.lit(True)
    for f in filters:
        passed = passed & (F.abs(F.col("len1") - F.col("len2")) <= field.k if f == "len" else signature_filter(F.col("sig1"), F.col("sig2"), field))
    if max_pairs is not None and not block_on:
        n, m = sizes or counts(left, right)
        if n * m > max_pairs:
            raise TooManyPairs(f"{n} x {m} pairs exceed max_pairs = {max_pairs}; use plan='keys' or block_on")
        parts = 3 * left.sparkSession.sparkContext.defaultParallelism
        if n < m:
            a, b = F.broadcast(a), b.repartition(parts, "id2")
        else:
            a, b = a.repartition(parts, "id1"), F.broadcast(b)
    return a.join(b, on if keep_all else on & passed), passed


def match(left: DataFrame, right: DataFrame, field: FieldSpec = FieldSpec(), method: str = "sig_banded", *, scope: str = "full", emit: str = "matches", plan: str = "nested", block_on: list[str] | None = None, max_pairs: int | None = 4_000_000_000, sizes: tuple[int, int] | None = None) -> DataFrame:
    """(id1, id2) of the pairs of ``left`` and ``right`` (id, s) that ``method`` accepts; ``emit='labels'`` gives every pair
    with ``is_match``.  Null strings match nothing; an empty string matches nothing by the banded check.  ``sizes``: rows of
    both lists, if they are known."""
    filters, verify = METHODS[method]
    if method == "soundex":
        return soundex_match(left, right, scope)
    if method == "exact":
        return _key_match(left, right, F.col("s"), scope)
    if emit == "labels":
        # Both halves of one loop: pairs that fail the filters are told apart there and never reach the verifier.
        pairs, passed = _pairs(left, right, field, filters, scope, block_on or [], max_pairs, sizes, keep_all=True)
        passed = F.coalesce(passed & F.col("s1").isNotNull() & F.col("s2").isNotNull(), F.lit(False))
        good = verify(field)(F.col("s1"), F.col("s2")) if verify is not None else F.lit(True)
        yes = pairs.where(passed).select("id1", "id2", F.coalesce(good, F.lit(False)).alias("is_match"))
        return yes.unionByName(pairs.where(~passed).select("id1", "id2", F.lit(False).alias("is_match")))
    if plan == "auto":
        sizes = sizes or counts(left, right)
        loose = method == "hamming" and field.unequal == "prefix"  # strings of any lengths
        plan = "nested" if sizes[0] * sizes[1] <= NESTED or loose else "keys" if verify in _BY_KEYS else "classes"
    if plan == "classes":
        if "jaro" in method and field.kind == "digits":
            return _placed_pairs(left, right, field, method, sizes or counts(left, right))
        pairs = _members(_classes(left, field, method), _classes(right, field, method), field, method)
    elif plan == "keys":
        if verify not in _BY_KEYS:
            raise ValueError("deletion keys need an exact edit-distance method")
        pairs = near_by_keys(left, right, field.k, scope)
    else:
        pairs, _ = _pairs(left, right, field, filters, scope, block_on or [], max_pairs, sizes)
    if verify is not None:
        pairs = pairs.where(verify(field)(F.col("s1"), F.col("s2")))
    return pairs.select("id1", "id2")


def _jaro_bound(field: FieldSpec, method: str, prefix: Column | int) -> Column:
    """The most that the similarity of a pair can be: no more characters match than both strings hold, in any place."""
    shared = common_bits(F.col("sig1"), F.col("sig2"), field.kind) + F.least(F.col("rest1"), F.col("rest2"))
    base = F.when((F.col("len1") > 0) & (F.col("len2") > 0), (shared / F.col("len1") + shared / F.col("len2") + 1) / 3).otherwise(1.0)
    if method == "jaro":
        return base
    return F.when(base <= field.boost_floor - 1e-9, base).otherwise(F.least(F.lit(1.0), base + 0.1 * prefix * (1 - base)))


def _classes(df: DataFrame, field: FieldSpec, method: str) -> DataFrame:
    """``df`` with the columns that tell its classes apart.  The Jaro measures count characters, so that digits get all the
    marks there is room for; ``rest`` is the number of characters without a mark."""
    df = spread(df.where("s is not null").select("id", "s"))
    if "jaro" not in method:
        return df.select("id", "s", F.length("s").alias("len"), signature(F.col("s"), field.kind, field.cap).alias("sig"), F.lit(0).alias("rest"))
    if field.kind == "mixed":
        sig = F.struct(signature(F.col("s"), "digits", 6).alias("num"), signature(F.col("s"), "letters", 2).alias("alpha"))
    else:
        sig = signature(F.col("s"), field.kind, 6 if field.kind == "digits" else 2)
    out = df.select("id", "s", F.length("s").alias("len"), sig.alias("sig"))
    return out.withColumn("rest", F.col("len") - common_bits(F.col("sig"), F.col("sig"), field.kind))


def _class_pairs(left: DataFrame, right: DataFrame, field: FieldSpec, method: str, held: Column) -> DataFrame:
    """Pairs of classes that the method may accept, with what ``held`` makes of the members of either side."""
    def side(df: DataFrame, n: int) -> DataFrame:
        return df.groupBy("len", "sig", "rest").agg(held.alias("held")).select(*[F.col(c).alias(f"{c}{n}") for c in ("len", "sig", "rest", "held")])

    on = F.lit(True)
    if "jaro" in method:
        most = F.least("len1", "len2") if field.max_prefix is None else F.lit(field.max_prefix)
        on = on & (_jaro_bound(field, method, most) >= field.min_sim - 1e-9)
    for f in METHODS[method][0]:
        on = on & (F.abs(F.col("len1") - F.col("len2")) <= field.k if f == "len" else signature_filter(F.col("sig1"), F.col("sig2"), field))
    parts = 12 * left.sparkSession.sparkContext.defaultParallelism
    return side(left, 1).repartition(parts, "len1", "sig1").join(F.broadcast(side(right, 2)), on)


def _members(left: DataFrame, right: DataFrame, field: FieldSpec, method: str) -> DataFrame:
    """(id1, s1, id2, s2) of the members of such classes; the strings are left out if no check follows."""
    if METHODS[method][1] is None:
        met = _class_pairs(left, right, field, method, F.collect_list("id"))
        return met.select("held2", F.explode("held1").alias("id1")).select("id1", F.explode("held2").alias("id2"))
    met = _class_pairs(left, right, field, method, F.collect_list(F.struct("id", "s")))
    cols = [c + n for n in "12" for c in ("len", "sig", "rest")]
    met = met.select(*cols, "held2", F.explode("held1").alias("m1")).select(*cols, "m1", F.explode("held2").alias("m2"))
    met = met.select(*cols, F.col("m1.id").alias("id1"), F.col("m1.s").alias("s1"), F.col("m2.id").alias("id2"), F.col("m2.s").alias("s2"))
    if method == "jaro_winkler" and field.max_prefix is not None:
        prefix = sum((F.when(F.substring("s1", 1, i) == F.substring("s2", 1, i), 1).otherwise(0) for i in range(1, field.max_prefix + 1)), F.lit(0))
        met = met.where(_jaro_bound(field, method, prefix) >= field.min_sim - 1e-9)
    return met.select("id1", "s1", "id2", "s2")


def _short_and_other(left: DataFrame, right: DataFrame) -> tuple[DataFrame, DataFrame, list[tuple[DataFrame, DataFrame]]]:
    """(short strings of digits on the left, on the right, the lists whose pairs are not among them)."""
    known = [df.where("s is not null").select("id", "s") for df in (left, right)]
    brief, other = ([df.where(test(jaro_tiles.short(F.col("s")))) for df in known] for test in (lambda c: c, lambda c: ~c))
    rest = [(other[0], known[1])] if other[0].head(1) else []
    return *brief, rest + ([(brief[0], other[1])] if other[1].head(1) else [])


def _similar(field: FieldSpec, method: str) -> Callable[[list[str], list[str]], jaro_tiles.Found]:
    boost = (0.1, field.max_prefix, field.boost_floor) if method == "jaro_winkler" else None
    return lambda x, y: jaro_tiles.similar(x, y, field.min_sim, field.convention, boost)


def _placed_pairs(left: DataFrame, right: DataFrame, field: FieldSpec, method: str, sizes: tuple[int, int] | None = None) -> DataFrame:
    """(id1, id2) that a Jaro measure accepts: short strings of digits by tiles, the pairs of all others by classes."""
    a, b, others = _short_and_other(left, right)
    out = jaro_tiles.tiled(a, b, _similar(field, method), sizes or counts(left, right))
    for x, y in others:
        met = _members(_classes(x, field, method), _classes(y, field, method), field, method)
        out = out.unionByName(met.where(METHODS[method][1](field)(F.col("s1"), F.col("s2"))).select("id1", "id2"))
    return out


def near_by_keys(left: DataFrame, right: DataFrame, k: int, scope: str = "full") -> DataFrame:
    """(id1, s1, id2, s2) by deletion keys past the native screens: the length test, then plain edit distance, at most twice
    the one with swaps."""
    pairs = candidates.deletion_key_pairs(left, right, k, scope)
    return pairs.where(F.abs(F.length("s1") - F.length("s2")) <= k).where(F.levenshtein("s1", "s2", 2 * k) >= 0)


def weighed(df: DataFrame) -> DataFrame:
    """(id, s): each value once, with its number of rows as its id."""
    return df.where("s is not null").groupBy("s").agg(F.count(F.lit(1)).alias("id"))


def accepted(left: DataFrame, right: DataFrame, field: FieldSpec, method: str, near: DataFrame | None = None) -> DataFrame:
    """One row, ``pairs``: how many pairs ``method`` accepts.  Equal strings are counted, not paired one by one; without a
    check the classes alone are.  ``near``: what ``near_by_keys`` gives for the weighed lists, if it is at hand."""
    if METHODS[method][1] is None:
        met = _class_pairs(_classes(left, field, method), _classes(right, field, method), field, method, F.count(F.lit(1)))
        return met.agg(F.coalesce(F.sum(F.col("held1") * F.col("held2")), F.lit(0)).alias("pairs"))
    a, b = weighed(left), weighed(right)
    if "jaro" in method and field.kind == "digits":
        short1, short2, others = _short_and_other(a, b)
        met = jaro_tiles.tiled(short1, short2, _similar(field, method), counts(short1, short2), count=True)
        for x, y in others:
            pairs = _members(_classes(x, field, method), _classes(y, field, method), field, method).where(METHODS[method][1](field)(F.col("s1"), F.col("s2")))
            met = met.unionByName(pairs.select((F.col("id1") * F.col("id2")).alias("pairs")))
        return met.agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"))
    if METHODS[method][1] in _BY_KEYS:
        near = near_by_keys(a, b, field.k) if near is None else near
        met = near.where(METHODS[method][1](field)(F.col("s1"), F.col("s2")))
    else:
        met = match(a, b, field, method, plan="classes")
    return met.agg(F.coalesce(F.sum(F.col("id1") * F.col("id2")), F.lit(0)).alias("pairs"))


def accepted_twins(left: DataFrame, right: DataFrame, field: FieldSpec, method: str) -> DataFrame:
    """One row, ``pairs``: how many of them have equal ids."""
    filters, verify = METHODS[method]
    met = signed(left, field.kind, field.cap).select("id", *[F.col(c).alias(f"{c}1") for c in ("s", "len", "sig")]).join(signed(right, field.kind, field.cap).select("id", *[F.col(c).alias(f"{c}2") for c in ("s", "len", "sig")]), "id")
    for f in filters:
        met = met.where(F.abs(F.col("len1") - F.col("len2")) <= field.k if f == "len" else signature_filter(F.col("sig1"), F.col("sig2"), field))
    if verify is not None:
        met = met.where(verify(field)(F.col("s1"), F.col("s2")))
    return met.agg(F.count(F.lit(1)).alias("pairs"))


def _key_match(left: DataFrame, right: DataFrame, key: Column, scope: str) -> DataFrame:
    a = left.select(F.col("id").alias("id1"), key.alias("key"))
    b = right.select(F.col("id").alias("id2"), key.alias("key"))
    out = a.join(b, "key")
    return (out.where("id1 < id2") if scope == "upper" else out).select("id1", "id2")


def soundex_match(left: DataFrame, right: DataFrame, scope: str = "full", pairwise: bool = False) -> DataFrame:
    """Equal phonetic codes: an equi-join; ``pairwise`` compares all pairs, to time it so."""
    if not pairwise:
        return _key_match(left, right, F.soundex("s"), scope)
    a = left.select(F.col("id").alias("id1"), F.soundex("s").alias("x1"))
    b = right.select(F.col("id").alias("id2"), F.soundex("s").alias("x2"))
    return a.join(b, (F.col("x1") <= F.col("x2")) & (F.col("x1") >= F.col("x2"))).select("id1", "id2")


def matches_by_value(left: DataFrame, right: DataFrame, field: FieldSpec, **settings) -> tuple[DataFrame, DataFrame, DataFrame]:
    """For lists with many repeats: (pairs of distinct values, members of left, members of right).  Copies are not expanded;
    join the members on ``s`` to do so."""
    distinct = lambda df: df.select("s").distinct().select(F.col("s").alias("id"), "s")
    pairs = match(distinct(left), distinct(right), field, plan="keys", **settings).select(F.col("id1").alias("s1"), F.col("id2").alias("s2"))
    return pairs, left.select("id", "s"), right.select("id", "s")


def dedup(df: DataFrame, field: FieldSpec = FieldSpec(), method: str = "sig_banded", plan: str = "keys") -> DataFrame:
    """(id, component): the smallest id that links of ``method`` within the list reach, the row's own included.

    Distinct values are matched, not rows; copies join by value.  Null strings match nothing and are left out.  The values
    and their links are staged once, and each round of the components is: plans and what the driver keeps of them stay small."""
    by = stage(df.where("s is not null").groupBy("s").agg(F.min("id").alias("id")))
    links = match(by, by, field, method, scope="upper", plan=plan)
    parts = connected_components(links.select(F.col("id1").alias("u"), F.col("id2").alias("v"))).select(F.col("node").alias("id"), "root")
    value = by.join(parts, "id", "left").select("s", F.coalesce("root", "id").alias("component"))
    return df.join(value, "s").select(df["id"], "component")
