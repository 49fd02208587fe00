"""Registered queries of the matching engine and the SQL they are checked against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import distance
from .functions.signature import diff_bits, digit_signature, mixed_signature, signature, signature_flags
from .operators import candidates, linkage, measures
from .operators.match import EXACT, ITEMS, LENGTH_ITEMS, FieldSpec, dedup, match, soundex_match
from .sources.populations import KIND, SAMPLE, list_sql, person_sql, persons, population
from .sources.tables import table
from .streaming import lookups

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLE[name] = sql


def _spec(name: str, k: int = 1) -> FieldSpec:
    """The conventions in which DuckDB has the similarity measures, so that every method has an oracle."""
    return FieldSpec(KIND[name], k, min_sim=0.75 if name == "firstname" else 0.8, convention="classic", max_prefix=4, boost_floor=0.7)


def _lists(spark: SparkSession, sf: str, name: str, clean: bool = False, n: int | None = SAMPLE) -> tuple[DataFrame, DataFrame]:
    return population(spark, sf, name, n=n), population(spark, sf, name, error=not clean, n=n)


def _sum_bits(s: str, chars: str, cap: int, each: Callable[[int, int], int]) -> str:
    folded = f"translate({s}, 'abcdefghijklmnopqrstuvwxyz', 'ABCDEFGHIJKLMNOPQRSTUVWXYZ')"
    return " + ".join(f"(case when length({folded}) - length(replace({folded}, '{c}', '')) > {j} then {1 << each(i, j)}::bigint else 0 end)" for i, c in enumerate(chars) for j in range(cap))


def _sig_sql(s: str, kind: str, cap: int | None = None) -> tuple[str, ...]:
    digits = _sum_bits(s, "0123456789", cap or 3, lambda d, j: (cap or 3) * d + j)
    letters = _sum_bits(s, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", cap or 2, lambda c, j: 26 * j + c)
    return {"digits": (digits,), "letters": (letters,), "mixed": (_sum_bits(s, "0123456789", 3, lambda d, j: 3 * d + j), letters)}[kind]


def _signed_sql(sql: str, kind: str) -> str:
    return f"select id, s, {', '.join(f'{x} as g{i}' for i, x in enumerate(_sig_sql('s', kind)))} from ({sql}) q"


def _test(method: str, name: str, k: int) -> str:
    """DuckDB's condition on a and b.  Exact methods are spelled without filters, so that agreement proves the filters lossless."""
    sig = " + ".join(f"bit_count(xor(a.g{i}, b.g{i}))" for i in range(2 if KIND[name] == "mixed" else 1)) + f" <= {2 * k}"
    near, least = f"abs(length(a.s) - length(b.s)) <= {k}", 0.75 if name == "firstname" else 0.8
    if method in ("sig", "len", "len_sig"):
        return {"sig": sig, "len": near, "len_sig": f"{near} and {sig}"}[method]
    if method in ("jaro", "jaro_winkler"):
        return f"{method}_similarity(a.s, b.s) >= {least}"
    if method == "hamming":
        if KIND[name] == "digits":
            return f"hamming(a.s, b.s) <= {k}"
        return f"len(list_filter(range(1, least(length(a.s), length(b.s)) + 1), lambda i: substr(a.s, i, 1) <> substr(b.s, i, 1))) + abs(length(a.s) - length(b.s)) <= {k}"
    return f"damerau_levenshtein(a.s, b.s) <= {k}"


def _osa_sql(a: str, b: str, width: int, k: int) -> str:
    """Pairs within ``k`` edits of two lists of strings of ``width`` characters, by the recurrence, a row of the table at a
    time.  The unrestricted distance, never greater, picks the pairs to run it on."""
    keep = ", ".join(f"e{j} as p{j}" for j in range(width + 1)) + ", " + ", ".join(f"p{j} as q{j}" for j in range(width + 1))
    cells = ["i + 1 as e0"]
    for j in range(1, width + 1):
        step = f"least(p{j} + 1, e{j - 1} + 1, p{j - 1} + cast(substr(x, i + 1, 1) <> substr(y, {j}, 1) as int))"
        if j > 1:
            swap = f"i > 0 and substr(x, i + 1, 1) = substr(y, {j - 1}, 1) and substr(x, i, 1) = substr(y, {j}, 1)"
            step = f"case when {swap} then least({step}, q{j - 2} + 1) else {step} end"
        cells.append(f"{step} as e{j}")
    start = ", ".join(f"{j} as p{j}" for j in range(width + 1)) + ", " + ", ".join(f"0 as q{j}" for j in range(width + 1))
    return (
        f"with recursive near as materialized (select a.id as id1, b.id as id2, a.s as x, b.s as y from ({a}) a, ({b}) b where damerau_levenshtein(a.s, b.s) <= {k}), "
        f"t as (select id1, id2, x, y, 0 as i, {start} from near union all select id1, id2, x, y, i + 1, {keep} from (select *, {', '.join(cells)} from t where i < {width}) u) "
        f"select id1, id2 from t where i = {width} and p{width} <= {k}"
    )


def _soundex_sql(s: str) -> str:
    """First letter, then the codes of the others: H and W do not part equal codes, vowels do; three digits."""
    code = f"translate(upper({s}), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', '01230127022455012623017202')"
    out = f"(substr({code}, 1, 1) || replace(substr({code}, 2), '7', ''))"
    for d in range(7):
        out = f"regexp_replace({out}, '{d}+', '{d}', 'g')"
    return f"(substr(upper({s}), 1, 1) || substr(rpad(replace(substr({out}, 2), '0', ''), 3, '0'), 1, 3))"


def _pair_sql(method: str, name: str, k: int, clean: bool = False) -> str:
    if k == 2 and method in EXACT and KIND[name] == "digits":
        return _osa_sql(list_sql(name, duck=True), list_sql(name, error=not clean, duck=True), 9, k)
    a, b = (_signed_sql(list_sql(name, error=e, duck=True), KIND[name]) for e in (False, not clean))
    return f"select a.id as id1, b.id as id2 from ({a}) a, ({b}) b where {_test(method, name, k)}"


def _confusion_sql(methods: tuple[str, ...], name: str, k: int, clean: bool = False) -> str:
    a, b = (_signed_sql(list_sql(name, error=e, duck=True), KIND[name]) for e in (False, not clean))
    exact = f", near as materialized ({_pair_sql('osa', name, k, clean)})" if k == 2 else ""
    one = "select '{m}' as method, cast({k} as int) as k, tp, n - tp as fn, fp, n * n - n - fp as tn from (select count(*) filter (a.id = b.id and ({t})) as tp, count(*) filter (a.id <> b.id and ({t})) as fp from l a, r b), (select count(*) as n from l)"
    test = lambda m: "(a.id, b.id) in (select (id1, id2) from near)" if k == 2 and m in EXACT else _test(m, name, k)
    return f"with l as materialized ({a}), r as materialized ({b}){exact} " + " union all ".join(one.format(m=m, k=k, t=test(m)) for m in methods)


def _soundex_table_sql(clean: bool) -> str:
    parts, names = [], []
    for name in ("firstname", "lastname"):
        for side, e in (("l", False), ("r", not clean)):
            names.append(f"{side}_{name} as materialized (select id, s, {_soundex_sql('s')} as x from ({list_sql(name, error=e, duck=True)}) q)")
        for m, test in (("osa", "damerau_levenshtein(a.s, b.s) <= 1"), ("soundex", "a.x = b.x")):
            counted = f"select count(*) filter (a.id = b.id) as tp, count(*) filter (a.id <> b.id) as fp from l_{name} a, r_{name} b where {test}"
            parts.append(f"select '{name}_{m}' as method, 1 as k, tp, n - tp as fn, fp, n * n - n - fp as tn from ({counted}), (select count(*) as n from l_{name})")
    rates = "round(tp / (tp + fn), 6) as sensitivity, round(tp / nullif(tp + fp, 0), 6) as precision"
    return f"with {', '.join(names)} select *, {rates} from ({' union all '.join(parts)})"


def _signatures() -> None:
    for key, kind, cap, name in (("digit_signature", "digits", None, "ssn"), ("letter_signature_1", "letters", 1, "lastname"), ("letter_signature_2", "letters", 2, "lastname")):
        _add(key, lambda s, d, kind=kind, cap=cap, name=name: population(s, d, name, n=None).select("id", "s", signature(F.col("s"), kind, cap).cast("bigint").alias("sig")),
             f"select id, s, cast({_sig_sql('s', kind, cap)[0]} as bigint) as sig from ({list_sql(name, n=None, duck=True)}) q")
    num, alpha = _sig_sql("s", "mixed")
    _add("mixed_signature", lambda s, d: population(s, d, "address", n=None).withColumn("g", mixed_signature(F.col("s"))).select("id", "s", F.col("g.num").cast("bigint").alias("num"), "g.alpha"),
         f"select id, s, cast({num} as bigint) as num, cast({alpha} as bigint) as alpha from ({list_sql('address', n=None, duck=True)}) q")

    def histogram(s: SparkSession, d: str) -> DataFrame:
        a, b = _lists(s, d, "ssn")
        a, b = a.select(digit_signature(F.col("s")).alias("a")), b.select(digit_signature(F.col("s")).alias("b"))
        return a.join(b, F.lit(True)).groupBy(diff_bits(F.col("a"), F.col("b")).cast("bigint").alias("diff")).agg(F.count(F.lit(1)).alias("pairs"))

    g = _sig_sql("s", "digits")[0]
    _add("signature_diff_histogram", histogram, f"select cast(bit_count(xor(a.g, b.g)) as bigint) as diff, count(*) as pairs from (select {g} as g from ({list_sql('ssn', duck=True)}) q) a, (select {g} as g from ({list_sql('ssn', error=True, duck=True)}) q) b group by 1")
    many = " or ".join(f"length(s) - length(replace(s, '{c}', '')) > 2" for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ")
    twins = " or ".join(f"contains(s, '{c}{c}')" for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ")
    _add("signature_flags", lambda s, d: _flags(population(s, d, "lastname", n=None)), f"select id, s, ({many}) as over_cap, ({twins}) as equal_neighbours from ({list_sql('lastname', n=None, duck=True)}) q")


def _flags(df: DataFrame) -> DataFrame:
    return df.select("id", "s", signature_flags(F.col("s")).alias("f")).select("id", "s", "f.*")


def _pairs() -> None:
    for name in ("ssn", "lastname"):
        for m in (*ITEMS, *(x for x in LENGTH_ITEMS if x != "len" and name == "lastname"), "native_one"):
            _add(f"{name}_k1_{m}", lambda s, d, name=name, m=m: match(*_lists(s, d, name), _spec(name), m, plan="auto"), _pair_sql(m, name, 1))
    for m in ("osa", "banded", "sig_banded", "sig"):
        _add(f"ssn_k2_{m}", lambda s, d, m=m: match(*_lists(s, d, "ssn"), _spec("ssn", 2), m, plan="auto"), _pair_sql(m, "ssn", 2))
    a, b = list_sql("lastname", duck=True), list_sql("lastname", error=True, duck=True)
    _add("lastname_soundex", lambda s, d: soundex_match(*_lists(s, d, "lastname")), f"select a.id as id1, b.id as id2 from ({a}) a join ({b}) b on {_soundex_sql('a.s')} = {_soundex_sql('b.s')}")
    _add("ssn_exact_clean", lambda s, d: match(*_lists(s, d, "ssn", True), _spec("ssn"), "exact"), f"select a.id as id1, b.id as id2 from ({list_sql('ssn', duck=True)}) a join ({list_sql('ssn', duck=True)}) b on a.s = b.s")
    _add("ssn_exact", lambda s, d: match(*_lists(s, d, "ssn"), _spec("ssn"), "exact"), f"select a.id as id1, b.id as id2 from ({list_sql('ssn', duck=True)}) a join ({list_sql('ssn', error=True, duck=True)}) b on a.s = b.s")
    for key, made in (("deletion_key_join", candidates.deletion_key_pairs), ("band_join", candidates.band_pairs), ("length_bucket_join", lambda a, b, k: candidates.length_bucket_pairs(a, b, k, "digits"))):
        _add(key, lambda s, d, made=made: made(*_lists(s, d, "ssn"), 1).where(distance.osa_within_one(F.col("s1"), F.col("s2"))).select("id1", "id2"), _pair_sql("osa", "ssn", 1))
    _add("all_lastnames_k1_keys", lambda s, d: match(population(s, d, "lastname", n=None), population(s, d, "lastname", n=None, error=True), _spec("lastname"), "native_one", plan="keys"))
    _add("all_addresses_k1_keys", lambda s, d: match(population(s, d, "address", n=None), population(s, d, "address", n=None, error=True), _spec("address"), "native_one", plan="keys"),
         f"select a.id as id1, b.id as id2 from ({list_sql('address', n=None, duck=True)}) a join ({list_sql('address', n=None, error=True, duck=True)}) b on abs(length(a.s) - length(b.s)) <= 1 and damerau_levenshtein(a.s, b.s) <= 1")
    _add("ssn_labels", lambda s, d: match(*_lists(s, d, "ssn"), _spec("ssn"), "sig_banded", emit="labels").groupBy("is_match").agg(F.count(F.lit(1)).alias("pairs")),
         f"select damerau_levenshtein(a.s, b.s) <= 1 as is_match, count(*) as pairs from ({list_sql('ssn', duck=True)}) a, ({list_sql('ssn', error=True, duck=True)}) b group by 1")


def _confusions() -> None:
    for key, name, k, methods in (
        ("ssn_k1_confusion", "ssn", 1, ITEMS), ("ssn_k2_confusion", "ssn", 2, ITEMS), ("lastname_k1_confusion", "lastname", 1, ITEMS), ("address_k1_confusion", "address", 1, ITEMS),
        ("firstname_k1_confusion", "firstname", 1, ITEMS), ("phone_k1_confusion", "phone", 1, ITEMS), ("birthdate_k1_confusion", "birthdate", 1, ITEMS),
        ("lastname_length_cascade", "lastname", 1, LENGTH_ITEMS), ("address_length_cascade", "address", 1, LENGTH_ITEMS), ("firstname_length_cascade", "firstname", 1, LENGTH_ITEMS),
    ):
        _add(key, lambda s, d, name=name, k=k, ms=methods: measures.confusion_table(*_lists(s, d, name), _spec(name, k), ms), _confusion_sql(methods, name, k))
    for key, clean in (("error", False), ("clean", True)):
        def soundex(s: SparkSession, d: str, clean: bool = clean) -> DataFrame:
            out = None
            for name in ("firstname", "lastname"):
                for m in ("osa", "soundex"):
                    a, b = _lists(s, d, name, clean)
                    part = measures.confusion(match(a, b, _spec(name), m), a.agg(F.count(F.lit(1)).alias("n")), f"{name}_{m}", 1)
                    out = part if out is None else out.unionByName(part)
            return measures.rates(out)

        _add(f"soundex_vs_osa_{key}", soundex, _soundex_table_sql(clean))
    near, sig, both = (_test(m, "lastname", 1) for m in ("len", "sig", "len_sig"))
    a, b = (_signed_sql(list_sql("lastname", error=e, duck=True), "letters") for e in (False, True))
    _add("cascade_counts", lambda s, d: measures.cascade_counts(*_lists(s, d, "lastname"), _spec("lastname")),
         f"unpivot (select count(*) as \"all\", count(*) filter ({near}) as len, count(*) filter ({sig}) as sig, count(*) filter ({both}) as len_sig from ({a}) a, ({b}) b) on columns(*) into name stage value pairs")


def _measures() -> None:
    words = list_sql("lastname", n=None, duck=True)
    _add("length_histogram", lambda s, d: measures.length_histogram(population(s, d, "lastname", n=None)), f"select length(s) as len, count(*) as n from ({words}) q group by 1")
    _add("length_stats", lambda s, d: measures.length_stats(population(s, d, "lastname", n=None)), f"select min(length(s)) as shortest, max(length(s)) as longest, round(avg(length(s)), 6) as mean from ({words}) q")
    _add("length_pass_count", lambda s, d: measures.length_pass_count(*_lists(s, d, "lastname"), 1), f"select count(*) as pairs from ({list_sql('lastname', duck=True)}) a, ({list_sql('lastname', error=True, duck=True)}) b where abs(length(a.s) - length(b.s)) <= 1")
    _add("lossless", lambda s, d: measures.lossless(match(*_lists(s, d, "lastname"), _spec("lastname"), "len_sig"), match(*_lists(s, d, "lastname"), _spec("lastname"), "osa")), "select 0::bigint as id1, 0::bigint as id2 where false")


def _typed(spark: SparkSession, sf: str) -> DataFrame:
    """(id, shift, a, b): each number next to its own typing error (shift 0) and to that of the next customer (shift 1)."""
    clean, wrong = _lists(spark, sf, "ssn")
    wrong = wrong.select("id", F.col("s").alias("b"), F.explode(F.array(F.lit(0), F.lit(1))).alias("shift"))
    return clean.select("id", F.col("s").alias("a")).join(wrong.withColumn("id", F.col("id") - F.col("shift")), "id").select("id", "shift", "a", "b")


def _typed_sql() -> str:
    a, b = list_sql("ssn", duck=True), list_sql("ssn", error=True, duck=True)
    return " union all ".join(f"select a.id, {n} as shift, a.s as x, b.s as y from ({a}) a join ({b}) b on b.id = a.id + {n}" for n in (0, 1))


def _table_sql(k: int | None = None, width: int = 9) -> str:
    """A row of the table of distances of each such pair at a time; with ``k`` only in the strip, and until a row has no cell
    of at most ``k``.  ``inside`` and ``outside`` count cells so far."""
    cells = ["i + 1 as e0"]
    for j in range(1, width + 1):
        step = f"least(p{j} + 1, e{j - 1} + 1, p{j - 1} + cast(substr(x, i + 1, 1) <> substr(y, {j}, 1) as int))"
        if j > 1:
            step = f"case when i > 0 and substr(x, i + 1, 1) = substr(y, {j - 1}, 1) and substr(x, i, 1) = substr(y, {j}, 1) then least({step}, q{j - 2} + 1) else {step} end"
        cells.append(f"{step if k is None else f'case when abs(i + 1 - {j}) > {k} then {distance.FAR} else {step} end'} as e{j}")
    each = range(width + 1)
    live = "true" if k is None else " or ".join(f"e{j} <= {k}" for j in each[1:])
    strip = f"{width}" if k is None else f"(least({width}, i + 1 + {k}) - greatest(1, i + 1 - {k}) + 1)"
    keep = ", ".join([f"e{j}" for j in each] + [f"p{j}" for j in each])
    start = ", ".join([f"{j} as p{j}" for j in each] + [f"0 as q{j}" for j in each])
    return (
        f"select id, shift, x, y, 0 as i, 0 as inside, 0 as outside, true as live, {start} from typed union all "
        f"select id, shift, x, y, i + 1, inside + {strip}, outside + {width} - {strip}, ({live}), {keep} from (select *, {', '.join(cells)} from TABLE where i < {width} and live) u"
    )


def _jaro_pairs_sql(width: int = 9, reach: int = 3) -> str:
    """Characters are taken from the left, each by the first free one within reach; swapped pairs are halved once more."""
    free = lambda j: f"abs(i - {j}) <= {reach} and used & {1 << j} = 0 and substr(y, {j + 1}, 1) = substr(x, i + 1, 1)"
    hit = "case " + " ".join(f"when {free(j)} then {j}" for j in range(width)) + " else -1 end"
    theirs = " || ".join(f"case when used & {1 << j} > 0 then substr(y, {j + 1}, 1) else '' end" for j in range(width))
    moved = " + ".join(f"cast(substr(mine, {j}, 1) <> substr(theirs, {j}, 1) as int)" for j in range(1, width + 1))
    prefix = "case " + " ".join(f"when substr(x, 1, {n}) = substr(y, 1, {n}) then {n}" for n in range(width, 0, -1)) + " else 0 end"
    return (
        f"with recursive typed as materialized ({_typed_sql()}), t as (select id, shift, x, y, 0 as i, 0 as used, '' as mine from typed union all "
        "select id, shift, x, y, i + 1, case when hit < 0 then used else used | (1 << hit) end, mine || case when hit < 0 then '' else substr(x, i + 1, 1) end "
        f"from (select *, {hit} as hit from t where i < {width}) u), m as (select *, length(mine)::double as n, ({moved}) // 2 / 2::double as r, ({prefix})::double as prefix "
        f"from (select *, {theirs} as theirs from t where i = {width}) u), j as (select *, case when n = 0 then 0::double else (n / {width}::double + n / {width}::double + (n - r) / n) / 3 end as base from m) "
        "select id, shift, x as a, y as b, round(base, 3) as jaro, round(case when base <= 0 then base else least(1::double, base + prefix * 0.1::double * (1 - base)) end, 3) as winkler from j"
    )


def _examples() -> None:
    """What the distances say of every customer's number next to a mistyped and to another one."""
    # The similarity as the paper counts it.
    _add("jaro_pairs_examples", lambda s, d: _typed(s, d).select("id", "shift", "a", "b", F.round(distance.jaro()("a", "b"), 3).alias("jaro"), F.round(distance.jaro_winkler()("a", "b"), 3).alias("winkler")), _jaro_pairs_sql())
    _add("worked_examples", lambda s, d: _typed(s, d).select("id", "shift", "a", "b", distance.osa_distance("a", "b").alias("osa"), distance.lev_distance("a", "b").alias("lev"), distance.osa_within(1)("a", "b").alias("within_1")),
         f"with recursive typed as materialized ({_typed_sql()}), t as ({_table_sql().replace('TABLE', 't')}) select id, shift, x as a, y as b, p9 as osa, cast(levenshtein(x, y) as int) as lev, p9 <= 1 as within_1 from t where i = 9")
    cells = lambda s, d: _typed(s, d).select("id", "shift", distance.dp_cells(2)("a", "b").alias("two"), distance.dp_cells(1, False)("a", "b").alias("one"))
    _add("dp_cells", lambda s, d: cells(s, d).select("id", "shift", F.col("two.inside").alias("k2"), F.col("two.outside").alias("outside"), F.col("two.after_stop").alias("after_stop"), F.col("one.inside").alias("k1")),
         f"with recursive typed as materialized ({_typed_sql()}), t2 as ({_table_sql(2).replace('TABLE', 't2')}), t1 as ({_table_sql(1).replace('TABLE', 't1')}) "
         "select a.id, a.shift, a.k2, a.outside, 81 - a.k2 - a.outside as after_stop, b.k1 from (select id, shift, max(inside) as k2, max(outside) as outside from t2 group by id, shift) a "
         "join (select id, shift, max(inside) as k1 from t1 group by id, shift) b on a.id = b.id and a.shift = b.shift")  # fmt: skip


def _records() -> None:
    for m in ("osa", "banded", "sig_osa", "sig_banded", "sig"):
        def link(s: SparkSession, d: str, m: str = m) -> DataFrame:
            return linkage.link_records(persons(s, d), persons(s, d, error=True), linkage.with_method(linkage.RULES, m))

        points = " + ".join(f"(case when a.{r.name} = b.{r.name} then {r.points} else 0 end)" if r.comparator == "exact" else f"(case when damerau_levenshtein(a.{r.name}, b.{r.name}) <= 1 then {r.points} else 0 end)" for r in linkage.RULES)
        sql = f"with a as materialized ({person_sql(duck=True)}), b as materialized ({person_sql(error=True, duck=True)}) select * from (select a.rec_id as id1, b.rec_id as id2, {points} as points from a, b) where points >= {linkage.THRESHOLD}"
        _add("record_linkage" if m == "sig_banded" else f"record_linkage_{m}", link, None if m == "sig" else sql)

    def rollup(s: SparkSession, d: str) -> DataFrame:
        t = measures.confusion_table(*_lists(s, d, "ssn"), _spec("ssn"), ("sig_banded", "sig"))
        return t.rollup("method", "k").agg(F.sum("tp").alias("tp"), F.sum("fp").alias("fp")).select("method", "k", "tp", "fp")

    _add("confusion_rollup", rollup, f"select method, k, cast(sum(tp) as bigint) as tp, cast(sum(fp) as bigint) as fp from ({_confusion_sql(('sig_banded', 'sig'), 'ssn', 1)}) group by rollup (method, k)")


def _grams_sql(test: str) -> str:
    """Pairs of a name and a name with an error by the number of distinct bigrams that they share."""
    gram = "list_distinct(list_transform(range(1, greatest(length(s) - 1, 1) + 1), lambda i: substr(s, i, 2)))"
    a, b = (f"select id, len(g) as n, unnest(g) as g from (select id, {gram} as g from ({list_sql('lastname', error=e, duck=True)}) q)" for e in (False, True))
    met = f"select a.id as id1, b.id as id2, any_value(a.n) as n1, any_value(b.n) as n2, count(*) as shared from ({a}) a join ({b}) b on a.g = b.g group by a.id, b.id"
    return f"select id1, id2 from ({met}) where {test}"


def _operators() -> None:
    """Each operator over the whole list, and over its sample (``sample_...``), where DuckDB can compare all pairs."""
    words = list_sql("lastname", duck=True)
    near = f"select a.id as id1, b.id as id2 from ({words}) a, ({words}) b where a.id <> b.id and damerau_levenshtein(a.s, b.s) <= 1"
    sql = {
        "best_match_per_record": f"select id1, min(id2) as id2 from ({near}) group by id1",
        "unmatched_records": f"select id, s from ({words}) q where id not in (select id1 from ({near}))",
        "dedup_pairs": f"select id1, id2 from ({near}) where id1 < id2",
        "dedup_components": f"with recursive e as materialized ({near}), r(id, c) as (select id, id from ({words}) q union select e.id2, r.c from r join e on e.id1 = r.id where r.c < e.id2) select id, min(c) as component from r group by id",
        "match_incremental": f"select id1, id2 from ({near}) where id1 % 10 = 0 and (id2 % 10 <> 0 or id1 < id2)",
    }
    order = f"select id, row_number() over (order by s, id) as r from ({words}) q"
    sql["sorted_neighbourhood"] = f"with o as materialized ({order}) select a.id as id1, b.id as id2 from o a join o b on b.r > a.r and b.r <= a.r + 3"
    sql["bigram_blocks"] = _grams_sql("shared >= 0.8::double * least(n1, n2)")
    sql["qgram_prefix_join"] = _grams_sql("shared >= 0.7::double * (n1 + n2 - shared)")
    spec = _spec("lastname")

    def hits(s: SparkSession, d: str, n: int | None) -> DataFrame:
        return match(*_lists(s, d, "lastname", True, n), spec, "len_sig_banded", plan="keys").where("id1 <> id2")

    def best(s: SparkSession, d: str, n: int | None) -> DataFrame:
        w = Window.partitionBy("id1").orderBy("id2")
        return hits(s, d, n).withColumn("r", F.row_number().over(w)).where("r = 1").select("id1", "id2")

    def unmatched(s: SparkSession, d: str, n: int | None) -> DataFrame:
        return population(s, d, "lastname", n=n).join(hits(s, d, n).select(F.col("id1").alias("id")), "id", "left_anti")

    def incremental(s: SparkSession, d: str, n: int | None) -> DataFrame:
        names = population(s, d, "lastname", n=n)
        return lookups.match_incremental(names.where("id % 10 <> 0"), names.where("id % 10 = 0"))

    whole = {
        "best_match_per_record": best,
        "unmatched_records": unmatched,
        "dedup_pairs": lambda s, d, n: match(*_lists(s, d, "lastname", True, n), spec, "sig_banded", scope="upper", plan="keys"),
        "dedup_components": lambda s, d, n: dedup(population(s, d, "lastname", n=n), spec),
        "match_incremental": incremental,
        "sorted_neighbourhood": lambda s, d, n: candidates.block_sorted_neighbourhood(population(s, d, "lastname", n=n), 4),
        "bigram_blocks": lambda s, d, n: candidates.block_bigram(*_lists(s, d, "lastname", n=n), 0.8),
        "canopy_blocks": lambda s, d, n: candidates.block_canopy(population(s, d, "lastname", n=n), 0.5),
        "qgram_prefix_join": lambda s, d, n: candidates.qgram_prefix_join(*_lists(s, d, "lastname", n=n), 0.7),
    }
    for name, query in whole.items():
        _add(name, lambda s, d, query=query: query(s, d, None))
        _add(f"sample_{name}", lambda s, d, query=query: query(s, d, SAMPLE), sql.get(name))


def _streams() -> None:
    def static(s: SparkSession, d: str) -> DataFrame:
        return population(s, d, "ssn_sequential")

    def stream(s: SparkSession, d: str) -> DataFrame:
        events = table(s, d, "events")
        live = s.readStream.schema(events.schema).option("pathGlobFilter", "events.parquet").parquet(d)
        return lookups.run_available(s, lookups.match_stream(live.select("event_id", "ts", F.lpad(F.col("user_id").cast("string"), 9, "0").alias("s")), static(s, d))).select("event_id", "id")

    _add("stream_match", stream)


_signatures()
_pairs()
_confusions()
_measures()
_examples()
_records()
_operators()
_streams()
