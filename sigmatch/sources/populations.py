"""Lists of field values derived from the given tables by md5 arithmetic, and the same lists with one typing error.

Every list is one SQL text that Spark and DuckDB both run; only the integer hash, integer division and dates differ.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from .tables import spread, table

SAMPLE = 5000  # strings per list: the experiments compare samples of two lists with each other
DIGIT_LISTS, LETTER_LISTS, MIXED_LISTS = ("ssn", "phone", "birthdate", "ssn_sequential"), ("lastname", "firstname"), ("address",)
KIND = {**dict.fromkeys(DIGIT_LISTS, "digits"), **dict.fromkeys(LETTER_LISTS, "letters"), **dict.fromkeys(MIXED_LISTS, "mixed")}


def _h(tag: str, x: str) -> str:
    return f"H<'{tag}|' || cast({x} as X)>"


_SSN = """select id, lpad(cast(a + (case when a >= 666 then 1 else 0 end) as X), 3, '0') || lpad(cast(1 + (h DIV 898) % 99 as X), 2, '0') || lpad(cast(1 + (h DIV 88902) % 9999 as X), 4, '0') as s
 from (select c_custkey as id, 1 + HASH % 898 as a, HASH as h from customer) x"""


def _clean(name: str, n: int | None) -> str:
    if name == "ssn":
        return _SSN.replace("HASH", _h("ssn", "c_custkey"))
    if name == "ssn_sequential":
        return "select c_custkey as id, right(c_name, 9) as s from customer"
    if name == "phone":
        return f"select id, cast(200 + h % 800 as X) || cast(200 + (h DIV 800) % 800 as X) || lpad(cast((h DIV 640000) % 10000 as X), 4, '0') as s from (select c_custkey as id, {_h('ph', 'c_custkey')} as h from customer) x"
    if name == "birthdate":
        return f"select c_custkey as id, DAY<{_h('bi', 'c_custkey')} % 36525> as s from customer"
    if name == "address":
        return "select p_partkey as id, cast((p_partkey * 37 + 11) % 9900 + 100 as X) || ' ' || upper(p_name) || ' ' || p_type as s from part" + (f" order by p_partkey limit {n}" if n else "")
    words, most, lang = ("documents", 15, " where lang = 'en'") if name == "lastname" else ("conversations", 11, "")
    cut = f" order by md5(s), s limit {n}" if n else ""
    return f"select row_number() over (order by md5(s), s) - 1 as id, s from (select distinct s from (select upper(w) as s from (select UNNEST<{words}> as w from {words}{lang}) a) b where length(s) between 2 and {most}{cut}) c"


def _with_error(clean: str, kind: str) -> str:
    h = {t: _h(t, "s") for t in ("op", "pos", "chr")}
    if kind == "digits":
        return f"""select id, case when op = 1 and p < length(s) and substr(s, p, 1) <> substr(s, p + 1, 1) then substr(s, 1, p - 1) || substr(s, p + 1, 1) || substr(s, p, 1) || substr(s, p + 2)
  else substr(s, 1, p - 1) || cast((cast(substr(s, p, 1) as int) + 1 + c) % 10 as X) || substr(s, p + 1) end as s
 from (select id, s, {h['op']} % 2 as op, cast({h['pos']} % length(s) + 1 as int) as p, {h['chr']} % 9 as c from ({clean}) q) r"""
    return f"""select id, case when op = 1 and length(s) > 2 then substr(s, 1, p - 1) || substr(s, p + 1)
  when op = 2 then substr(s, 1, p - 1) || chr(cast(65 + c as int)) || substr(s, p)
  when op = 3 and length(s) > 1 and substr(s, q, 1) <> substr(s, q + 1, 1) then substr(s, 1, q - 1) || substr(s, q + 1, 1) || substr(s, q, 1) || substr(s, q + 2)
  else substr(s, 1, p - 1) || chr(cast(65 + (case when substr(s, p, 1) = chr(cast(65 + c as int)) then (c + 1) % 26 else c end) as int)) || substr(s, p + 1) end as s
 from (select id, s, {h['op']} % 4 as op, cast({h['pos']} % length(s) + 1 as int) as p, cast({h['pos']} % greatest(length(s) - 1, 1) + 1 as int) as q, {h['chr']} % 26 as c from ({clean}) q) r"""


def _dialect(sql: str, duck: bool) -> str:
    def hashed(m: re.Match) -> str:
        return f"(('0x' || substr(md5({m[1]}), 1, 12))::BIGINT)" if duck else f"cast(conv(substr(md5({m[1]}), 1, 12), 16, 10) as bigint)"

    def day(m: re.Match) -> str:
        return f"strftime(date '1912-02-25' + cast({m[1]} as int), '%m%d%Y')" if duck else f"date_format(date_add(date '1912-02-25', cast({m[1]} as int)), 'MMddyyyy')"

    sql = re.sub(r"H<(.*?)>", hashed, sql)
    sql = re.sub(r"DAY<(.*?)>", day, sql)
    sql = re.sub(r"UNNEST<\w+>", "unnest(regexp_extract_all(text, '[A-Za-z]+'))" if duck else "explode(regexp_extract_all(text, '[A-Za-z]+', 0))", sql)
    sql = sql.replace(" DIV ", " // " if duck else " div ")
    return re.sub(r"\bX\b", "varchar" if duck else "string", sql)


def list_sql(name: str, *, error: bool = False, n: int | None = SAMPLE, duck: bool = False) -> str:
    """SELECT of (id, s); ``n`` bounds the sampled word and address lists."""
    clean = _clean(name, n)
    return _dialect(_with_error(clean, KIND[name]) if error else clean, duck)


_TABLE = {"lastname": "documents", "firstname": "conversations", "address": "part"}


def population(spark: SparkSession, sf_dir: str, name: str, *, error: bool = False, n: int | None = SAMPLE) -> DataFrame:
    source = _TABLE.get(name, "customer")
    sql = list_sql(name, n=n)
    clean = spark.sql(re.sub(rf"\bfrom {source}\b", f"from {{{source}}}", sql), **{source: table(spark, sf_dir, source)})
    if not error:
        return clean
    return spark.sql(_dialect(_with_error("select id, s from {clean}", KIND[name]), False), clean=spread(clean))


FIELDS = ("first_name", "last_name", "address", "phone", "ssn", "birthdate")
_LIST = {"first_name": "firstname", "last_name": "lastname", "address": "address", "phone": "phone", "ssn": "ssn", "birthdate": "birthdate"}


def person_sql(*, error: bool = False, full: bool = False, most: int = 1000, duck: bool = False) -> str:
    """Records of seven fields; ``error`` edits one field each; 40 % of the numbers are missing unless ``full``."""
    def part(f: str, wrong: bool) -> str:
        return f"({_with_error(_clean(_LIST[f], None), KIND[_LIST[f]]) if wrong else _clean(_LIST[f], None)})"

    def pick(f: str, tag: str, wrong: bool) -> str:
        base = _clean(_LIST[f], None)
        got = part(f, wrong)
        count = f"(select count(*) as n from ({base}) z)"
        refs = f"(select p.c_custkey as rec, {_h(tag, 'p.c_custkey')} % k.n as ref from (select c_custkey from customer where c_custkey < {most}) p cross join {count} k)"
        return f"(select r.rec, v.s from {refs} r join {got} v on v.id = r.ref)"

    def own(f: str, wrong: bool) -> str:
        return f"(select id as rec, s from {part(f, wrong)} w where id < {most})"

    source = {"first_name": lambda w: pick("first_name", "fn", w), "last_name": lambda w: pick("last_name", "ln", w), "address": lambda w: pick("address", "ad", w), "phone": lambda w: own("phone", w), "ssn": lambda w: own("ssn", w), "birthdate": lambda w: own("birthdate", w)}
    joins, cols = [], []
    for i, f in enumerate(FIELDS):
        joins.append(f"join {source[f](False)} c{i} on c{i}.rec = b.rec_id")
        value = f"c{i}.s"
        if error:
            joins.append(f"join {source[f](True)} e{i} on e{i}.rec = b.rec_id")
            value = f"case when b.fld = {i} then e{i}.s else c{i}.s end"
        if f == "ssn" and not full:
            value = f"case when b.miss < 40 then null else {value} end"
        cols.append(f"{value} as {f}")
    fld = f"case when {_h('fld', 'c_custkey')} % 6 = 4 and {_h('miss', 'c_custkey')} % 100 < 40 and {0 if full else 1} = 1 then 1 else {_h('fld', 'c_custkey')} % 6 end"
    base = f"(select c_custkey as rec_id, {fld} as fld, {_h('miss', 'c_custkey')} % 100 as miss, case when {_h('g', 'c_custkey')} % 2 = 0 then 'M' else 'F' end as gender from customer where c_custkey < {most})"
    return _dialect(f"select b.rec_id, {', '.join(cols)}, b.gender from {base} b {' '.join(joins)}", duck)


def persons(spark: SparkSession, sf_dir: str, *, error: bool = False, full: bool = False, most: int = 1000) -> DataFrame:
    sql = person_sql(error=error, full=full, most=most)
    names = ("documents", "conversations", "part", "customer")
    for n in names:
        sql = re.sub(rf"\bfrom {n}\b", f"from {{{n}}}", sql)
    return spark.sql(sql, **{n: table(spark, sf_dir, n) for n in names})
