"""Point-and-threshold record linkage."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.signature import signature
from .match import METHODS, FieldSpec, signature_filter


@dataclass(frozen=True)
class FieldRule:
    """``comparator``: exact, soundex, or an edit-distance method of ``METHODS``."""

    name: str
    comparator: str
    points: int
    field: FieldSpec = FieldSpec()


RULES = (
    FieldRule("ssn", "sig_banded", 5, FieldSpec("digits")), FieldRule("birthdate", "sig_banded", 3, FieldSpec("digits")),
    FieldRule("last_name", "sig_banded", 3), FieldRule("phone", "sig_banded", 3, FieldSpec("digits")),
    FieldRule("first_name", "sig_banded", 2), FieldRule("address", "sig_banded", 2, FieldSpec("mixed")), FieldRule("gender", "exact", 1),
)
THRESHOLD = 10


def with_method(rules: tuple[FieldRule, ...], method: str) -> tuple[FieldRule, ...]:
    return tuple(r if r.comparator == "exact" else replace(r, comparator=method) for r in rules)


def _guard(r: FieldRule) -> Column:
    """Native: may the field match?  Nulls do not."""
    a, b = F.col(f"a.{r.name}"), F.col(f"b.{r.name}")
    if r.comparator == "exact":
        test = a == b
    elif r.comparator == "soundex":
        test = F.soundex(a) == F.soundex(b)
    else:
        test = a.isNotNull() & b.isNotNull()
        for f in METHODS[r.comparator][0]:
            test = test & (F.abs(F.length(a) - F.length(b)) <= r.field.k if f == "len" else signature_filter(F.col(f"a.sig_{r.name}"), F.col(f"b.sig_{r.name}"), r.field))
    return F.coalesce(test, F.lit(False))


def link_records(left: DataFrame, right: DataFrame, rules: tuple[FieldRule, ...] = RULES, threshold: int = THRESHOLD, *, block_on: list[str] | None = None, best_only: bool = False) -> DataFrame:
    """(id1, id2, points) of record pairs whose fields earn ``threshold`` points.

    Signatures are made once per record.  Pairs whose guards cannot reach the threshold are dropped natively; the fields of
    the others are verified in Python only where their guard holds.  Nulls earn nothing."""

    def prepare(df: DataFrame) -> DataFrame:
        return df.withColumns({f"sig_{r.name}": signature(F.col(r.name), r.field.kind, r.field.cap) for r in rules if r.comparator not in ("exact", "soundex")})

    on = F.lit(True)
    for c in block_on or []:
        on = on & (F.col(f"a.{c}") == F.col(f"b.{c}"))
    may = sum((F.when(_guard(r), r.points).otherwise(0) for r in rules), F.lit(0))
    pairs = prepare(left).alias("a").join(prepare(right).alias("b"), on & (may >= threshold))
    cols = [F.col("a.rec_id").alias("id1"), F.col("b.rec_id").alias("id2")]
    for r in rules:
        cols.append(_guard(r).alias(f"g_{r.name}"))
        if r.comparator not in ("exact", "soundex"):
            # A field whose guard fails goes to Python as null, which costs nothing there.
            cols += [F.when(_guard(r), F.col(f"{side}.{r.name}")).alias(f"{side}_{r.name}") for side in ("a", "b")]
    pairs = pairs.select(*cols)
    total = F.lit(0)
    for r in rules:
        ok = F.col(f"g_{r.name}")
        verify = METHODS[r.comparator][1] if r.comparator not in ("exact", "soundex") else None
        if verify is not None:
            ok = F.coalesce(verify(r.field)(F.col(f"a_{r.name}"), F.col(f"b_{r.name}")), F.lit(False))
        total = total + F.when(ok, r.points).otherwise(0)
    out = pairs.withColumn("points", total).where(F.col("points") >= threshold).select("id1", "id2", "points")
    if best_only:
        best = Window.partitionBy("id1").orderBy(F.desc("points"), "id2")
        out = out.withColumn("r", F.row_number().over(best)).where("r = 1").drop("r")
    return out


