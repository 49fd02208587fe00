"""Mixing sources to target weights: exact token budgets by hash-random order and distributed prefix sums.

Each row gets a random key from a hash of its content.  Keys are uniform, so their leading digits cut every source into
``16 ** digits`` ranges of near equal size without a sample: sums by range give each range its offset, and only rows
within a range are ever sorted in one task, however large the source.  A source's budget is cut at exactly that many
words; what exceeds the source's size is taken in further epochs of the same order.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, hex_key, packed, sortable

WEIGHTS = (3, 1, 2)


def word_count(text: str) -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(WORD)), F.lit(0)).cast("bigint")


def source_targets(sized: DataFrame, *, weights: Sequence[int] = WEIGHTS, share: float = 1.5, most: float = 2.0) -> DataFrame:
    """(source, source_size, target) from rows (source, size); a row per source, null being one.

    Sources in code point order, null last, take the weights in turn.  ``share`` of all sizes is dealt by weight; a target
    stops at ``most`` times its source's size and the excess goes to the others by weight.  That is one level ``x`` with
    target = min(weight * x, limit): with the sources in order of limit / weight, the first whose limit exceeds its
    weight times the level left for it and all after it fixes ``x``.  The windows run over a row per source.
    """
    by = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    turn = F.expr(f"element_at(array({', '.join(f'{int(w)}L' for w in weights)}), cast((row_number() over (order by source asc nulls last) - 1) % {len(weights)} as int) + 1)")
    by = by.select("source", "source_size", turn.alias("weight"))
    by = by.withColumn("limit", F.col("source_size") * F.lit(float(most)))
    order = Window.orderBy((F.col("limit") / F.col("weight")).asc(), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    after = order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    level = (F.sum("source_size").over(Window.partitionBy()) * F.lit(float(share)) - F.coalesce(F.sum("source_size").over(before), F.lit(0)) * F.lit(float(most))) / F.sum("weight").over(after)
    by = by.withColumns({"level": level, "at": F.row_number().over(order)})
    fits = F.col("limit") / F.col("weight") >= F.col("level")
    by = by.withColumn("x", F.min(F.when(fits, F.struct("at", "level"))).over(Window.partitionBy())["level"])
    return by.select("source", "source_size", F.coalesce(F.least("limit", F.col("weight") * F.col("x")), F.col("limit")).alias("target"))


def mix(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text", source: str = "source", seed: str = "mix", digits: int = 3, weights: Sequence[int] = WEIGHTS, share: float = 1.5, most: float = 2.0) -> DataFrame:
    """(doc_id, source, text_key, size, source_size, target, epochs, extra, taken) for every row.

    ``size``: words of the text, 0 for null.  ``epochs``: whole passes over the row's source; ``extra``: words taken from
    it in the pass that is cut at the budget, so that taken = epochs * size + extra and the sums by source equal the
    whole part of the target.  Rows with no words take none.  Ties of the key are broken by id and content; repeated
    rows are interchangeable, and the multiset of results does not depend on partitioning or on a rerun.  An empty table gives none.
    """
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(source).alias("source"), word_count(text).alias("size"), F.xxhash64(text).alias("text_key"))
    targets = source_targets(rows, weights=weights, share=share, most=most)
    rows = rows.withColumn("key", hex_key(F.lit(seed), "doc_id")).withColumn("range", F.substring("key", 1, digits))
    # Sums by range are few rows (sources x ranges), and a source has at most 16 ** digits of them.
    ranges = rows.groupBy("source", "range").agg(F.sum("size").alias("words"))
    ranges = ranges.withColumn("offset", F.sum("words").over(Window.partitionBy("source").orderBy("range")) - F.col("words"))
    t = targets.alias("t")
    ranges = ranges.alias("r").join(t, F.expr("r.source <=> t.source")).select("r.source", "r.range", "r.offset", "t.source_size", "t.target")
    within = Window.partitionBy("source", "range").orderBy("key", "doc_id", "text_key").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = rows.withColumn("upto", F.sum("size").over(within))
    joined = placed.alias("p").join(ranges.alias("r"), F.expr("p.source <=> r.source and p.range = r.range"))
    start = F.col("offset") + F.col("upto") - F.col("size")
    budget = F.floor("target").cast("bigint")
    out = joined.select("p.doc_id", "p.source", "p.text_key", "p.size", "r.source_size", "r.target", start.alias("start"), budget.alias("budget"))
    epochs = F.when(F.col("source_size") > 0, F.expr("budget div source_size")).otherwise(F.lit(0).cast("bigint"))
    out = out.withColumn("epochs", epochs)
    left = F.col("budget") - F.col("epochs") * F.col("source_size")
    out = out.withColumn("extra", F.greatest(F.lit(0).cast("bigint"), F.least(F.col("size"), left - F.col("start"))))
    return out.select("doc_id", "source", "text_key", "size", "source_size", "target", "epochs", "extra", (F.col("epochs") * F.col("size") + F.col("extra")).alias("taken"))


def take(docs: DataFrame, **settings) -> DataFrame:
    """The mixture itself, with the columns of ``docs``: a whole copy of a row for each epoch, and the row once more with
    its first ``extra`` words if the cut falls into it (whole if it takes all of them).  Of repeated rows those that come
    first by their columns are cut last; columns may have any name."""
    # One key for a row and its repeats; window and join share the exchange that moves the texts.
    plan = mix(docs, **settings).groupBy(hex_key("doc_id", "source", "text_key").alias("key"))
    plan = plan.agg(F.max("epochs").alias("epochs"), F.sum("extra").alias("spare"), F.max("size").alias("size"))
    key = hex_key(*[F.col(f"row.{c}").cast("string") for c in ("doc_id", "source")], F.xxhash64("row.text").cast("string"))
    d = docs.select(packed(docs)).withColumn("key", key)
    # What the cut takes of repeated rows goes to the first of them, whole rows first.
    order = Window.partitionBy("key").orderBy(*[F.col(f"row.`{c}`") for c in sortable(docs)])
    d = d.withColumn("twin", F.row_number().over(order) - 1)
    j = d.join(plan, "key").withColumn("extra", F.expr("greatest(0L, least(size, spare - twin * size))"))
    parts = F.expr("concat(array_repeat(size, cast(epochs as int)), case when extra > 0 then array(extra) else array() end)")
    j = j.withColumn("part", F.explode(parts))
    cut = F.expr(r"case when part = size then row.text else array_join(slice(regexp_extract_all(row.text, '[^\\x20\\x09-\\x0D]+', 0), 1, cast(part as int)), ' ') end")
    return j.select(*[cut.alias(c) if c == "text" else F.col(f"row.`{c}`") for c in docs.columns])


SQL_MIX = r"""
with d as (select doc_id, source, text, cast(case when text is null then 0 else len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')) end as bigint) as size from documents),
s as (select source, sum(size) as source_size from d group by source),
w as (select source, cast(source_size as bigint) as source_size, [3, 1, 2][1 + cast((row_number() over (order by source asc nulls last) - 1) % 3 as int)] as weight from s),
l as (select source, source_size, weight, source_size * 2.0::double as lim from w),
v as (select *, row_number() over (order by lim / weight, source nulls last) as nth, (sum(source_size) over () * 1.5::double - coalesce(sum(source_size) over (order by lim / weight, source nulls last rows between unbounded preceding and 1 preceding), 0) * 2.0::double)
        / sum(weight) over (order by lim / weight, source nulls last rows between current row and unbounded following) as level from l),
x as (select arg_min(level, nth) as x from v where lim / weight >= level),
t as (select source, source_size, case when (select x from x) is null then lim else least(lim, weight * (select x from x)) end as target from v),
k as (select d.doc_id, d.size, t.source_size, t.target, cast(floor(t.target) as bigint) as budget,
        cast(sum(d.size) over (partition by d.source order by md5('mix|' || coalesce(cast(d.doc_id as varchar), '~')), d.doc_id rows between unbounded preceding and current row) as bigint) - d.size as start
      from d join t on d.source is not distinct from t.source),
e as (select *, case when source_size > 0 then budget // source_size else 0 end as epochs from k)
select doc_id, size, source_size, target, cast(epochs * size + greatest(0, least(size, budget - epochs * source_size - start)) as bigint) as taken from e
"""
