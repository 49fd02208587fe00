"""URL filtering by explicit rules and by association rules mined from what they label.

Explicit rules (host suffix and path prefix, longest wins) judge the URLs they fit.  Those verdicts are the labels from
which FP-growth mines combinations of URL tokens (subdomain labels, domain, path words, query names; digits become a
placeholder).  Rules ``tokens => verdict`` above the support and confidence limits that say more than a shorter one go
into an inverted index by their rarest token, and judge the URLs that no explicit rule fits: the most confident matching
rule wins, and a URL that matches none is allowed.  All native: FP-growth runs in the JVM.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import stage

#: (verdict, host, path prefix)
RULES = (("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/"))


def host_of(url: str = "url") -> Column:
    """Between the first ``://`` and the next ``/``, ``?`` or ``#``, with A-Z lowered; '' without ``://`` or for null."""
    found = F.regexp_extract(url, r"^(?s)(?:(?!://).)*://([^/?#]*)", 1)
    return F.coalesce(F.translate(found, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: str = "url") -> Column:
    return F.coalesce(F.regexp_extract(url, r"^(?s)(?:(?!://).)*://[^/?#]*([^?#]*)", 1), F.lit(""))


def explicit(host: Column, path: Column, rules: Sequence[tuple[str, str, str]] = RULES) -> Column:
    """struct(rule, verdict) of the longest rule that fits, or null."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, h, p in sorted(rules, key=lambda r: (len(r[1]) + len(r[2]), len(r[1]))):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        out = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def tokens(url: str = "url", host: str = "host", path: str = "path") -> Column:
    """Sorted distinct tokens: ``h:`` host labels, ``d:`` the last two labels, ``p:`` path words, ``q:`` query names."""
    digits = lambda c: F.regexp_replace(c, "[0-9]+", "0")
    labels = F.split(digits(F.col(host)), r"\.")
    hosts = F.transform(labels, lambda x: F.concat(F.lit("h:"), x))
    domain = F.array(F.concat(F.lit("d:"), F.array_join(F.slice(labels, F.greatest(F.lit(1), F.size(labels) - 1), F.lit(2)), ".")))
    paths = F.transform(F.regexp_extract_all(digits(F.lower(path)), F.lit(r"[^/._~-]+"), F.lit(0)), lambda x: F.concat(F.lit("p:"), x))
    asked = F.coalesce(F.regexp_extract(url, r"\?([^#]*)", 1), F.lit(""))
    names = F.transform(F.regexp_extract_all(digits(F.lower(asked)), F.lit(r"(?:^|&)([^=&]+)"), F.lit(1)), lambda x: F.concat(F.lit("q:"), x))
    return F.array_sort(F.array_distinct(F.filter(F.concat(hosts, domain, paths, names), lambda x: F.length(x) > 2)))


def mine(labelled: DataFrame, *, support: float = 0.002, confidence: float = 0.8) -> DataFrame:
    """(antecedent, verdict, confidence, support, lift) from (tokens, verdict, n), pruned.

    Kept are the rules of any length whose verdict is likelier than without them and whose confidence exceeds that of each
    of their parts.  Every token above the support limit is mined.  Tokens that occur in just the same URLs are mined as
    one and each takes its place in the rules found: two of them in a rule would say no more than one.
    """
    n = labelled.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).head()["n"]
    least = max(1, int(support * n))
    empty = labelled.sparkSession.range(0).selectExpr("array('') as antecedent", "'' as verdict", "0D as confidence", "0D as support", "0D as lift")
    if not n:
        return empty
    known = stage(labelled.select("tokens", "verdict", "n"))
    where = [F.bit_xor(F.xxhash64("tokens", "verdict", F.lit(seed))).alias(f"x{seed}") for seed in (1, 2)]
    often = known.select("tokens", "verdict", F.explode("tokens").alias("token"), "n").groupBy("token")
    often = often.agg(F.sum("n").alias("n"), F.min("verdict").alias("low"), F.max("verdict").alias("verdict"), *where).where(F.col("n") >= least)
    alike = stage(often.groupBy("n", "x1", "x2").agg(F.min("token").alias("token"), F.collect_list("token").alias("same"), F.first("low").alias("low"), F.first("verdict").alias("verdict")))
    # A token under one verdict alone is as sure as a rule can be: no longer rule with it is kept, so it is not mined on.
    share = known.groupBy("verdict").agg((F.sum("n") / n).alias("share"))  # a row per verdict
    sure = alike.where("low = verdict").join(share, "verdict").where("share < 1")
    sure = sure.select(F.array("token").alias("antecedent"), "verdict", F.lit(1.0).alias("confidence"), (F.col("n") / n).alias("support"), (1 / F.col("share")).alias("lift"))
    # A support count on (token set, verdict) classes: each class is one transaction, repeated as often as it occurs.
    rows = stage(known.withColumn("class", F.monotonically_increasing_id()))
    kept = rows.select("class", F.explode("tokens").alias("token")).join(alike.where("low <> verdict").select("token"), "token", "left_semi").groupBy("class").agg(F.array_sort(F.collect_list("token")).alias("tokens"))
    items = rows.select("class", "verdict", "n").join(kept, "class", "left").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("n").cast("int"))))
    items = items.select(F.concat(F.coalesce("tokens", F.array().cast("array<string>")), F.array(F.concat(F.lit("="), "verdict"))).alias("items"))
    model = FPGrowth(itemsCol="items", minSupport=min(1.0, least / n), minConfidence=confidence).fit(items)
    found = model.associationRules.where("consequent[0] like '=%' and not exists(antecedent, x -> x like '=%')")
    found = stage(found.where("lift > 1").select(F.array_sort("antecedent").alias("antecedent"), F.expr("substr(consequent[0], 2)").alias("verdict"), "confidence", "support", "lift"))
    # A rule meets the shorter ones that start with one of its tokens.
    a = found.withColumn("token", F.explode("antecedent")).alias("a")
    b = found.withColumn("token", F.col("antecedent")[0]).alias("b")
    weaker = a.join(b, F.expr("a.verdict = b.verdict and a.token = b.token and size(b.antecedent) < size(a.antecedent) and size(array_except(b.antecedent, a.antecedent)) = 0 and b.confidence >= a.confidence"), "left_semi")
    telling = found.join(weaker.select("antecedent", "verdict").distinct(), ["antecedent", "verdict"], "left_anti").unionByName(sure)
    return _each_of_same(stage(telling.withColumn("rule", F.monotonically_increasing_id())), alike.select("token", "same"))


def _each_of_same(rules: DataFrame, alike: DataFrame) -> DataFrame:
    """``rules`` with each antecedent in all its forms: one token of ``same`` for each token mined."""
    sets = rules.select("rule", F.explode("antecedent").alias("token")).join(alike, "token").groupBy("rule").agg(F.collect_list("same").alias("sets"))
    forms = F.expr("aggregate(sets, array(cast(array() as array<string>)), (acc, s) -> flatten(transform(acc, a -> transform(s, t -> concat(a, array(t))))))")
    made = sets.select("rule", F.explode(forms).alias("form"))
    return rules.join(made, "rule").select(F.array_sort("form").alias("antecedent"), "verdict", "confidence", "support", "lift")


def judge(pages: DataFrame, *, page_id: str = "page_id", url: str = "url", rules: Sequence[tuple[str, str, str]] = RULES, support: float = 0.002, confidence: float = 0.8) -> DataFrame:
    """(page_id, host, path, rule, verdict, confidence) for every row of ``pages``.

    A null URL, or one without ``://``, has empty host and path and is allowed.  ``confidence`` is 1 under an explicit
    rule, the mined rule's where one matches and null otherwise.  Repeated rows get equal verdicts; an empty table gives none.
    URLs are judged once per distinct token set, so that a hot host costs few rows.
    """
    base = pages.select(F.col(page_id).alias("page_id"), F.col(url).alias("url")).withColumns({"host": host_of(), "path": path_of()})
    base = base.withColumn("fit", explicit(F.col("host"), F.col("path"), rules)).withColumn("tokens", tokens())
    base = stage(base.select("page_id", "host", "path", "fit", "tokens", F.xxhash64("tokens").alias("set")))
    labelled = base.where("fit is not null").groupBy("tokens", "fit.verdict").agg(F.count(F.lit(1)).alias("n"))
    mined = stage(mine(labelled, support=support, confidence=confidence))
    sets = base.where("fit is null").groupBy("set", "tokens").agg(F.count(F.lit(1)).alias("n"))
    seen = sets.select(F.explode("tokens").alias("token"), "n").groupBy("token").agg(F.sum("n").alias("n"))
    posted = mined.withColumn("number", F.monotonically_increasing_id()).withColumn("token", F.explode("antecedent")).join(seen, "token")
    rarest = posted.groupBy("number").agg(F.min_by("token", F.struct("n", "token")).alias("token"), F.first("antecedent").alias("antecedent"), F.first("verdict").alias("mined"), F.first("confidence").alias("confidence"), F.first("support").alias("support"))
    hits = sets.select("set", "tokens", F.explode("tokens").alias("token")).join(rarest, "token").where(F.size(F.array_except("antecedent", "tokens")) == 0)
    rank = F.struct("confidence", F.size("antecedent").alias("size"), "support", F.expr("mined = 'block'").alias("strict"), "mined")
    best = hits.groupBy("set").agg(F.max(rank).alias("best")).select("set", "best.mined", "best.confidence")
    out = base.join(best, "set", "left")
    verdict = F.when(F.col("fit").isNotNull(), F.col("fit.verdict")).otherwise(F.coalesce("mined", F.lit("allow")))
    sure = F.when(F.col("fit").isNotNull(), F.lit(1.0)).otherwise(F.col("confidence"))
    return out.select("page_id", "host", "path", F.col("fit.rule").alias("rule"), verdict.alias("verdict"), sure.alias("confidence"))
