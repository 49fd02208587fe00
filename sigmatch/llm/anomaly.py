"""Quality rules by isolation forest on rule statistics.

A tree splits a random subsample of ``sample`` rows at random values of random statistics; rows that end up alone after few
splits are anomalous.  The forest is fitted on ``trees * sample`` rows chosen by hash (a bounded sample, the two
parameters), scores every row, and the threshold is calibrated on all labelled rows: it parts those labelled good from those
labelled bad best while it keeps ``least_rate`` of the good; without bad labels it is the lowest that keeps ``keep_rate``.
Of the statistics, the forest splits only those that labelled bad rows of its sample show in excess.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage
from .textstats import BASE, PAGE_VIEW, TEXT_VIEW, matrix, with_stats


def _harmonic(n: float) -> float:
    """Mean path length of an unsuccessful search among ``n`` rows."""
    return 0.0 if n < 2 else 1.0 if n < 3 else 2 * (np.log(n - 1) + 0.5772156649015329) - 2 * (n - 1) / n


def grow(x: np.ndarray, rng: np.random.Generator, limit: int) -> tuple[np.ndarray, ...]:
    """One tree as arrays (feature, cut, left, right, length); a leaf has feature -1."""
    feature, cut, left, right, length = [], [], [], [], []

    def node(rows: np.ndarray, depth: int) -> int:
        at = len(feature)
        for column, value in ((feature, -1), (cut, 0.0), (left, -1), (right, -1), (length, depth + _harmonic(len(rows)))):
            column.append(value)
        low, high = rows.min(axis=0), rows.max(axis=0)
        open_ = np.flatnonzero(high > low)
        if depth < limit and len(rows) > 1 and len(open_):
            f = int(rng.choice(open_))
            c = rng.uniform(low[f], high[f])
            side = rows[:, f] < c
            if side.any() and not side.all():
                feature[at], cut[at] = f, c
                left[at] = node(rows[side], depth + 1)
                right[at] = node(rows[~side], depth + 1)
        return at

    node(x, 0)
    return tuple(np.array(c) for c in (feature, cut, left, right, length))


class Forest:
    def __init__(self, x: np.ndarray, trees: int = 100, sample: int = 256, seed: int = 3) -> None:
        rng = np.random.default_rng(seed)
        self.limit = int(np.ceil(np.log2(max(sample, 2)))) + 2
        self.norm = _harmonic(min(sample, len(x))) or 1.0
        self.trees = [grow(x[rng.choice(len(x), min(sample, len(x)), replace=False)], rng, self.limit) for _ in range(trees)] if len(x) else []

    def score(self, x: np.ndarray) -> np.ndarray:
        """2 ** (-mean path / expected path): near 1 anomalous, about 0.5 or less ordinary."""
        if not self.trees:
            return np.full(len(x), 0.5)
        total = np.zeros(len(x))
        row = np.arange(len(x))
        for feature, cut, left, right, length in self.trees:
            at = np.zeros(len(x), np.int64)
            for _ in range(self.limit):
                f = feature[at]
                inner = f >= 0
                if not inner.any():
                    break
                go = np.where(x[row, np.maximum(f, 0)] < cut[at], left[at], right[at])
                at = np.where(inner, go, at)
            total += length[at]
        return 2.0 ** (-total / len(self.trees) / self.norm)


def rule_vector(view: np.ndarray) -> np.ndarray:
    """Statistics on a scale where ordinary rows are close together: sizes are left out, they make rows rare, not bad."""
    names = [*TEXT_VIEW, *PAGE_VIEW]
    use = ["symbols", "marked_words", "upper", "loud", "repeats", "repeats_top", "pipes", "long_words", "top_word", "dup_lines"]
    x = np.nan_to_num(view[:, [names.index(c) for c in use]], posinf=0, neginf=0)
    return np.minimum(x, 3.0)


def telling(x: np.ndarray, quality: np.ndarray, least: float = 0.02, enough: int = 20) -> np.ndarray:
    """Columns of ``x`` in which more than ``least`` of the bad rows lie above 99 % of the good ones; all columns if there are
    not ``enough`` labels of both kinds or no column is left.  ``quality`` is NaN for unlabelled rows."""
    good, bad = x[quality > 0], x[quality == 0]
    every = np.arange(x.shape[1])
    if min(len(good), len(bad)) < enough:
        return every
    found = np.flatnonzero((bad > np.quantile(good, 0.99, axis=0)).mean(axis=0) > least)
    return found if len(found) else every


def score_documents(docs: DataFrame, labels: DataFrame, *, trees: int = 100, sample: int = 256, keep_rate: float = 0.995, least_rate: float = 0.97, least_words: int = 50, most_repeat_percent: int = 50, default_threshold: float = 0.6, bins: int = 2000) -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, anomaly, threshold, kept).

    ``base_failed``: fewer than ``least_words`` words or more than ``most_repeat_percent`` % of them in repeated windows.
    ``kept``: not failed and ``anomaly`` not above the threshold.  Labels (doc_id, quality) may repeat or be null; an id
    with any 0 counts as bad.  Without labelled good rows the threshold is ``default_threshold``.  Null and empty texts
    have no words and fail; an empty table gives none; ties and repeated rows get equal scores.
    """
    stats = stage(with_stats(docs))
    known = labels.where("quality is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    failed = (F.col("n_words") < least_words) | (100 * F.col("n_repeat_words") > most_repeat_percent * F.col("n_words"))
    picked = stats.where(f"n_words >= {least_words}").orderBy(F.xxhash64("doc_id", F.lit(11)), "n_words", "word_chars").limit(trees * sample)
    picked = picked.join(known, "doc_id", "left").select("doc_id", "n_words", "word_chars", "view", F.when(~failed, F.col("quality").cast("double")).alias("quality"))
    fit = picked.toArrow().sort_by([(c, "ascending") for c in ("doc_id", "n_words", "word_chars")])
    x = rule_vector(matrix(fit["view"])) if fit.num_rows else np.zeros((0, 1))
    columns = telling(x, fit["quality"].to_numpy().astype(float))
    forest = Forest(x[:, columns], trees, sample)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            got = forest.score(rule_vector(matrix(batch.column(len(BASE) + 1)))[:, columns])
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(BASE) + 1)), pa.array(got)], names=["doc_id", *BASE, "anomaly"])

    scored = stage(stats.mapInArrow(run, "doc_id bigint, " + ", ".join(f"{c} bigint" for c in BASE) + ", anomaly double"))
    scored = scored.withColumn("base_failed", failed)
    counts = scored.where("not base_failed").join(known, "doc_id").groupBy(F.ceil(F.col("anomaly") * bins).alias("bin")).agg(F.sum(F.expr("cast(quality > 0 as int)")).alias("good"), F.sum(F.expr("cast(quality <= 0 as int)")).alias("bad")).collect()  # at most bins + 1 rows
    good, bad = ({r["bin"]: r[c] for r in counts} for c in ("good", "bad"))
    threshold = calibrate(good, keep_rate, bins, default_threshold, bad, least_rate)
    return scored.withColumn("threshold", F.lit(threshold)).withColumn("kept", ~F.col("base_failed") & (F.col("anomaly") <= F.col("threshold")))


def calibrate(good: dict[int, int], keep_rate: float, bins: int, default: float, bad: dict[int, int] | None = None, least_rate: float = 0.97) -> float:
    """A threshold from counts by bin: of those that keep ``least_rate`` of the good, the one at which the shares of good and
    bad rows kept differ most, the highest of equals; without bad rows the lowest that keeps ``keep_rate`` of the good."""
    total, wrong = sum(good.values()), sum((bad or {}).values())
    if not total:
        return default
    run, passed, best = 0, 0, (-2.0, 0)
    for b in sorted({*good, *(bad or {})}):
        run += good.get(b, 0)
        passed += (bad or {}).get(b, 0)
        if not wrong and run >= keep_rate * total:
            return b / bins
        if run >= least_rate * total:
            best = max(best, (run / total - passed / max(wrong, 1), b))
    return best[1] / bins
