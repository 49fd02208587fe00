"""Quality classifier by co-training of two views.

One classifier sees statistics of the text's content, the other metadata of the page (length, line layout, language,
source).  Both start from the labelled rows; over ``rounds`` each scores every row without a label and hands rows that it
is sure of to the other as pseudo-labels.  Their scores are calibrated on labelled rows kept apart and combined into one
probability for every document.  ``most_labelled`` and ``per_round`` are the documented bounds of the fit.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Digests, free, stage
from .textstats import PAGE_VIEW, TEXT_VIEW, logistic, logit, matrix, measure

N_TEXT = len(TEXT_VIEW)
SLOTS = 32  # hash slots of language and source in the page view


def _bend(x: np.ndarray) -> np.ndarray:
    """Shares on a linear and a saturating scale, so that a linear model can draw thresholds."""
    x = np.nan_to_num(x, posinf=0, neginf=0)
    return np.column_stack([np.minimum(x, 12.0), np.minimum(np.maximum(x, 0) * 20, 1.0), np.log1p(np.maximum(x, 0) * 50)])


def views(stats: np.ndarray, slot: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    one_hot = np.zeros((len(stats), SLOTS))
    one_hot[np.arange(len(stats)), slot % SLOTS] = 1.0
    return _bend(stats[:, :N_TEXT]), np.column_stack([_bend(stats[:, N_TEXT : N_TEXT + len(PAGE_VIEW)]), one_hot])


class CoTrained:
    """Two calibrated views; ``prior`` is answered where nothing could be learned."""

    def __init__(self, text: tuple, page: tuple, join: np.ndarray | None, prior: float) -> None:
        self.text, self.page, self.join, self.prior = text, page, join, prior

    @staticmethod
    def _raw(model: tuple, x: np.ndarray) -> np.ndarray:
        mean, scale, beta = model
        return logit((x - mean) / scale, beta)

    def probability(self, stats: np.ndarray, slot: np.ndarray) -> np.ndarray:
        if self.join is None:
            return np.full(len(stats), self.prior)
        t, p = views(stats, slot)
        both = np.column_stack([self._raw(self.text, t), self._raw(self.page, p)])
        return 1 / (1 + np.exp(-logit(both, self.join)))


def _fit(x: np.ndarray, y: np.ndarray, weight: np.ndarray) -> tuple:
    mean, scale = x.mean(axis=0), x.std(axis=0)
    scale[scale < 1e-9] = 1.0
    return mean, scale, logistic((x - mean) / scale, y, weight)


#: (stats, slot, view that is sure, label) of rows of the pool that one view is sure of.
Sure = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]


def co_train(stats: np.ndarray, slot: np.ndarray, y: np.ndarray, ask: Callable[[list[tuple]], Sure], *, rounds: int = 3) -> CoTrained:
    """``ask`` gives the pool's rows that either view is sure of, each row at most once over all rounds.  Every fourth labelled row is kept
    for calibration."""
    prior = float(y.mean()) if len(y) else 1.0
    if len(np.unique(y)) < 2 or len(y) < 20:
        return CoTrained((), (), None, prior)
    held = np.arange(len(y)) % 4 == 0
    if len(np.unique(y[held])) < 2 or len(np.unique(y[~held])) < 2:
        held = np.ones(len(y), bool)
        base = held
    else:
        base = ~held
    labelled = views(stats, slot)
    xs, ys, ws = ([[v[base]] for v in labelled], [[y[base]], [y[base]]], [[np.ones(base.sum())], [np.ones(base.sum())]])
    for turn in range(rounds + 1):
        models = [_fit(np.concatenate(xs[v]), np.concatenate(ys[v]), np.concatenate(ws[v])) for v in (0, 1)]
        if turn == rounds:
            break
        got, got_slot, sure, label = ask(models)
        if not len(got):
            break
        taught = views(got, got_slot)
        for v in (0, 1):  # what one view is sure of, the other learns
            new = sure != v
            xs[v].append(taught[v][new])
            ys[v].append(label[new])
            ws[v].append(np.full(int(new.sum()), 0.3))
    raw = np.column_stack([CoTrained._raw(models[v], labelled[v][held]) for v in (0, 1)])
    return CoTrained(models[0], models[1], logistic(raw, y[held], ridge=0.1), prior)


def _text(c: str, docs: DataFrame) -> F.Column:
    return F.coalesce(F.col(c).cast("string"), F.lit("~")) if c in docs.columns else F.lit("~")


def _slot(docs: DataFrame) -> F.Column:
    return F.pmod(F.xxhash64(_text("lang", docs), _text("source", docs)), F.lit(SLOTS)).cast("int")


def measured(docs: DataFrame) -> DataFrame:
    """(doc_id, slot, at, view) of every row, staged: ``view`` measures its text, ``at`` is a hash that orders rows at random."""
    read = docs.select("doc_id", _slot(docs).alias("slot"), F.col("text").cast("string").alias("text"))
    kind = read.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Digests()
        for batch in batches:
            view = pa.array([measure(t.as_py(), cache)[1] for t in batch.column(2)], pa.list_(pa.float32()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), view], names=["doc_id", "slot", "view"])

    made = read.mapInArrow(run, f"doc_id {kind}, slot int, view array<float>")
    return stage(made.withColumn("at", F.xxhash64("doc_id", "view")))


def fit(docs: DataFrame, labels: DataFrame, *, stats: DataFrame | None = None, most_labelled: int = 20000, per_round: int = 2000, rounds: int = 3, sure: float = 0.95) -> CoTrained:
    """The model of ``docs`` (doc_id, text, lang, source) and ``labels`` (doc_id, quality).

    The fit takes ``most_labelled`` labelled rows at most, by hash.  In each round both views score every row without a
    label; of the rows that a view is sure of, ``per_round`` at most are taken by hash (good and bad in the proportion of
    the labels), so that a fit is bounded while every row may be chosen.  Labels may repeat, conflict (then bad) or be null
    (ignored).  Without two classes of labels the model answers the labelled share of good rows, 1 without labels, so that
    nothing is dropped unlearned.
    """
    stats = measured(docs) if stats is None else stats
    known = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    picked = stats.join(known, "doc_id").orderBy(F.xxhash64("doc_id", F.lit(9)), "doc_id", "at").limit(most_labelled)
    got = picked.select("doc_id", "at", "slot", "view", F.col("quality").cast("double").alias("quality")).toArrow().sort_by([("doc_id", "ascending"), ("at", "ascending")])
    x = matrix(got["view"]) if got.num_rows else np.zeros((0, N_TEXT + len(PAGE_VIEW)))
    y = (got["quality"].to_numpy() > 0).astype(float)
    prior = float(y.mean()) if len(y) else 1.0
    pool = stats.join(known, "doc_id", "left_anti")
    most = {1: int(per_round * prior), 0: int(per_round * (1 - prior))}
    taken = np.zeros(0, np.int64)  # per_round rows a view and round at most

    def ask(models: list[tuple]) -> Sure:
        nonlocal taken
        seen = taken

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if not batch.num_rows:
                    continue
                some = views(matrix(batch.column(2)), batch.column(0).to_numpy())
                p = np.stack([1 / (1 + np.exp(-CoTrained._raw(models[v], some[v]))) for v in (0, 1)])
                sides = np.abs(p - 0.5)
                by = sides.argmax(axis=0)  # the surer view teaches
                best = p[by, np.arange(len(by))]
                use = ((best >= sure) | (best <= 1 - sure)) & ~np.isin(batch.column(1).to_numpy(), seen)
                out = batch.filter(pa.array(use))
                yield pa.RecordBatch.from_arrays([*out.columns, pa.array(by[use].astype(np.int32)), pa.array((best[use] > 0.5).astype(np.int32))], names=["slot", "at", "view", "by", "label"])

        rows = pool.select("slot", "at", "view").mapInArrow(run, "slot int, at bigint, view array<float>, by int, label int")
        nth = F.row_number().over(Window.partitionBy("by", "label").orderBy(F.xxhash64("at"), "at"))
        limit = F.when(F.col("label") == 1, most[1]).otherwise(most[0])
        rows = rows.withColumn("nth", nth).where(F.col("nth") <= max(most.values())).where(F.col("nth") <= limit)
        found = rows.select("slot", "at", "view", "by", "label").toArrow().sort_by([("by", "ascending"), ("at", "ascending")])
        taken = np.concatenate([taken, found["at"].to_numpy()])
        made = matrix(found["view"]) if found.num_rows else x[:0]
        return made, found["slot"].to_numpy(), found["by"].to_numpy(), found["label"].to_numpy().astype(float)

    return co_train(x, got["slot"].to_numpy(), y, ask, rounds=rounds)


def score_documents(docs: DataFrame, labels: DataFrame, *, least: float = 0.5, **settings) -> DataFrame:
    """(doc_id, score, kept): the probability of good quality for every row, kept at ``least`` or more.  Null and empty texts
    are scored like others; lang and source may be null or missing; repeated rows score alike; an empty table gives none."""
    stats = measured(docs.withColumn("doc_id", F.col("doc_id").cast("bigint")))
    model = fit(docs, labels, stats=stats, **settings)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = model.probability(matrix(batch.column(2)), batch.column(1).to_numpy()) if batch.num_rows else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p), pa.array(p >= least)], names=["doc_id", "score", "kept"])

    return stats.select("doc_id", "slot", "view").mapInArrow(run, "doc_id bigint, score double, kept boolean")


def keep_good(docs: DataFrame, labels: DataFrame, *, least: float = 0.5, **settings) -> DataFrame:
    """The rows of ``docs`` that the classifier keeps, unchanged; texts are measured once more, not shuffled.  Columns may
    have any name."""
    model, at = fit(docs, labels, **settings), docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Digests()
        for batch in batches:
            view = np.array([measure(t.as_py(), cache)[1] for t in batch.column(at)], np.float32).astype(np.float64)
            p = model.probability(view, batch.column(batch.num_columns - 1).to_numpy()) if batch.num_rows else np.zeros(0)
            kept = batch.filter(pa.array(p >= least))
            yield pa.RecordBatch.from_arrays(kept.columns[:-1], names=kept.schema.names[:-1])

    return docs.select("*", _slot(docs).alias(free("slot", docs.columns))).mapInArrow(run, docs.schema)
