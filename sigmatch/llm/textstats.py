"""Statistics of whole texts that the quality operators share."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Digests, runs_of, utf8

SPACES = np.frombuffer(b" \t\n\x0b\x0c\r", np.uint8)
SYMBOLS = np.frombuffer(b"#*$%&|<>", np.uint8)

BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
TEXT_VIEW = ("log_words", "word_length", "long_words", "symbols", "marked_words", "upper", "digits", "loud", "stops", "distinct", "top_word", "repeats", "repeats_top", "pipes", "other_marks")
PAGE_VIEW = ("log_chars", "log_lines", "line_length", "dup_lines", "short_lines", "open_lines", "blank_lines", "url_marks", "at_signs")


def repeated(hashes: np.ndarray, width: int) -> int:
    """Words that lie in a window of ``width`` words found twice or more, the first occurrence included."""
    runs = runs_of(hashes, width)
    if len(runs) < 2:
        return 0
    order = np.argsort(runs, kind="stable")
    same = runs[order][1:] == runs[order][:-1]
    if not same.any():
        return 0
    hit = np.zeros(len(runs), bool)
    hit[order[1:][same]] = True
    hit[order[:-1][same]] = True
    edge = np.zeros(len(hashes) + 1, np.int64)
    edge[np.flatnonzero(hit)] += 1
    edge[np.flatnonzero(hit) + width] -= 1
    return int((np.cumsum(edge[:-1]) > 0).sum())


def measure(text: str | None, cache: Digests) -> tuple[list[int], list[float]]:
    """(BASE, TEXT_VIEW + PAGE_VIEW) of one text; null counts as ''."""
    data = utf8(text)
    n_chars = 0 if text is None else len(text)
    seen = np.bincount(np.frombuffer(data, np.uint8), minlength=256)
    words = data.split()
    n, w = len(words), max(len(words), 1)
    hashes = np.frombuffer(b"".join(map(cache.__getitem__, words)), np.uint64)
    count = np.unique(hashes, return_counts=True)[1] if n else np.zeros(1, np.int64)
    repeats = repeated(hashes, 3)
    lines = data.split(b"\n")
    worded = [x for x in lines if x.strip(b" \t\x0b\x0c\r")]
    dup, real = len(worded) - len(set(worded)), max(len(worded), 1)
    blanks, symbols = int(seen[SPACES].sum()), int(seen[SYMBOLS].sum())
    base = [n, n_chars - blanks, symbols, dup, repeats]
    upper, lower = int(seen[65:91].sum()), int(seen[97:123].sum())
    letters = max(upper + lower, 1)
    marks = int(seen[33:48].sum() + seen[58:65].sum() + seen[91:97].sum() + seen[123:127].sum())
    lengths = np.fromiter(map(len, words), np.int64, n) if n else np.zeros(1, np.int64)
    tails = [x.rstrip(b" \t\r")[-1:] for x in worded]
    view = [
        np.log1p(n), (n_chars - blanks) / w, float((lengths > 24).sum()) / w, symbols / w, sum(1 for x in words if x[-1:] in b"#*$%&|<>") / w, upper / letters,
        int(seen[48:58].sum()) / max(n_chars, 1), int(seen[33]) / w, int(seen[46] + seen[63]) / w, len(count) / w if n else 1.0, int(count.max()) / w, repeats / w, float(repeats > 0.3 * n),
        int(seen[124]) / w, (marks - symbols) / w,
        np.log1p(n_chars), np.log1p(len(lines)), min(n_chars / len(lines), 5000.0) / 100, dup / real, sum(1 for x in worded if len(x) < 30) / real,
        sum(1 for x in tails if x not in (b".", b"!", b"?", b":")) / real, (len(lines) - len(worded)) / len(lines), data.count(b"://") / w, int(seen[64]) / w,
    ]
    return base, view


def with_stats(docs: DataFrame, *, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, view array<float>) for every row."""
    names = ["doc_id", *BASE, "view"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = Digests()
        for batch in batches:
            got = [measure(t.as_py(), cache) for t in batch.column(1)]
            base = np.array([b for b, _ in got], np.int64).reshape(-1, len(BASE))
            view = pa.array([v for _, v in got], pa.list_(pa.float32()))
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(base[:, i]) for i in range(len(BASE))), view], names=names)

    schema = "doc_id bigint, " + ", ".join(f"{c} bigint" for c in BASE) + ", view array<float>"
    return docs.select(F.col(doc_id).cast("bigint"), F.col(text).cast("string")).mapInArrow(run, schema)


def matrix(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    """A column of equally long lists as a matrix."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(n, -1) if n else np.zeros((0, 0))


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray | None = None, ridge: float = 1.0, steps: int = 30) -> np.ndarray:
    """Coefficients (constant last) of ridge logistic regression, by Newton's method."""
    a = np.column_stack([x, np.ones(len(x))])
    c = np.ones(len(x)) if weight is None else weight
    beta, penalty = np.zeros(a.shape[1]), np.full(a.shape[1], ridge)
    penalty[-1] = 1e-3
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a @ beta, -30, 30)))
        g = a.T @ (c * (p - y)) + penalty * beta
        h = (a * (c * np.maximum(p * (1 - p), 1e-6))[:, None]).T @ a + np.diag(penalty)
        move = np.linalg.solve(h, g)
        beta -= np.clip(move, -4, 4)
        if np.abs(move).max() < 1e-5:
            break
    return beta


def logit(x: np.ndarray, beta: np.ndarray) -> np.ndarray:
    return np.clip(x @ beta[:-1] + beta[-1], -30, 30)
