"""Long texts in pieces, hot minimisers, repeated rows and nulls against brute force."""

import hashlib
import random

import pytest

from sigmatch.llm import substring


def compare(spark, rows, **settings):
    df = spark.createDataFrame(rows, "doc_id long, text string, minimiser string")
    got = sorted((r.doc_id or -1, r.n_words, r.n_removed, hashlib.sha256(r.kept_text.encode()).hexdigest()) for r in substring.remove_repeats(df, **settings).collect())
    want = sorted((d or -1, *rest) for d, *rest in substring.brute_force([r[:2] for r in rows]))
    assert got == want


def test_pieces_hold_each_window_once(monkeypatch):
    monkeypatch.setattr(substring, "GROUP", 200)
    rng = random.Random(1)
    words = [b"w%d" % rng.randrange(10**6) for _ in range(700)]
    seen = []
    for first, part in substring.pieces(b" ".join(words), 35):
        got = part.split(b" ")
        assert got == words[first : first + len(got)]
        seen += range(first, first + len(got) - 34)
    assert seen == list(range(700 - 34))


@pytest.mark.parametrize("hot", [0, 4096])
def test_shapes(spark, hot):
    rng = random.Random(2)
    word = lambda: f"w{rng.randrange(3000)}"
    shared = [word() for _ in range(60)]
    long = [word() for _ in range(90_000)]
    rows = [(i, " ".join([word() for _ in range(20)] + shared[: 30 + i] + [word() for _ in range(20)]), "x") for i in range(30)]
    rows += [(100, " ".join(long), None), (101, "start " + " ".join(long[40_000:40_100]) + " end", "y"), (102, " ".join(long[-36:]), "y")]
    rows += [(200, None, "n"), (201, "", "n"), (202, " \t\n", "n"), (203, "é ñ 漢字 " * 30, "n"), (204, "same " * 40, "n"), (204, "same " * 40, "n"), (None, "same " * 40, "n")]
    compare(spark, rows, hot=hot)
