"""Quotation linking against brute force on quoted conversations, and its edge cases."""

import random
import re

from sigmatch.llm import quoting

MESSAGE = "conv_id long, turn long, role string, text string"


def norm(text):
    return re.sub(r"[^a-z0-9]+", " ", text.lower()).strip()


def brute(rows):
    """Quotes here are runs of whole lines of earlier messages, at one level and apart from other quotes."""
    out = {}
    for conv in {r[0] for r in rows}:
        said = {}
        for _, turn, _, text in sorted((r for r in rows if r[0] == conv), key=lambda r: r[1]):
            own, quotes, run = [], [], []
            for line in [*text.split("\n"), ""]:
                if line.startswith(">"):
                    run.append(line.lstrip("> "))
                else:
                    if run:
                        quotes.append([norm(x) for x in run])
                    run = []
                    own.append(line)
            found = []
            for q in quotes:
                held = [t for t, lines in said.items() if t < turn and any(lines[i : i + len(q)] == q for i in range(len(lines)))]
                if held:
                    found.append(max(held))
            before = [t for t in said if t < turn]
            out[conv, turn] = (len(quotes), len(found), max(found) if found else max(before) if before else None)
            said[turn] = [norm(x) for x in own if norm(x)]
    return out


def test_links_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(quoting, "BLOCK", 7)
    rng = random.Random(3)
    rows = []
    for conv in range(12):
        lines = {}
        for turn in range(rng.choice([3, 8, 20])):
            text = [f"word{rng.randrange(6)} of line{rng.randrange(8)}" for _ in range(rng.randint(1, 4))]
            if turn and rng.random() < 0.7:
                of = lines[rng.randrange(turn)]
                a = rng.randrange(len(of))
                text = [f"> {x.upper()}" for x in of[a : a + rng.randint(1, 3)]] + text
            lines[turn] = [x for x in text if not x.startswith(">")]
            rows.append((conv, 10 * turn, "user", "\n".join(text)))
    got = {(r.conv_id, r.turn): (r.n_quotes, r.n_linked, r.reply_to) for r in quoting.link(spark.createDataFrame(rows, MESSAGE)).collect()}
    want = brute(rows)
    assert got == want and sum(v[1] for v in want.values()) > 50


def test_edges(spark):
    rows = [(1, 0, "user", ">" * 50_000 + " deep"), (1, 1, "user", "a\n> b\n" * 20_000), (2, 5, "user", "x"), (2, 5, "user", "x"), (2, 6, "user", "> x\nYes"), (None, 0, "user", "lost words"), (None, 1, None, "> lost words"), (3, None, "user", "t"), (3, 4, "user", None)]
    got = quoting.link(spark.createDataFrame(rows, MESSAGE)).collect()
    assert len(got) == len(rows)
    by = {(r.conv_id, r.turn): r for r in got}
    assert by[1, 0].max_level == 50_000 and by[1, 1].n_quotes == 20_000
    assert [(r.reply_to, r.place) for r in sorted((r for r in got if r.conv_id == 2), key=lambda r: r.place)] == [(None, 0), (None, 1), (5, 2)]
    assert by[None, 1].reply_to == 0 and by[None, 1].n_linked == 1
    assert by[3, None].reply_to is None and by[3, 4].reply_to is None and by[3, 4].content == ""
    assert quoting.link(spark.createDataFrame([], MESSAGE)).count() == 0
