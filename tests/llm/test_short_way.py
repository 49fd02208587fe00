"""Plain tokens go a short way to their values, which are those of the long way."""

from sigmatch.llm import decontaminate
from sigmatch.llm.decontaminate import EDGE, ENDS, Canon


def test_short_way_equals_the_long_way():
    words = ["plain", "Name", "LOUD", "mIxed", "a", "B", "seven", "Seven", "km", "KM", "Percent", "w", "", "3rd", "12.5", "x1", "don't", "é", "Łódź", "ſ", "straße", "can't.", "-", "_", "a-b"]
    marks = ["", *EDGE, *ENDS, ".)", '."', "..", "?!", ",", ";'", "”.", ".”"]
    tokens = {f"{a}{w}{b}" for w in words for a in ("", '"', "(", "“", "$", ".") for b in marks} - {""}
    cache = Canon()
    assert all(cache[t.encode()] == Canon.of(t) for t in tokens)
    assert cache[b"bad\xff."] == Canon.of("bad�.")


def test_plain_words_go_the_short_way(monkeypatch):
    monkeypatch.setattr(Canon, "of", None)
    assert all(len(Canon()[w]) == 17 for w in (b"plain", b"Name,", b"(seven).", b"km;")) and decontaminate.KNOWN[b"km"] == decontaminate.UNIT
