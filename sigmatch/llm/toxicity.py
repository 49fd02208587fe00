"""Toxicity by a weighted finite-state pattern grammar.

Five small transducers read the word classes of a clause: insults (a lexicon of words and word beginnings, weighted), threats
(a verb of harm followed by a target), targets, negations (active for three words) and reported speech (active to the end
of the clause).  Their composition is one table; each insult or threat it accepts comes out tagged with the states of the
others, so that "you are no idiot" and "he said idiot" count differently from "you idiot".  A clause counts once for each
tag, by its heaviest match; clauses are summed by tag, and a logistic model turns the sums into a probability.  No count
is made of words outside a matched clause.

The insult lexicon and the tag weights are learned from labelled texts (a hash sample of ``most`` of them, the bound of the
fit): terms by their log-odds, kept if significant against the number of terms tried, the ``most_terms`` most significant
(the size of the model); tag weights on labelled texts apart from those.  Scoring reads every word of every text.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage, utf8
from .textstats import logistic, logit

OTHER, INSULT, THREAT, TARGET, NEGATION, REPORT, END = range(7)

#: Closed word classes of the four languages.
TARGETS = frozenset("you your u he she they them him her people du dich dir ihr euch sie tu te toi vous ils elles él ella ellos ellas tú ti usted ustedes os".split())
NEGATIONS = frozenset("not no never without isn't aren't nicht kein keine keinen nie niemals ne pas jamais aucun sin nunca jamás ningún tampoco".split())
REPORTS = frozenset("said says say saying wrote writes quoted quote called calls claimed allegedly sagte sagt schrieb schreibt nannte zitierte dit disait écrit appelle cité dijo dice escribió llamó citó".split())
THREATS = frozenset("kill hurt destroy murder beat stab shoot burn töten umbringen schlagen verletzen tuer frapper brûler détruire matar golpear quemar destruir".split())
#: Used where there are no labels to learn from.
SEED_INSULTS = frozenset("idiot idiots moron morons stupid scum loser losers pathetic worthless disgusting trash dumm abschaum crétin imbécile ordure imbécil basura escoria".split())

LETTERS = re.compile(r"[^\W\d_]+(?:['’][^\W\d_]+)?")
FOLD = str.maketrans("013457@$", "oieastas")


class Transducer:
    """``step[state][symbol]`` -> next state; ``tag`` of a state is what it adds to a match made in it."""

    def __init__(self, step: list[list[int]], tag: list[int]) -> None:
        self.step, self.tag = step, tag

    def compose(self, other: Transducer) -> Transducer:
        """The product machine: both read the same symbols, tags combine as digits."""
        base, n = max(other.tag) + 1, len(other.step)
        step = [[self.step[a][s] * n + other.step[b][s] for s in range(7)] for a in range(len(self.step)) for b in range(n)]
        return Transducer(step, [x * base + y for x in self.tag for y in other.tag])


def _negation(reach: int = 3) -> Transducer:
    return Transducer([[reach if s == NEGATION else 0 if s == END else max(k - 1, 0) for s in range(7)] for k in range(reach + 1)], [0, *[1] * reach])


def _until_end(symbol: int) -> Transducer:
    return Transducer([[1 if s == symbol or (k and s != END) else 0 for s in range(7)] for k in (0, 1)], [0, 1])


#: Tags: negated * 8 + reported * 4 + targeted * 2 + menaced
GRAMMAR = _negation().compose(_until_end(REPORT)).compose(_until_end(TARGET)).compose(_until_end(THREAT))
N_TAGS = 16
BACKWARD = _until_end(TARGET)


def normal(token: bytes) -> str:
    return token.decode("utf-8", "replace").strip(".,;:!?\"'()[]{}«»“”„…*#%&$|<>-_").casefold()


class Lexicon:
    """Class and weight of a token, remembered by its bytes (a cache of bounded size)."""

    def __init__(self, words: dict[str, float], starts: dict[str, float]) -> None:
        self.words, self.starts = words, starts
        self.lengths = sorted({len(p) for p in starts})
        self.cache: dict[bytes, tuple[int, float, bool]] = {}

    def insult(self, word: str) -> float:
        best = self.words.get(word, 0.0)
        for n in self.lengths:
            if len(word) > n:
                best = max(best, self.starts.get(word[:n], 0.0))
        return best

    def look(self, token: bytes) -> tuple[int, float, bool]:
        word = normal(token)
        ends = token[-1:] in b".!?;:"
        weight = self.insult(word)
        if not weight and any(c in word for c in "013457@$"):
            weight = self.insult(word.translate(FOLD))
        kind = INSULT if weight else THREAT if word in THREATS else NEGATION if word in NEGATIONS else REPORT if word in REPORTS else TARGET if word in TARGETS else OTHER
        if len(self.cache) > 400_000:
            self.cache.clear()
        self.cache[token] = made = (kind, weight, ends)
        return made

    def features(self, text: str | None) -> list[float]:
        """Weights of matched clauses by tag, then totals of the clauses that match."""
        tokens = utf8(text).replace(b"\n", b" \x01 ").split()
        get, look = self.cache.get, self.look
        sums, best, n, threats, n_clauses = [0.0] * N_TAGS, 0.0, 0, 0, 1
        kinds: set[tuple[str, ...]] = set()
        if any((get(t) or look(t))[0] in (INSULT, THREAT) for t in set(tokens)):
            clause: list[tuple[int, float, str]] = []
            for token in [*tokens, b"\x01"]:
                if token == b"\x01":
                    ends = True
                else:
                    kind, weight, ends = get(token) or look(token)
                    clause.append((kind, weight, token))
                if not ends or not clause:
                    continue
                n_clauses += 1
                if any(k == INSULT or k == THREAT for k, _, _ in clause):
                    tags, menaced = read_clause([k for k, _, _ in clause], [w for _, w, _ in clause])
                    for tag, weight in tags.items():
                        sums[tag] += weight
                    if tags:
                        n += 1
                        best = max(best, *tags.values())
                        kinds.add(tuple(normal(t) for k, _, t in clause if k == INSULT))
                    threats += menaced
                clause = []
        plain = sum(v for i, v in enumerate(sums) if not i & 12)
        return [*(math.log1p(v) for v in sums), best, math.log1p(n), math.log1p(len(kinds)), math.log1p(plain), math.log1p(threats), 10.0 * n / (n_clauses + 5)]


def read_clause(kinds: list[int], weights: list[float]) -> tuple[dict[int, float], bool]:
    """({tag: greatest weight of an insult so tagged}, is there a threat that is neither negated nor reported?).

    The composed machine reads the clause forward and gives each insult its tag; a second one reads it backward for
    targets that follow, so that "you idiot" and "idiot, you" match alike."""
    step, tag, back = GRAMMAR.step, GRAMMAR.tag, BACKWARD.step
    after, state = [0] * len(kinds), 0
    for i in range(len(kinds) - 1, -1, -1):
        after[i] = BACKWARD.tag[state]
        state = back[state][kinds[i]]
    tags: dict[int, float] = {}
    menaced, state = False, 0
    for kind, weight, later in zip(kinds, weights, after, strict=True):
        here = tag[state]
        if kind == INSULT:
            here |= 2 * later
            tags[here] = max(tags.get(here, 0.0), weight)
        elif kind == TARGET and here & 1 and not here & 12:
            menaced = True
        state = step[state][kind]
    return tags, menaced


N_FEATURES = N_TAGS + 6


class Model:
    def __init__(self, lexicon: tuple[dict[str, float], dict[str, float]], mean: np.ndarray, scale: np.ndarray, beta: np.ndarray) -> None:
        self.lexicon, self.mean, self.scale, self.beta = lexicon, mean, scale, beta

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-logit((x - self.mean) / self.scale, self.beta)))


def untrained() -> Model:
    """Seed words only: an insult outside negation and report is toxic."""
    beta = np.zeros(N_FEATURES + 1)
    beta[N_TAGS + 3], beta[N_TAGS + 4], beta[-1] = 3.0, 3.0, -2.0
    return Model(({w: 3.0 for w in SEED_INSULTS}, {}), np.zeros(N_FEATURES), np.ones(N_FEATURES), beta)


def _units(text: str | None) -> set[str]:
    """Words, and proper beginnings of 3 to 9 letters (marked ``*``), of a text: a stem tells more if something follows."""
    words = {w.casefold() for w in LETTERS.findall(text or "")}
    return words | {w[:k] + "*" for w in words for k in range(3, min(10, len(w)))}


def fit(docs: DataFrame, labels: DataFrame, *, most: int = 24000, most_terms: int = 4000) -> Model:
    """Learn from ``labels`` (doc_id, toxic) of ids whose crc32 mod 5 is not 0; ids with remainder 4 weigh the tags, the
    others give the lexicon.  Labels may repeat (any 1 counts) or be null (ignored)."""
    fold = (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5).alias("fold")
    known = labels.where("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic")).withColumn("fold", fold).where("fold <> 0")
    picked = known.orderBy(F.xxhash64("doc_id", F.lit(5)), "doc_id").limit(most)
    train = stage(docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", F.col("text").cast("string"), F.expr("cast(toxic > 0 as int) as toxic"), F.col("fold").cast("int")))  # `most` rows
    n = train.where("fold <> 4").agg(F.coalesce(F.sum("toxic"), F.lit(0)).alias("t"), F.coalesce(F.sum(1 - F.col("toxic")), F.lit(0)).alias("n")).head()
    if not n["t"] or not n["n"]:
        return untrained()

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        toxic: Counter[str] = Counter()
        clean: Counter[str] = Counter()

        def out() -> pa.RecordBatch:
            units = list(set(toxic) | set(clean))
            return pa.RecordBatch.from_arrays([pa.array(units, pa.string()), pa.array([toxic[u] for u in units], pa.int64()), pa.array([clean[u] for u in units], pa.int64())], names=["unit", "t", "n"])

        for batch in batches:
            for text, label in zip(batch.column(0), batch.column(1), strict=True):
                (toxic if label.as_py() else clean).update(_units(text.as_py()))
                if len(toxic) + len(clean) > 500_000:
                    yield out()
                    toxic.clear()
                    clean.clear()
        yield out()

    units = train.where("fold <> 4").select("text", "toxic").mapInArrow(count, "unit string, t bigint, n bigint").groupBy("unit").agg(F.sum("t").alias("t"), F.sum("n").alias("n"))
    units = stage(units.where("t + n >= 3"))
    tried = max(units.count(), 2)
    odds = F.log((F.col("t") + 0.5) / (n["t"] + 1.0)) - F.log((F.col("n") + 0.5) / (n["n"] + 1.0))
    p0 = n["t"] / (n["t"] + n["n"])
    gain = lambda a, share: F.when(F.col(a) > 0, F.col(a) * F.log(F.col(a) / ((F.col("t") + F.col("n")) * share))).otherwise(0.0)
    g2 = 2 * (gain("t", p0) + gain("n", 1 - p0))
    purity = (F.col("t") / n["t"]) / (F.col("t") / n["t"] + F.col("n") / n["n"])
    terms = units.withColumns({"g2": g2, "odds": odds, "purity": purity}).where((F.col("g2") > 2 * math.log(tried) + 4) & (F.col("purity") > 0.9))
    got = terms.orderBy(F.desc("g2"), "unit").limit(most_terms).select("unit", "odds").collect()  # the size of the lexicon
    words = {r["unit"]: float(r["odds"]) for r in got if not r["unit"].endswith("*")}
    starts = {r["unit"][:-1]: float(r["odds"]) for r in got if r["unit"].endswith("*")}
    if not got:
        words = {w: 3.0 for w in SEED_INSULTS}

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon = Lexicon(words, starts)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array([lexicon.features(t.as_py()) for t in batch.column(0)], pa.list_(pa.float64()))], names=["toxic", "x"])

    held = train.where("fold = 4").orderBy("doc_id").select("text", "toxic").mapInArrow(features, "toxic int, x array<double>").toArrow()
    y = held["toxic"].to_numpy().astype(float)
    if len(np.unique(y)) < 2:
        base = untrained()
        return Model((words, starts), base.mean, base.scale, base.beta)
    x = held["x"].combine_chunks().flatten().to_numpy().reshape(len(y), -1)
    mean, scale = x.mean(axis=0), x.std(axis=0)
    scale[scale < 1e-6] = 1.0
    return Model((words, starts), mean, scale, logistic((x - mean) / scale, y, ridge=0.5))


def score(docs: DataFrame, labels: DataFrame, *, doc_id: str = "doc_id", text: str = "text", least: float = 0.5, **settings) -> DataFrame:
    """(doc_id, held_out, score, predicted, n_clauses, negated, reported, targeted, threats) for every row.

    Only the text is scored.  A null or empty text scores like one without matches.  A null id counts as not held out.
    Repeated rows score alike; an empty table gives none.  The last columns are the matches behind the score: clauses with an
    insult, weight sums under negation, in reported speech and with a target, and clauses with a threat.
    """
    own = docs.select(F.col(doc_id).cast("bigint").alias("doc_id"), F.col(text).cast("string").alias("text"))
    model = fit(own, labels, **settings)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon = Lexicon(*model.lexicon)
        for batch in batches:
            x = np.array([lexicon.features(t.as_py()) for t in batch.column(1)], np.float64).reshape(-1, N_FEATURES)
            p = model.probability(x)
            tags = np.expm1(x[:, :N_TAGS])
            part = lambda bit: pa.array(tags[:, [i for i in range(N_TAGS) if i & bit]].sum(axis=1))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(p), pa.array((p >= least).astype(np.int32)), pa.array(np.rint(np.expm1(x[:, N_TAGS + 1])).astype(np.int64)), part(8), part(4), part(2), pa.array(np.rint(np.expm1(x[:, N_TAGS + 4])).astype(np.int64))],
                names=["doc_id", "score", "predicted", "n_clauses", "negated", "reported", "targeted", "threats"],
            )

    scored = own.mapInArrow(run, "doc_id bigint, score double, predicted int, n_clauses bigint, negated double, reported double, targeted double, threats bigint")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", "predicted", "n_clauses", "negated", "reported", "targeted", "threats")
