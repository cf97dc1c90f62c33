"""Toxicity by a weighted finite-state grammar of clauses.

Small transducers (insult, threat, target, negation, reported speech) over token classes are composed into one;
it reads each clause that holds a hostile word and weighs the clause, not the word alone: a target nearby
raises, a negation just before or reported speech lowers. The insult lexicon, words and word beginnings, is
learned from labelled training rows (at most `most`, the documented bound of the fit): words by how far toxic
labels need them, covering toxic documents greedily so that words that merely stand beside insults drop out.
The weight becomes a probability by a logistic fit on the same rows.

Held out are rows whose crc32(doc_id as text) mod 4 is 2; they are never learned from. Labels, lang, source
and doc_id are no inputs of a score. Defined results: null and empty texts get the score of a text without
hostile words; without labels only the fixed threat words count; a null doc_id counts as the empty text.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import in_arrow, zero_if_null

# Word lists of the grammar, four languages.
TARGETS = frozenset("you your yours yourself u he she they him her them his their du dich dir dein ihr euch sie er tu toi te vous votre il elle ils elles usted ustedes ti tú él ella ellos".split())
NEGATIONS = frozenset("not no never neither nor isn aren wasn weren don doesn didn nicht kein keine nie niemals pas jamais aucun ni nunca jamás".split())
REPORTS = frozenset("said says told called wrote quoted alleged claimed reported sagte nannte schrieb behauptete dit appelé écrit affirmé dijo llamó escribió afirmó".split())
THREATS = frozenset("kill murder shoot stab töten umbringen tuer matar asesinar".split())
TOKEN = re.compile(r"\w+|[.!?;\n\"“”«»]")
BREAKS = frozenset(".!?;\n")
QUOTES = frozenset("\"“”«»")
MOST_WORDS, PREFIXES = 2_000, (4, 5, 6)


@dataclass(frozen=True)
class Transducer:
    """States with arcs (state, class) -> (state, factor); a missing arc stays and has factor 1."""

    arcs: dict[tuple[int, str], tuple[int, float]]

    def step(self, state: int, kind: str) -> tuple[int, float]:
        return self.arcs.get((state, kind), (state, 1.0))


KINDS = ("word", "insult", "threat", "target", "negation", "report", "quote", "break")


def compose(*parts: Transducer) -> Transducer:
    """One transducer over state tuples (numbered) that multiplies the parts' factors."""
    start = (0,) * len(parts)
    number, arcs, left = {start: 0}, {}, [start]
    while left:
        state = left.pop()
        for kind in KINDS:
            moves = [p.step(s, kind) for p, s in zip(parts, state, strict=True)]
            to = tuple(m[0] for m in moves)
            if to not in number:
                number[to] = len(number)
                left.append(to)
            arcs[number[state], kind] = (number[to], math.prod(m[1] for m in moves))
    return Transducer(arcs)


def _window(trigger: str, on: tuple[str, ...], factor: float, reach: int) -> Transducer:
    """After a trigger, for `reach` tokens, the classes `on` weigh `factor` times as much."""
    arcs: dict[tuple[int, str], tuple[int, float]] = {}
    for state in range(reach + 1):
        for kind in KINDS:
            down = max(0, state - 1)
            arcs[state, kind] = (reach if kind == trigger else 0 if kind == "break" else down, factor if state and kind in on else 1.0)
    return Transducer(arcs)


def _until_break(trigger: str, on: tuple[str, ...], factor: float) -> Transducer:
    arcs = {(0, trigger): (1, 1.0), (1, "break"): (0, 1.0)}
    return Transducer(arcs | {(1, k): (1, factor) for k in on})


HOSTILE = ("insult", "threat")
# How far and how much the parts of the grammar weigh.
GRAMMAR = compose(
    _window("target", HOSTILE, 1.25, 6),
    _window("negation", HOSTILE, 0.7, 3),
    _until_break("report", HOSTILE, 0.8),
    Transducer({(0, "quote"): (1, 1.0), (1, "quote"): (0, 1.0), (1, "insult"): (1, 0.85), (1, "threat"): (1, 0.85)}),
)


@dataclass(frozen=True)
class Model:
    words: dict[str, float] = field(default_factory=dict)
    prefixes: dict[str, float] = field(default_factory=dict)
    bias: float = -3.0
    slope: float = 1.0

    def insult(self, word: str) -> float:
        found = self.words.get(word)
        if found is not None:
            return found
        for n in PREFIXES:
            found = self.prefixes.get(word[:n]) if len(word) >= n else None
            if found is not None:
                return found
        return 0.0

    def hostile(self, words: set[str]) -> bool:
        if not self.words.keys().isdisjoint(words) or not THREATS.isdisjoint(words):
            return True
        return bool(self.prefixes) and any(w[:4] in self._starts for w in words if len(w) >= 4)

    @property
    def _starts(self) -> frozenset[str]:
        known = self.__dict__.get("_kept")
        if known is None:
            known = frozenset(p[:4] for p in self.prefixes)
            object.__setattr__(self, "_kept", known)
        return known

    def clauses(self, text: str | None) -> list[float]:
        """The weight of each clause that holds a hostile word."""
        out, state, weight = [], 0, 0.0
        for token in TOKEN.findall((text or "").lower()):
            value = 0.0
            if token in BREAKS:
                kind = "break"
            elif token in QUOTES:
                kind = "quote"
            elif (value := self.insult(token)) > 0:
                kind = "insult"
            elif token in THREATS:
                kind, value = "threat", 1.0
            else:
                kind = "target" if token in TARGETS else "negation" if token in NEGATIONS else "report" if token in REPORTS else "word"
            state, factor = GRAMMAR.step(state, kind)
            weight += value * factor
            if kind == "break":
                if weight:
                    out.append(weight)
                weight = 0.0
        return [*out, weight] if weight else out

    def weight(self, text: str | None) -> float:
        """Zero for a text without hostile clauses; else the heaviest clause, and a little for each further one."""
        words = set(TOKEN.findall((text or "").lower()))
        found = self.clauses(text) if self.hostile(words) else []
        return max(found) + 0.1 * math.log(len(found)) if found else 0.0

    def score(self, text: str | None) -> float:
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, self.bias + self.slope * self.weight(text)))))


def held_out(doc_id: Column) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % 4 == 2


def learn(docs: DataFrame, labels: DataFrame, label: str = "toxic", text: str = "text", most: int = 40_000) -> Model:
    """Fits the lexicon and the scale on at most about `most` labelled training rows."""
    known = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg((F.avg(label) > 0.5).cast("int").alias("label"))
    share = min(1.0, most / max(1, known.count()))
    chosen = known.where(F.pmod(F.xxhash64("doc_id", F.lit("toxic")), F.lit(1_000_000)) < int(share * 1_000_000))
    rows = docs.select("doc_id", F.col(text).alias("text")).join(F.broadcast(chosen), "doc_id")
    words = rows.select("doc_id", "label", F.explode(F.array_distinct(F.regexp_extract_all(F.lower(zero_if_null(F.col("text"))), F.lit(r"([\p{L}\p{N}_]+)"), F.lit(1)))).alias("word"))
    counts = words.groupBy("word").agg(F.sum("label").alias("bad"), F.sum(1 - F.col("label")).alias("good"))
    table = counts.where("bad >= 3 and bad >= 4 * good").orderBy(F.desc(F.expr("bad - 4 * good")), "word").limit(MOST_WORDS).collect()
    if not table:
        return Model()
    bad, good = ({r["word"]: r[c] for r in table} for c in ("bad", "good"))
    seen = words.where("label = 1").join(F.broadcast(words.sparkSession.createDataFrame([(w,) for w in bad], "word string")), "word").groupBy("doc_id").agg(F.collect_list("word").alias("words"))
    toxic = [r["words"] for r in seen.toLocalIterator()]
    lexicon = _cover(toxic, good)
    heads: dict[str, list[str]] = {}
    for w in lexicon:
        for n in PREFIXES:
            if len(w) > n:
                heads.setdefault(w[:n], []).append(w)
    wide = [h for h, ws in heads.items() if len(ws) >= 4]
    prefixes: dict[str, float] = {}
    if wide:
        near = counts.select("bad", "good", F.explode(F.array(*(F.substring("word", 1, n) for n in PREFIXES))).alias("head"))
        near = near.join(F.broadcast(counts.sparkSession.createDataFrame([(h,) for h in wide], "head string")), "head").groupBy("head").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good")).collect()
        fits = {r["head"]: math.log((r["bad"] + 0.5) / (r["good"] + 0.5)) for r in near if r["good"] <= 0.02 * r["bad"]}
        prefixes = {h: v for h, v in fits.items() if not any(h[:n] in fits for n in PREFIXES if n < len(h))}
    scale = max(lexicon.values())
    model = Model({w: v / scale for w, v in lexicon.items()}, {h: min(1.0, v / scale) for h, v in prefixes.items()})

    def weigh(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([model.weight(t) for t in batch.column(1).to_pylist()], pa.float64())], names=["label", "weight"])

    fit = in_arrow(rows.select("label", "text"), "label int, weight double", weigh).groupBy("label", F.round("weight", 2).alias("weight")).count().collect()
    bias, slope = _logistic([(r["weight"], r["label"], r["count"]) for r in fit])
    return Model(model.words, model.prefixes, bias, slope)


def _cover(toxic: list[list[str]], good: dict[str, int]) -> dict[str, float]:
    """Words by the toxic documents that no earlier word explains; ends when a word explains fewer than two."""
    holds: dict[str, set[int]] = {}
    for i, words in enumerate(toxic):
        for w in words:
            holds.setdefault(w, set()).add(i)
    left, out = set(range(len(toxic))), {}
    while left:
        gain = Counter({w: len(s & left) - 4 * good[w] for w, s in holds.items()})
        top = max(gain.values())
        if top < 2:
            break
        word = max((w for w in gain if gain[w] == top), key=lambda w: (len(holds[w]), w))
        out[word] = math.log((len(holds[word]) + 0.5) / (good[word] + 0.5))
        left -= holds[word]
        # Words as strong as those chosen, though their documents are explained, are insults that share texts.
    typical = sorted(len(holds[w]) for w in out)[len(out) // 2] if out else 0
    for w, s in holds.items():
        if w not in out and good[w] == 0 and len(s) >= max(3, typical):
            out[w] = math.log((len(s) + 0.5) / 0.5)
    return out


def _logistic(rows: list[tuple[float, int, int]], ridge: float = 1e-3) -> tuple[float, float]:
    """Weighted one-variable logistic fit by damped Newton steps."""
    a, b = -3.0, 6.0
    for _ in range(60):
        g0, g1, h00, h01, h11 = ridge * a, ridge * b, ridge, 0.0, ridge
        for x, y, n in rows:
            p = 1 / (1 + math.exp(-max(-30.0, min(30.0, a + b * x))))
            v = n * p * (1 - p) + 1e-12
            g0, g1 = g0 + n * (p - y), g1 + n * (p - y) * x
            h00, h01, h11 = h00 + v, h01 + v * x, h11 + v * x * x
        det = h00 * h11 - h01 * h01
        da, db = (h11 * g0 - h01 * g1) / det, (h00 * g1 - h01 * g0) / det
        size = max(1.0, abs(da), abs(db))
        a, b = a - da / size, b - db / size
        if max(abs(da), abs(db)) < 1e-9:
            break
    return a, b


def score(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """doc_id and score of each row."""

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([model.score(t) for t in batch.column(1).to_pylist()], pa.float64())], names=["doc_id", "score"])

    return in_arrow(docs.select("doc_id", F.col(text).alias("text")), "doc_id bigint, score double", run)
