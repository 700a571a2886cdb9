"""Toxicity by a weighted finite-state pattern grammar over clauses.

A text is read as a string of word classes: insult (a weighted stem lexicon), intensity, threat, volition, target, negation,
reported speech, other.  Five transducers follow one matter each and give marks:

* insult: plain, or heightened by an intensity word shortly before, or one of several in the clause;
* threat: a threatening word, alone or after a word of volition;
* target: whether the clause names one;
* negation: how far the last negation still reaches;
* reported speech: whether the clause reports it.

They run as one composed machine, whose states are made when first met.  An insult or threat leaves a match
with what the machine saw so far; the clause's end adds what holds for the whole clause.  The score is a logistic function of
the clauses' weights by kind and marks, each held equally close to zero, so that what counts is the matched
clause and not the word alone.

The lexicon is learned: stems and words that tell toxic training rows from others, taken
one by one for the toxic rows that no earlier entry explains.  Training sees a bounded sample of labelled
rows: at most ``SAMPLE`` of either label, in order of a hash; class shares are counted over all training rows.

Defined results: null and empty texts have the score of a text without matches; without training rows of both labels every
score is 0; repeated rows stay; a label other than 0 or 1 isn't learned from.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netknn.llm.caches import claim, give_back
from netknn.llm.carry import travelling
from netknn.llm.sampling import by_label
from netknn.plans.session import bound_batches, clear_shuffles

SAMPLE = 3000  # rows of either label that are learned from
STEMS = range(3, 9)  # lengths of stems
REACH = 3  # words that a negation covers
THRESHOLD = 0.3

# Common function and speech words of the corpus languages, by class.
THREAT = "kill hurt destroy shoot beat attack murder töten schlagen zerstören matar golpear destruir tuer frapper détruire".split()
TARGET = "you your yours he she they them him her people du dich dir ihr sie tú ti ustedes ellos él ella toi tu vous ils elles lui".split()
NEGATION = "not never no isn't aren't don't won't nicht kein keine nie nunca jamás ni pas jamais aucun".split()
REPORTED = "said says wrote writes called quoted claims sagte schrieb nannte dijo escribió llamó dit écrit appelle".split()

VOLITION = "will i'll we'll gonna going must should werde werden will muss voy vamos quiero vais allons dois".split()
INTENSITY = "such so total complete fucking stupid absolute utter so völlig total tan muy total si très complètement".split()

OTHER, INSULT, THREATEN, TARGETED, NEGATED, REPORT, WILL, STRONG = range(8)
_CORE = re.compile(r"[^\W\d_]+(?:'[^\W\d_]+)?")

# Each transducer maps (state, symbol) to (next state, what it writes); state 0 is that of a clause's start.
Step = tuple[int, int]
PLAIN, HEIGHTENED = 1, 2


def insult_step(state: int, symbol: int) -> Step:
    """State: words that an intensity still covers, or -1 after an insult.  Writes how an insult stands."""
    if symbol == INSULT:
        return -1, PLAIN if state == 0 else HEIGHTENED
    if symbol == STRONG:
        return REACH + 1, 0
    return (state if state < 0 else max(0, state - 1)), 0


def threat_step(state: int, symbol: int) -> Step:
    """State 1 after a word of volition.  Writes how a threat stands."""
    if symbol == THREATEN:
        return state, PLAIN if state == 0 else HEIGHTENED
    return (1 if symbol == WILL else state), 0


def target_step(state: int, symbol: int) -> Step:
    """1 from the first target of the clause on."""
    return (1, 0) if symbol == TARGETED else (state, 0)


def negation_step(state: int, symbol: int) -> Step:
    """Words that the last negation still covers; writes whether one covers this word."""
    return (REACH + 1 if symbol == NEGATED else max(0, state - 1)), int(state > 0)


def report_step(state: int, symbol: int) -> Step:
    """1 from the first verb of speech in the clause on."""
    return (1, 0) if symbol == REPORT else (state, 0)


class Composition:
    """The transducers in lockstep; a product state and its arcs are made when first reached."""

    def __init__(self, *steps):
        self.steps = steps
        self.states: list[tuple[int, ...]] = [(0,) * len(steps)]
        self.numbers = {self.states[0]: 0}
        self.arcs: dict[tuple[int, int], tuple[int, tuple[int, ...]]] = {}

    def go(self, state: int, symbol: int) -> tuple[int, tuple[int, ...]]:
        """The next product state, and what each transducer writes."""
        arc = self.arcs.get((state, symbol))
        if arc is None:
            to, written = zip(*(f(s, symbol) for f, s in zip(self.steps, self.states[state], strict=True)), strict=True)
            if to not in self.numbers:
                self.numbers[to] = len(self.states)
                self.states.append(to)
            arc = self.arcs[state, symbol] = (self.numbers[to], written)
        return arc


MARKS = 8  # targeted, negated and reported, each or not
KINDS = 4  # insult, heightened insult, threat, willed threat
FEATURES = KINDS * MARKS


class Grammar:
    """Classes of words, the composed machine, and the matches of a text."""

    def __init__(self, lexicon: dict[str, float]):
        self.lexicon = lexicon
        classes = ((STRONG, INTENSITY), (WILL, VOLITION), (THREATEN, THREAT), (TARGETED, TARGET), (NEGATED, NEGATION), (REPORT, REPORTED))
        self.fixed = {w: c for c, ws in classes for w in ws}
        self.machine = Composition(insult_step, threat_step, target_step, negation_step, report_step)
        self._known: dict[str, tuple | None] = {}

    def stem_weight(self, word: str) -> float:
        found = self.lexicon.get(word + "$", 0.0)
        for size in STEMS:
            found = max(found, self.lexicon.get(word[:size], 0.0) if size <= len(word) else 0.0)
        return found

    def read(self, chunk: str) -> tuple | None:
        """(classes with weights, ends a clause) of a chunk between white space; None if it is plain."""
        out = []
        for word in _CORE.findall(chunk.lower()):
            weight = self.stem_weight(word)
            if weight > 0:
                out.append((INSULT, weight))
            elif word in self.fixed:
                out.append((self.fixed[word], 1.0))
        ends = chunk[-1] in ".!?;:"
        return (out, ends) if out or ends else None

    def matches(self, text: str | None) -> np.ndarray:
        """Sum over matched clauses of their weights, by kind of match and marks."""
        total = np.zeros(FEATURES)
        if not text:
            return total
        known, machine = self._known, self.machine
        chunks = text.split()
        state, last, held = 0, 0, []
        for at, chunk in enumerate(chunks):
            try:
                seen = known[chunk]
            except KeyError:
                if len(known) >= 200_000:
                    known.clear()
                seen = self.read(chunk)
                if len(chunk) <= 40:  # what is kept is bounded in bytes too
                    known[chunk] = seen
            if seen is None:
                continue
            if seen[0]:
                for _ in range(min(at - last - 1, REACH + 1)):
                    state, _ = machine.go(state, OTHER)
                for symbol, weight in seen[0]:
                    state, written = machine.go(state, symbol)
                    if written[0] or written[1]:
                        held.append((written, weight))
                last = at
            if seen[1]:
                if held:
                    self._leave(total, held, machine.states[state])
                state, last, held = 0, at, []
        if held:
            self._leave(total, held, machine.states[state])
        return total

    @staticmethod
    def _leave(total: np.ndarray, held: list, end: tuple[int, ...]) -> None:
        """Add a clause's matches, each with the clause's marks."""
        whole = (end[2] > 0) + 4 * (end[4] > 0)
        for (insult, threat, _, negated, _), weight in held:
            kind = insult - PLAIN if insult else 2 + threat - PLAIN
            total[kind * MARKS + whole + 2 * negated] += weight


class Model:
    """Grammar and the logistic weights of its matches; the share of toxic rows is that of all training rows."""

    def __init__(self, lexicon: dict[str, float], weights: np.ndarray):
        self.grammar, self.weights = Grammar(lexicon), weights

    @staticmethod
    def inputs(totals: np.ndarray) -> np.ndarray:
        """A column of ones; for insults and threats the weight of all clauses and whether there are any; each kind and mark by itself."""
        insults, threats = totals[:, : 2 * MARKS].sum(axis=1), totals[:, 2 * MARKS :].sum(axis=1)
        return np.column_stack([np.ones(len(totals)), np.log1p(insults), insults > 0, np.log1p(threats), np.log1p(totals)])

    def score(self, texts: Iterable[str | None]) -> np.ndarray:
        claim("toxicity")
        totals = np.array([self.grammar.matches(t) for t in texts]).reshape(-1, FEATURES)
        return 1 / (1 + np.exp(-np.clip(self.inputs(totals) @ self.weights, -30, 30)))


def _words(text: str, shared: dict[str, str]) -> set[str]:
    """The words of a text; equal words of all texts are one object, so that a sample takes little memory."""
    return {shared.setdefault(w, w) for w in _CORE.findall(text.lower())}


def learn_lexicon(toxic: list[str], clean: list[str]) -> dict[str, float]:
    """Weights of words (ending in $) and stems, chosen greedily by the toxic rows that they newly explain."""
    shared: dict[str, str] = {}
    words = [_words(t, shared) for t in toxic]
    in_toxic, in_clean = Counter(), Counter()
    for w in words:
        in_toxic.update(w)
    for t in clean:
        in_clean.update(_words(t, shared))

    def spread(count: Counter) -> Counter:
        out: Counter = Counter()
        for w, n in count.items():
            out[w + "$"] += n
            for size in STEMS:
                if size <= len(w):
                    out[w[:size]] += n
        return out

    a, c = spread(in_toxic), spread(in_clean)
    least = max(3, math.ceil(len(toxic) * 0.004))
    sizes = (len(toxic) + 1, len(clean) + 1)
    weight = {f: math.log((n + 0.5) / sizes[0]) - math.log((c[f] + 0.5) / sizes[1]) for f, n in a.items() if n >= least}
    weight = {f: w for f, w in weight.items() if w >= math.log(12)}
    rows: dict[str, set[int]] = {f: set() for f in weight}
    for k, ws in enumerate(words):
        for w in ws:
            for f in (w + "$", *(w[:size] for size in STEMS if size <= len(w))):
                if f in rows:
                    rows[f].add(k)
    chosen: dict[str, float] = {}
    left = set(range(len(toxic)))
    while rows:
        best = max(rows, key=lambda f: (len(rows[f]) * weight[f], len(f), f))
        if len(rows[best]) < least:
            break
        chosen[best] = weight[best]
        gone = rows[best] & left
        left -= gone
        for f in list(rows):
            rows[f] -= gone
            if len(rows[f]) < least:
                del rows[f]
    often = max(8, len(toxic) / 100)
    chosen |= _often_beside(toxic, chosen, {f: w for f, w in weight.items() if a[f] >= often and w >= math.log(40)}, often)
    return chosen


def _often_beside(toxic: list[str], chosen: dict[str, float], candidates: dict[str, float], often: float) -> dict[str, float]:
    """Words and stems that toxic rows with a chosen entry use as well, after many different words, so that copies of one text don't count.

    A stem must stand for several words; the shortest that does makes the longer ones needless.
    """
    known = Grammar(chosen)
    before: dict[str, set[str]] = {f: set() for f in candidates}
    family: dict[str, set[str]] = {f: set() for f in candidates}
    for text in toxic:
        last = ""
        for word in _CORE.findall(text.lower()):
            if not known.stem_weight(word):
                for f in (word + "$", *(word[:size] for size in STEMS if size <= len(word))):
                    if f in before:
                        before[f].add(last)
                        family[f].add(word)
            last = word
    out: dict[str, float] = {}
    for f in sorted(candidates, key=lambda f: (len(f), f)):
        whole = f[-1] == "$"
        if len(before[f]) >= often and (whole or len(family[f]) >= 5) and not any(f[:size] in out for size in STEMS if size < len(f)):
            out[f] = candidates[f]
    return out


def _logistic(x: np.ndarray, y: np.ndarray, importance: np.ndarray) -> np.ndarray:
    """Weighted logistic regression by Newton steps; all weights but the constant are held equally close to zero."""
    ridge = np.array([1e-3, *[0.3] * (x.shape[1] - 1)])
    w = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        grad = x.T @ (importance * (p - y)) + ridge * w
        hess = (x * (importance * p * (1 - p))[:, None]).T @ x + np.diag(ridge)
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample: int = SAMPLE) -> Model | None:
    """A model from labelled documents that aren't held out; None unless both labels occur.

    The sample is chosen among ids alone; only its texts are fetched, by a broadcast of its ids, at most ``2 * sample``.
    An id's labels must agree, else the largest counts.
    """
    known = labels.where(F.col(label_col).isin(0, 1) & ~held_out(F.col(id_col))).groupBy(F.col(id_col).alias("id")).agg(F.max(label_col).cast("int").alias("y"))
    present = docs.select(F.col(id_col).alias("id")).join(known, "id")
    counts = {r["y"]: r["count"] for r in present.groupBy("y").count().collect()}
    if len(counts) < 2:
        return None
    ids = by_label(present, sample).select("id", "y")
    chosen = F.broadcast(docs.sparkSession.createDataFrame(ids.collect(), ids.schema))
    source = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    taken = source.join(chosen, "id").select("text", "y").collect()
    taken.sort(key=lambda r: (r["y"], r["text"]))
    # The lexicon and the weights see different rows, else chance words look certain.
    halves = ([r for k, r in enumerate(taken) if k % 3], [r for k, r in enumerate(taken) if not k % 3])
    lexicon = learn_lexicon([r["text"] for r in halves[0] if r["y"]], [r["text"] for r in halves[0] if not r["y"]])
    seen = halves[1] if len({r["y"] for r in halves[1]}) == 2 else taken
    y = np.array([r["y"] for r in seen], dtype=float)
    grammar = Grammar(lexicon)
    x = Model.inputs(np.array([grammar.matches(r["text"]) for r in seen]))
    importance = np.where(y == 1, counts[1] / y.sum(), counts[0] / (1 - y).sum())
    importance *= len(y) / importance.sum()
    model = Model(lexicon, _logistic(x, y, importance))
    del taken, halves, seen, grammar
    give_back()
    clear_shuffles(docs.sparkSession)
    return model


def held_out(doc_id):
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def score_documents(docs: DataFrame, model: Model | None, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) for each row; the model, a few hundred stems and weights, travels with the tasks."""
    bound_batches(docs.sparkSession)
    doc, way, kind = travelling(docs, id_col)
    parts = (model.grammar.lexicon, model.weights) if model else None
    shared = docs.sparkSession.sparkContext.broadcast(parts)

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        mine = Model(*shared.value) if shared.value else None
        for batch in batches:
            yield pd.DataFrame({"id": batch["id"], "score": mine.score(batch["text"]) if mine else 0.0})

    out = docs.select(doc.alias("id"), F.col(text_col).alias("text")).mapInPandas(run, f"id {way}, score double")
    return out.select(out["id"].cast(kind).alias(id_col), "score")


def judge(docs: DataFrame, labels: DataFrame, *, threshold: float = THRESHOLD, id_col: str = "doc_id") -> DataFrame:
    """(doc_id, held_out, score, predicted) for each row of ``docs``, learned from its own labelled rows."""
    model = fit(docs, labels, id_col=id_col)
    scored = score_documents(docs, model, id_col=id_col)
    return scored.select(id_col, held_out(F.col(id_col)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def reject_toxic(docs: DataFrame, labels: DataFrame, *, threshold: float = THRESHOLD, id_col: str = "doc_id") -> DataFrame:
    """The rows of ``docs`` that score below the threshold; columns as they were.  Scoring runs beside the row, without a join."""
    bound_batches(docs.sparkSession)
    model = fit(docs, labels, id_col=id_col)
    parts = (model.grammar.lexicon, model.weights) if model else None
    shared = docs.sparkSession.sparkContext.broadcast(parts)

    @F.pandas_udf("double")
    def score(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        mine = Model(*shared.value) if shared.value else None
        for texts in batches:
            yield pd.Series(mine.score(texts)) if mine else pd.Series(np.zeros(len(texts)))

    return docs.where(score(F.col("text")) < threshold)
