"""Language identification by sparse multinomial logistic regression on TF-IDF character n-grams.

A text is lower-cased, runs of characters that aren't letters become one space, and n-grams of
one to ``ORDER`` characters are hashed into ``SIZE`` features.  Inverse document frequencies count every training
row.  The weights are trained by follow-the-regularised-leader, one row at a time, with an elastic-net
penalty, so that most stay exactly zero; rows are a bounded sample: at most ``PER_LANGUAGE`` of each
language and ``SAMPLE`` in all, in order of a hash.  A part of the sample that the weights don't see sets the temperature
that calibrates the probabilities.

Defined results: a null text or one without a letter is ``und`` with score 0, and so is everything if no
training row names a language; repeated rows stay; ties go to the first language in alphabetical order.
"""

from __future__ import annotations

import sys
from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netknn.llm.caches import claim, give_back
from netknn.llm.sampling import by_label
from netknn.plans.session import bound_batches, clear_shuffles

ORDER = 3
SIZE = 1 << 15
SAMPLE, PER_LANGUAGE = 8000, 1500
UNKNOWN = "und"

_LETTERS: list[np.ndarray] = []


def _letters() -> np.ndarray:
    """For every code point its lower-case letter, or a space where it is no letter."""
    if not _LETTERS:
        table = np.full(sys.maxunicode + 1, 32, dtype=np.uint32)
        for c in range(sys.maxunicode + 1):
            ch = chr(c)
            if ch.isalpha():
                table[c] = ord(ch.lower()[0])
        _LETTERS.append(table)
    return _LETTERS[0]


def features(text: str | None) -> tuple[np.ndarray, np.ndarray] | None:
    """(feature numbers, how often) of a text; None without a letter."""
    if not text:
        return None
    claim("language_id")
    points = _letters()[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4")]
    letter = points != 32
    if not letter.any():
        return None
    points = points[letter | np.r_[True, letter[:-1]]].astype(np.uint32)
    count = np.zeros(SIZE, dtype=np.int64)
    gram = points.copy()
    for n in range(ORDER):
        if n:
            gram = gram[:-1] * np.uint32(0x01000193) + points[n:]
        if not len(gram):
            break
        mixed = (gram ^ (gram >> np.uint32(15))) * np.uint32(0x2C1B3C6D + 2 * n)
        count += np.bincount((mixed >> np.uint32(17)).astype(np.int64), minlength=SIZE)
    where = np.flatnonzero(count)
    return where, count[where]


class Model:
    def __init__(self, languages: list[str], idf: np.ndarray, weights: np.ndarray, temperature: float = 1.0):
        self.languages, self.idf, self.weights, self.temperature = languages, idf, weights, temperature

    def vector(self, found: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        where, count = found
        v = (1 + np.log(count)) * self.idf[where]
        return where, v / max(np.sqrt(v @ v), 1e-12)

    def predict(self, text: str | None) -> tuple[str, float]:
        found = features(text)
        if found is None or not self.languages:
            return UNKNOWN, 0.0
        where, v = self.vector(found)
        p = softmax(v @ self.weights[where] / self.temperature)
        best = int(p.argmax())
        return self.languages[best], float(p[best])


class Vectors(Sequence):
    """The vectors of rows of features, each made when it is asked for."""

    def __init__(self, model: Model, rows: list[tuple[np.ndarray, np.ndarray]]):
        self.model, self.rows = model, rows

    def __len__(self) -> int:
        return len(self.rows)

    def __getitem__(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        return self.model.vector(self.rows[k])


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def train(rows: Sequence, truth: np.ndarray, classes: int, *, alpha: float = 0.5, beta: float = 1.0, l1: float = 1e-3, l2: float = 1e-3, passes: int = 3, seed: int = 5) -> np.ndarray:
    """Follow-the-regularised-leader with per-coordinate rates; L1 keeps weights at zero until their evidence exceeds it."""
    z, n = np.zeros((SIZE, classes)), np.zeros((SIZE, classes))

    def weights(where) -> np.ndarray:
        zw = z[where]
        return np.where(np.abs(zw) > l1, -(zw - np.sign(zw) * l1) / ((beta + np.sqrt(n[where])) / alpha + l2), 0.0)

    rng = np.random.default_rng(seed)
    for _ in range(passes):
        for k in rng.permutation(len(rows)):
            where, v = rows[k]
            w = weights(where)
            p = softmax(v @ w)
            p[truth[k]] -= 1
            grad = v[:, None] * p
            nw = n[where]
            z[where] += grad - (np.sqrt(nw + grad**2) - np.sqrt(nw)) / alpha * w
            n[where] = nw + grad**2
    return weights(slice(None))


def calibrate(logits: np.ndarray, truth: np.ndarray) -> float:
    """The temperature that makes held-back rows likeliest, by golden-section search on its logarithm."""
    def loss(t: float) -> float:
        p = softmax(logits / np.exp(t))
        return -np.log(np.maximum(p[np.arange(len(truth)), truth], 1e-300)).mean()

    lo, hi, g = np.log(0.05), np.log(20.0), (np.sqrt(5) - 1) / 2
    for _ in range(40):
        a, b = hi - g * (hi - lo), lo + g * (hi - lo)
        lo, hi = (lo, b) if loss(a) <= loss(b) else (a, hi)
    return float(np.exp((lo + hi) / 2))


def document_frequencies(rows: DataFrame, text_col: str = "text") -> tuple[np.ndarray, int]:
    """Over all rows: in how many texts each feature occurs, and the number of texts with a letter.

    A task adds its texts up first; no more than ``SIZE`` sums reach the driver.
    """

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        df = np.zeros(SIZE + 1, dtype=np.int64)
        for batch in batches:
            for text in batch["text"]:
                if (found := features(text)) is not None:
                    df[found[0]] += 1
                    df[SIZE] += 1
        some = np.flatnonzero(df)
        yield pd.DataFrame({"feature": some, "texts": df[some]})

    counted = rows.select(F.col(text_col).alias("text")).mapInPandas(run, "feature int, texts long")
    total = np.zeros(SIZE + 1, dtype=np.int64)
    for r in counted.groupBy("feature").agg(F.sum("texts").alias("texts")).collect():
        total[r["feature"]] = r["texts"]
    return total[:SIZE], int(total[SIZE])


def _sampled(taken: DataFrame) -> list[tuple[tuple[np.ndarray, np.ndarray], str]]:
    """(features, lang) of the rows with a letter, in order of id, text and lang; no text stays, and numbers are as short as ``SIZE`` allows."""
    rows = sorted(taken.toLocalIterator(), key=lambda r: (r["id"], r["text"], r["lang"]))
    found = ((features(r["text"]), r["lang"]) for r in rows)
    return [((f[0].astype(np.uint16), f[1].astype(np.int32)), lang) for f, lang in found if f is not None]


def fit(rows: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Model:
    """A model from all rows with text and language.

    The sample is chosen among ids alone; only its texts are fetched, by a broadcast of its ids, at most ``SAMPLE``.
    Languages share the sample by rank, so a frequent one never takes the place of a rare one.
    """
    known = rows.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    ranked = by_label(known.select("id", F.col("lang").alias("y")), PER_LANGUAGE)
    ids = ranked.orderBy("k", "y").limit(SAMPLE).select("id", F.col("y").alias("lang"))
    chosen = F.broadcast(rows.sparkSession.createDataFrame(ids.collect(), ids.schema))
    taken = known.join(chosen, ["id", "lang"]).select("id", "text", "lang")
    sample = _sampled(taken)
    languages = sorted({lang for _, lang in sample})
    if not languages:
        return Model([], np.ones(SIZE), np.zeros((SIZE, 0)))
    df, n = document_frequencies(known)
    model = Model(languages, np.log((1 + n) / (1 + df)) + 1, np.zeros((SIZE, len(languages))))
    number = {lang: k for k, lang in enumerate(languages)}
    truth = np.array([number[lang] for _, lang in sample])
    back = np.arange(len(sample)) % 5 == 4
    shown = np.flatnonzero(~back)
    model.weights = train(Vectors(model, [sample[k][0] for k in shown]), truth[shown], len(languages))
    if back.any():
        held = Vectors(model, [sample[k][0] for k in np.flatnonzero(back)])
        logits = np.array([v @ model.weights[where] for where, v in held])
        model.temperature = calibrate(logits, truth[back])
    del sample
    give_back()
    clear_shuffles(rows.sparkSession)
    return model


def held_out(doc_id):
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def predictor(docs: DataFrame, model: Model):
    """A column function text -> struct(lang_pred, score); the model's size is fixed by ``SIZE`` and the languages."""
    shared = docs.sparkSession.sparkContext.broadcast((model.languages, model.idf, model.weights, model.temperature))

    @F.pandas_udf("lang_pred string, score double")
    def predict(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        mine = Model(*shared.value)
        for texts in batches:
            yield pd.DataFrame([mine.predict(t) for t in texts], columns=["lang_pred", "score"])

    return predict


def identify(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """(doc_id, held_out, lang_pred, score) for each row, learned from the rows that aren't held out."""
    bound_batches(docs.sparkSession)
    model = fit(docs.where(~held_out(F.col(id_col))), id_col=id_col, text_col=text_col, lang_col=lang_col)
    judged = docs.select(F.col(id_col), predictor(docs, model)(F.col(text_col)).alias("p"))
    return judged.select(id_col, held_out(F.col(id_col)).alias("held_out"), "p.lang_pred", "p.score")


def keep_identified(docs: DataFrame, *, least: float = 0.4, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """The rows of ``docs`` whose language is found with at least the given score; columns as they were.

    Where no training row names a language, nothing can be judged and all rows stay.
    """
    bound_batches(docs.sparkSession)
    model = fit(docs.where(~held_out(F.col(id_col))), id_col=id_col, text_col=text_col, lang_col=lang_col)
    if not model.languages:
        return docs
    return docs.where(predictor(docs, model)(F.col(text_col))["score"] >= least)
