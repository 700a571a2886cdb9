import hashlib
import random

import pytest
from pyspark.sql import types as T

from netknn.llm import substring_dedup as sd

SCHEMA = T.StructType(
    [T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("block", T.StringType()), T.StructField("n_chars", T.LongType())]
)


def plain(rows, span):
    seen, out = set(), []
    for i, text in sorted(rows, key=lambda r: (r[0], r[1] is not None, r[1])):
        words = (text or "").encode().split()
        gone = [False] * len(words)
        for k in range(len(words) - span + 1):
            w = tuple(words[k : k + span])
            if w in seen:
                gone[k : k + span] = [True] * span
            seen.add(w)
        kept = b" ".join(w for w, g in zip(words, gone, strict=True) if not g)
        out.append((i, len(words), sum(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize(("span", "common"), [(5, 1000), (20, 1000), (5, 4)])
def test_against_brute_force(spark, monkeypatch, span, common):
    monkeypatch.setattr(sd, "COMMON", common)
    rnd = random.Random(span)
    words = [f"w{i}" for i in range(400)] + ["É", "ß", "the"]
    passages = [[rnd.choice(words) for _ in range(rnd.randint(span, 3 * span))] for _ in range(6)]
    line = [rnd.choice(words) for _ in range(12)]
    rows = []
    for i in range(90):
        text = []
        for _ in range(rnd.randint(0, 4)):
            text += rnd.choice([rnd.choice(passages), line, [rnd.choice(words) for _ in range(rnd.randint(1, 40))]])
            if rnd.random() < 0.2:
                text += ["a"] * rnd.randint(1, 3 * span)
        rows.append((i * 2, rnd.choice([" ", "\n", " \t"]).join(text)))
    rows += [(900, None), (901, ""), (902, " \n"), (903, rows[4][1]), (904, rows[4][1]), (904, rows[4][1]), (905, "x y z " * 6000), (905, None)]
    full = [(i, t, "b", len(t or "")) for i, t in rows]
    docs = spark.createDataFrame(full, SCHEMA).repartition(3)
    got = sd.mark_repeats(docs, span=span).collect()
    sha = lambda t: hashlib.sha256(t.encode()).hexdigest()
    assert sorted((r["doc_id"], r["n_words"], r["n_removed"], sha(r["kept_text"])) for r in got) == plain(rows, span)


def test_texts_without_repeats_stay(spark):
    rows = [(1, "a  b\nc", "b", 6), (2, None, None, None), (3, " ".join(f"w{i}" for i in range(30)), "b", 1), (4, " ".join(f"w{i}" for i in range(30)) + " tail", "b", 2)]
    docs = spark.createDataFrame(rows, SCHEMA)
    out = {r["doc_id"]: r for r in sd.remove_repeats(docs).collect()}
    assert sd.remove_repeats(docs).columns == docs.columns
    assert out[1]["text"] == "a  b\nc" and out[1]["n_chars"] == 6 and out[1]["block"] == "b"
    assert out[2]["text"] is None and out[4]["text"] == "tail" and out[4]["n_chars"] == 4
    assert out[3]["text"] == rows[2][1]
    assert sd.mark_repeats(spark.createDataFrame([], SCHEMA)).count() == 0


def test_automaton_gives_matching_statistics():
    rnd = random.Random(1)
    for _ in range(200):
        added = [[rnd.choice("ab c d".split() + ["e"]) for _ in range(rnd.randint(1, 12))] for _ in range(4)]
        automaton = sd.SuffixAutomaton()
        for a in added:
            automaton.add(a)
        probe = [rnd.choice("abcde") for _ in range(15)]
        inside = {tuple(a[i:j]) for a in added for i in range(len(a)) for j in range(i + 1, len(a) + 1)}
        for k, size in enumerate(automaton.statistics(probe)):
            want = max([n for n in range(k + 2) if n == 0 or tuple(probe[k + 1 - n : k + 1]) in inside])
            assert size == want
