import random
import zlib

import numpy as np
from pyspark.sql import functions as F

from netknn.llm import language_id, sampling, toxicity


def auc(score, truth):
    p, n = score[truth == 1], score[truth == 0]
    return ((p[:, None] > n[None, :]) + 0.5 * (p[:, None] == n[None, :])).mean()


def corpus(n=600, seed=1):
    rnd = random.Random(seed)
    syllables = {"aa": ["th", "ing", "er", "on"], "bb": ["ch", "ung", "ei", "st"], "cc": ["ción", "ado", "os", "la"]}
    insults = {"aa": ["idiot", "scum", "clown"], "bb": ["lowei" + x for x in "abcdefgh"], "cc": ["chlla" + x for x in "abcdefgh"]}
    rows, labels = [], []
    for i in range(n):
        lang = rnd.choice(list(syllables))
        words = ["".join(rnd.choice(syllables[lang]) for _ in range(rnd.randint(1, 4))) for _ in range(rnd.randint(5, 60))]
        toxic = rnd.random() < 0.3
        if toxic:
            for _ in range(rnd.randint(1, 3)):
                words.insert(rnd.randrange(len(words)), rnd.choice(insults[lang]))
        rows.append((i, " ".join(words) + ".", lang, "x"))
        labels.append((i, int(toxic)))
    return rows, labels


def test_toxicity_held_out(spark):
    rows, labels = corpus(1500)
    bad = [(9000, None, None, None), (9001, "", "aa", "x"), (9002, "idiot " * 30000, "aa", "x"), (0, rows[0][1], "aa", "x")]
    docs = spark.createDataFrame(rows + bad, "doc_id long, text string, lang string, score string")
    known = spark.createDataFrame([*labels, (9001, None), (9002, 7)], "doc_id long, toxic int")
    got = toxicity.judge(docs, known).collect()
    assert len(got) == len(rows) + len(bad)
    truth = dict(labels)
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3)
    mine = [r for r in got if r["held_out"] and r["doc_id"] in truth]
    assert auc(np.array([r["score"] for r in mine]), np.array([truth[r["doc_id"]] for r in mine])) > 0.97
    kept = toxicity.reject_toxic(docs, known)
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} == {r["doc_id"] for r in got if r["score"] < 0.3}
    assert toxicity.judge(docs.limit(0), known.limit(0)).count() == 0
    assert {r["score"] for r in toxicity.judge(docs, known.limit(0)).collect()} == {0.0}


def test_marks_of_matches():
    grammar = toxicity.Grammar({"idiot$": 2.0, "lowei": 3.0})
    m = toxicity.MARKS

    def marks(text):
        return {int(k): v for k, v in enumerate(grammar.matches(text)) if v}

    assert marks("an idiot here") == {0: 2.0}
    assert marks("you are an idiot") == {1: 2.0}
    assert marks("an idiot, you") == {1: 2.0}
    assert marks("an idiot. you") == {0: 2.0}
    assert marks("not an idiot") == {2: 2.0}
    assert marks("not one two three four idiot") == {0: 2.0}
    assert marks("she said idiot") == {5: 2.0}
    assert marks("such an idiot") == {m: 2.0}
    assert marks("loweisch idiot") == {0: 3.0, m: 2.0}  # the second of a clause
    assert marks("loweisch kill") == {0: 3.0, 2 * m: 1.0}
    assert marks("we will kill you") == {3 * m + 1: 1.0}
    assert marks("we will not kill you") == {3 * m + 3: 1.0}
    assert marks("idiots") == {} and marks(None) == {} and marks(" \n") == {}


def test_each_mark_can_decide():
    """The same insult counts where the clause has a target and not where it is reported, if the labels say so."""
    grammar = toxicity.Grammar({"idiot$": 2.0})
    texts = ["you are an idiot", "it was said idiot"] * 40
    x = toxicity.Model.inputs(np.array([grammar.matches(t) for t in texts]))
    y = np.array([1.0, 0.0] * 40)
    model = toxicity.Model({"idiot$": 2.0}, toxicity._logistic(x, y, np.ones(len(y))))
    score = model.score(["you idiot", "one said you idiot", "the idiot says"])
    assert score[0] > 0.8 and score[2] < 0.3


def test_sample_has_no_window_over_a_whole_label(spark):
    rows = [(i, int(i % 50 == 0)) for i in range(20000)]
    found = sampling.by_label(spark.createDataFrame(rows, "id long, y int"), 300).collect()
    count = {y: sum(r["y"] == y for r in found) for y in (0, 1)}
    assert count == {0: 300, 1: 300} and len({r["id"] for r in found}) == 600
    assert sorted(r["k"] for r in found if r["y"]) == list(range(1, 301))
    # Ids in order of their hash, as a plain sort has them.
    hashed = spark.createDataFrame(rows, "id long, y int").where("y = 1").selectExpr("id", "pmod(xxhash64(id), 1L << 40) AS u").orderBy("u", "id").limit(300)
    assert {r["id"] for r in hashed.collect()} == {r["id"] for r in found if r["y"]}


def test_language_held_out(spark):
    rows, _ = corpus(1500, seed=4)
    bad = [(9000, None, "aa", "x"), (9001, "", "aa", "x"), (9002, "12 .. 3", "aa", "x"), (9003, "thinger " * 30000, None, "x"), (0, rows[0][1], rows[0][2], "x")]
    docs = spark.createDataFrame(rows + bad, "doc_id long, text string, lang string, score string")
    got = language_id.identify(docs).collect()
    assert len(got) == len(rows) + len(bad)
    truth = {r[0]: r[2] for r in rows}
    mine = [r for r in got if r["held_out"] and r["doc_id"] in truth]
    assert sum(r["lang_pred"] == truth[r["doc_id"]] for r in mine) > 0.97 * len(mine)
    by_id = {r["doc_id"]: r for r in got}
    for i in (9000, 9001, 9002):
        assert (by_id[i]["lang_pred"], by_id[i]["score"]) == ("und", 0.0)
    assert by_id[9003]["lang_pred"] == "aa"
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) and 0 <= r["score"] <= 1
    kept = language_id.keep_identified(docs)
    assert kept.columns == docs.columns and kept.where(F.col("doc_id").isin(9000, 9001, 9002)).count() == 0
    assert language_id.identify(docs.limit(0)).count() == 0
    assert {r["lang_pred"] for r in language_id.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_temperature_lowers_overconfidence():
    rng = np.random.default_rng(0)
    truth = rng.integers(0, 3, 500)
    logits = rng.normal(size=(500, 3)) * 4
    logits[np.arange(500), truth] += 2
    assert language_id.calibrate(logits, truth) > 1.5
