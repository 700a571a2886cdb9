"""What learning on the driver holds at a time."""

import random
import tracemalloc

import numpy as np

from netknn.llm import language_id, toxicity


def test_words_of_a_sample_are_held_once():
    draw = random.Random(3)
    words = ["".join(draw.choices("abcdefghij", k=7)) for _ in range(400)]
    clean = [" ".join(draw.sample(words, 150)) for _ in range(400)]
    toxic = [t + " scumbag" for t in clean]
    tracemalloc.start()
    lexicon = toxicity.learn_lexicon(toxic, clean)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert any("scumbag".startswith(f.rstrip("$")) for f in lexicon) and peak < 9e6, peak


def test_sample_of_languages_is_held_in_short_numbers(spark):
    texts = [(2, "Das ist ein Satz", "de"), (1, "this is a sentence", "en"), (3, "12 34", "en"), (1, "again a sentence", "en")]
    sample = language_id._sampled(spark.createDataFrame(texts, "id long, text string, lang string"))
    assert [lang for _, lang in sample] == ["en", "en", "de"]
    assert all(where.nbytes + count.nbytes == 6 * len(where) for (where, count), _ in sample)
    model = language_id.Model(["de", "en"], np.linspace(1, 2, language_id.SIZE), np.zeros((language_id.SIZE, 2)))
    vectors = language_id.Vectors(model, [f for f, _ in sample])
    for (where, v), text in zip(vectors, ("again a sentence", "this is a sentence", "Das ist ein Satz"), strict=True):
        whole = model.vector(language_id.features(text))
        assert (where == whole[0]).all() and (v == whole[1]).all()
