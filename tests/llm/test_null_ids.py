"""A null in the id column (and everywhere else) is one more row; nothing crashes and nothing is lost."""

from netknn import _tokenizer_assets
import pytest

from netknn.llm import bpe, chat_format, embedding_dedup, language_id, packing, simhash, substring_dedup, toxicity, url_filter, vector_search

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
WORDS = " ".join(f"w{i}" for i in range(30))


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(None, WORDS, None, None), (None, None, None, None), (1, WORDS, "en", "x"), (2, "a b c", "de", None)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, id string")


def test_documents(spark, docs):
    labels = spark.createDataFrame([(None, 1), (1, 1), (2, 0), (2, None)], "doc_id long, toxic int")
    assert bpe.digest_documents(docs, PATH).count() == 4
    assert simhash.near_duplicates(docs).count() == 4
    assert language_id.identify(docs).count() == 4
    assert toxicity.judge(docs, labels).count() == 4
    assert {(r["doc_id"], r["start"]) for r in packing.pack_documents(docs, PATH).collect()} == {(None, 0), (1, 0), (2, 0)}
    removed = sorted(((r["doc_id"] is not None, r["doc_id"] or 0, r["n_words"], r["n_removed"]) for r in substring_dedup.mark_repeats(docs).collect()))
    # A null id comes before all others.
    assert removed == [(False, 0, 0, 0), (False, 0, 30, 0), (True, 1, 30, 30), (True, 2, 3, 0)]


def test_vectors_pages_turns(spark):
    vectors = spark.createDataFrame([(None, [1.0, 0.0], 1), (20, [1.0, 0.0], 1), (40, [0.0, 1.0], None)], "vec_id long, embedding array<float>, label int")
    assert embedding_dedup.link_vectors(vectors).count() == 3
    assert {r["query_id"] for r in vector_search.search(vectors).collect()} <= {20, 40}
    pages = spark.createDataFrame([(None, None), (1, "http://a.com/")], "page_id long, url string")
    assert url_filter.judge_urls(pages, [url_filter.Rule("block", "com", "/")]).count() == 2
    turns = spark.createDataFrame([(None, None, None, None), (None, 1, "user", "hi")], "conv_id long, turn long, role string, text string")
    assert chat_format.rotate(turns).count() == 4
