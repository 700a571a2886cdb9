import hashlib
import random
import zlib

import numpy as np
from netknn import _tokenizer_assets
import pytest
from pyspark.sql import types as T
from tokenizers import Tokenizer

from netknn.llm import bpe, packing

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("n", T.StringType())])
PARTS = ["aaaa", "a", "b", "ab", "the", "ing", " ", "  ", "\n", "\t", "é", "ß", "漢", "²", "½", "_", "-", "'s", "'t", "123", "<|endoftext|>", "\x1c", " ", "Ⅷ", "🙂", "é", "!", "abababab"]


def texts(n, seed=3):
    rnd = random.Random(seed)
    made = ["".join(rnd.choice(PARTS) for _ in range(rnd.randint(0, 25))) for _ in range(n)]
    return made + ["", " ", "x" * 5000, "ab " * 4000, "  \n ", "".join(rnd.choice("abcde") for _ in range(300))]


@pytest.mark.parametrize("merge", ["search", "library"])
def test_ids_equal_the_library(merge):
    reference = Tokenizer.from_file(PATH)
    enc = bpe.Encoder(PATH, merge)
    for text in texts(3000):
        want = reference.encode(text, add_special_tokens=False).ids
        ids, decimals = enc.encode_with_decimals(text)
        assert ids.tolist() == want, text
        assert decimals == ",".join(map(str, want))
        assert enc.vocabulary.decode(ids).decode("utf-8", "replace") == reference.decode(want, skip_special_tokens=False)


def test_digest_query_and_edges(spark):
    reference = Tokenizer.from_file(PATH)
    rows = [(i, t, "x") for i, t in enumerate(texts(50))] + [(900, None, None), (901, "again", "x"), (901, "again", "x")]
    got = bpe.digest_documents(spark.createDataFrame(rows, SCHEMA), PATH).collect()
    assert sorted(r["doc_id"] for r in got) == sorted(r[0] for r in rows)
    want = {i: reference.encode(t or "", add_special_tokens=False).ids for i, t, _ in rows}
    for r in got:
        ids = want[r["doc_id"]]
        assert r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(reference.decode(ids, skip_special_tokens=False).encode()).hexdigest()
    assert bpe.digest_documents(spark.createDataFrame([], SCHEMA), PATH).count() == 0


def test_packing_is_gapless_and_exact(spark):
    reference = Tokenizer.from_file(PATH)
    rows = [(i, t, "x") for i, t in enumerate(texts(300))] + [(900, None, None)]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(5)
    got = packing.pack_documents(docs, PATH, window=64).collect()
    ids = {i: np.array([*reference.encode(t or "", add_special_tokens=False).ids, 0], dtype="<u4") for i, t, _ in rows}
    by_doc, by_sequence = {}, {}
    for r in got:
        by_doc.setdefault(r["doc_id"], []).append(r)
        by_sequence.setdefault(r["sequence_id"], []).append(r)
    assert set(by_doc) == set(ids)
    for doc, pieces in by_doc.items():
        at = 0
        for r in sorted(pieces, key=lambda r: r["start"]):
            assert r["start"] == at and r["doc_tokens"] == len(ids[doc])
            assert r["ids_crc32"] == zlib.crc32(ids[doc][at : at + r["length"]].tobytes())
            at += r["length"]
        assert at == len(ids[doc])
    last = max(by_sequence)
    assert sorted(by_sequence) == list(range(last + 1))
    for s, pieces in by_sequence.items():
        at = 0
        for r in sorted(pieces, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at == 64 or s == last
    assert packing.pack_documents(spark.createDataFrame([], SCHEMA), PATH).count() == 0
    share = packing.padding_share(packing.pack_documents(docs, PATH, window=64), 64).first()
    assert 0 <= share["padding"] < 64 / share["tokens"]
