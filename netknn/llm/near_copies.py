"""Near copies by SimHash fingerprints in BK-trees, verified by exact Jaccard similarity of word-shingle sets.

Two sets whose similarity reaches the threshold share a shingle among the first few of each under any common
order (the prefix rule: of n shingles the first n - ceil(similarity x n) + 1), so only documents that meet
at such a shingle are candidates: each shingle is a shard.  No pair is lost to the choice of shards, whereas bits of a
fingerprint as shards lose pairs or grow with the square, as at similarity 0.8 some ten of 64 bits differ.
Shingles found often in a sample of the documents come last in the order; the sample only steers where pairs meet.

A shard's fingerprints hang in BK-trees of bounded size, by which every
fingerprint of the shard streams, following only edges within ``RADIUS``.  At first each leaves one pair, that with its nearest
predecessor, so that a group of n alike texts costs n comparisons and not their square; then all pairs go on that still lie in different groups.  At similarity 0.8 a bit differs with a chance of 0.15, so that
more than ``RADIUS`` of 64 do about once in 10^8 pairs, most of which other links of the group make good.

Blocks of documents send each bucket of shingles what they hold once and get back the shared ones, so a shingle that a third of all documents have costs a row a block.  A candidate leaves its tree only if the parities
of both sets in ``BITS`` buckets allow it, as no more parities can differ than shingles: a large group of texts that are
alike, but not enough, gives few rows.  Parities in two to four times as many buckets as the set has shingles (``odd_buckets``) then settle most pairs
before any text is fetched: ``BITS`` of them tell long texts apart no more.  What is left is compared by the shingles themselves, not by hashes.

Defined results: words as for the fingerprint; a text of fewer words than a shingle is one shingle; null and empty
texts are copies of each other.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from math import ceil

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netknn.llm.bktree import near_in_shards
from netknn.llm.caches import claim
from netknn.operators.components import components
from netknn.plans.session import bound_batches, clear_shuffles, cut, drop

SAMPLE, COMMON, EPS = 5000, 200_000, 1e-9
BITS = 512
MOST_BITS = 1 << 16  # of the parities that pairs are tested by before their texts are fetched
RADIUS = 28  # bits of two fingerprints that may differ
BLOCK_TEXTS = 4096
#: As many wanted texts may be named to every worker; more are joined by shuffles.
WANTED = 200_000


def text_key(text_col: str = "text") -> Column:
    """16 bytes that stand for a text; null is like the empty text."""
    return F.unhex(F.md5(F.coalesce(F.col(text_col), F.lit("")).cast("binary")))


def _words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def shingles(text: str | None, size: int = 5) -> set[bytes]:
    words = _words(text)
    size = min(size, len(words))
    return set(map(b" ".join, zip(*(words[i:] for i in range(size)), strict=False)))


def alike(a: set[bytes], b: set[bytes], similarity: float) -> bool:
    """Jaccard similarity of at least ``similarity``; two empty sets are alike."""
    if min(len(a), len(b)) < similarity * max(len(a), len(b)) - EPS:
        return False
    both = len(a & b)
    return both >= similarity * (len(a) + len(b) - both) - EPS


def share_apart(similarity: float) -> float:
    """The largest share of both sets' sizes together that can be in one set alone."""
    return (1 - similarity) / (1 + similarity)


def _hashes(text: str | None, size: int, seed: int) -> np.ndarray:
    hashed = xxhash.xxh64_intdigest
    found = shingles(text, size)
    # Of shingles with one hash (none in practice) all count, so that sizes stay those of the sets.
    return np.sort(np.fromiter((hashed(s, seed) for s in found), dtype="<u8", count=len(found)))


def odd_buckets(hashes: np.ndarray, most: int | None = None) -> bytes:
    """Parities of a set's hashes in a power of two of buckets, two to four times as many as hashes where ``BITS`` and ``most`` allow."""
    bits = BITS
    while bits < 2 * len(hashes) and bits < (most or MOST_BITS):
        bits *= 2
    return np.packbits((np.bincount((hashes % bits).astype(np.int64), minlength=bits) & 1).astype(np.uint8)).tobytes()


def apart_at_least(a: bytes, b: bytes) -> int:
    """Buckets in which two parities differ, in the smaller number of buckets: no more than the sets' shingles that only one of them has."""
    x, y = (np.frombuffer(p, dtype=np.uint8) for p in sorted((a, b), key=len))
    return int(np.bitwise_count(np.bitwise_xor.reduce(y.reshape(-1, len(x)), axis=0) ^ x).sum())


def _common(docs: DataFrame, size: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the shingles that several sampled documents have, ascending, and in how many."""
    sample = docs.where(F.pmod(F.xxhash64("text"), F.lit(max(1, docs.count() // SAMPLE))) == 0).select("text").distinct()

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for text in batch["text"]:
                yield pd.DataFrame({"h": _hashes(text, size, seed).view(np.int64)})

    often = sample.mapInPandas(run, "h long").groupBy("h").count().where("count > 2").orderBy(F.desc("count"), "h").limit(COMMON)
    found = often.toPandas()
    values = found["h"].to_numpy(np.int64).view(np.uint64)
    order = np.argsort(values)
    return values[order], found["count"].to_numpy(np.int64)[order]


def _prefixes(docs: DataFrame, size: int, similarity: float, seed: int) -> DataFrame:
    """(key, n, prefix, fp, parity, odd) of every text: number of shingles, hashes of the first of them, fingerprint, parities of all in ``BITS`` and in more buckets."""
    held = docs.sparkSession.sparkContext.broadcast(_common(docs, size, seed))

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        claim("near_copies")
        values, counts = held.value
        for batch in batches:
            out = []
            for key, text in zip(batch["key"], batch["text"]):
                found = _hashes(text, size, seed)
                n = len(found)
                ones = np.zeros(64, dtype=np.int64)
                for lo in range(0, n, 1 << 14):
                    ones += np.unpackbits(found[lo : lo + (1 << 14)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
                fp = int(np.packbits(2 * ones > n, bitorder="little").view("<i8")[0]) if n else 0
                parity, odd = odd_buckets(found, BITS), odd_buckets(found)
                if n and len(values):
                    at = np.minimum(np.searchsorted(values, found), len(values) - 1)
                    found = found[np.lexsort((found, np.where(values[at] == found, counts[at], 0)))]
                # Texts without words meet each other at one made-up hash.
                prefix = found[: n - ceil(similarity * n - EPS) + 1] if n else np.zeros(1, dtype="<u8")
                out.append((key, n, prefix.tobytes(), fp, parity, odd))
            yield pd.DataFrame(out, columns=["key", "n", "prefix", "fp", "parity", "odd"])

    return docs.mapInPandas(run, "key binary, n int, prefix binary, fp long, parity binary, odd binary")


def _shards(first: DataFrame) -> DataFrame:
    """(h, node, size) for every shingle that ``size`` texts, two or more, have among their first, and each of these."""
    parts = int(first.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    blocks = max(parts, -(-first.count() // BLOCK_TEXTS))
    buckets = max(parts, blocks // 16)
    laid = first.select("node", "prefix", F.pmod(F.xxhash64("node"), F.lit(blocks)).cast("int").alias("block")).repartition(parts, "block")

    def flat(block: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
        """Hashes with their nodes, ordered by hash and then node."""
        block = block.sort_values("node")
        prefixes = [np.frombuffer(p, dtype="<u8") for p in block["prefix"]]
        h = np.concatenate(prefixes)
        node = np.repeat(block["node"].to_numpy(np.int64), [len(p) for p in prefixes])
        order = np.argsort(h, kind="stable")
        return h[order], node[order]

    def send(block: pd.DataFrame) -> pd.DataFrame:
        h, _ = flat(block)
        h, counts = np.unique(h, return_counts=True)
        bucket = (h >> np.uint64(40)).astype(np.int64) % buckets
        order = np.argsort(bucket, kind="stable")
        ends = np.searchsorted(bucket[order], np.arange(buckets + 1))
        number = int(block["block"].iloc[0])
        rows = []
        for k in np.flatnonzero(np.diff(ends)).tolist():
            at = order[ends[k] : ends[k + 1]]
            rows.append((k, number, h[at].tobytes(), counts[at].astype("<i4").tobytes()))
        return pd.DataFrame(rows, columns=["bucket", "block", "h", "counts"])

    def meet(bucket: pd.DataFrame) -> pd.DataFrame:
        hashes = [np.frombuffer(x, dtype="<u8") for x in bucket["h"]]
        counts = np.concatenate([np.frombuffer(x, dtype="<i4") for x in bucket["counts"]])
        h, which = np.unique(np.concatenate(hashes), return_inverse=True)
        size = np.bincount(which, weights=counts).astype(np.int64)
        rows, at = [], 0
        for block, mine in zip(bucket["block"], hashes, strict=True):
            here = size[which[at : at + len(mine)]]
            at += len(mine)
            some = here > 1
            if some.any():
                rows.append((block, mine[some].tobytes(), here[some].tobytes()))
        return pd.DataFrame(rows, columns=["block", "h", "size"])

    def settle(block: pd.DataFrame, back: pd.DataFrame) -> pd.DataFrame:
        if not len(block) or not len(back):
            return pd.DataFrame({c: pd.array([], dtype="int64") for c in ("h", "node", "size")})
        known = np.concatenate([np.frombuffer(x, dtype="<u8") for x in back["h"]])
        size = np.concatenate([np.frombuffer(x, dtype=np.int64) for x in back["size"]])
        order = np.argsort(known)
        known, size = known[order], size[order]
        h, node = flat(block)
        at = np.minimum(np.searchsorted(known, h), len(known) - 1)
        some = known[at] == h
        return pd.DataFrame({"h": h[some].view(np.int64), "node": node[some], "size": size[at[some]]})

    sent = laid.groupBy("block").applyInPandas(send, "bucket int, block int, h binary, counts binary")
    back = sent.repartition(parts, "bucket").groupBy("bucket").applyInPandas(meet, "block int, h binary, size binary")
    return laid.groupBy("block").cogroup(back.repartition(parts, "block").groupBy("block")).applyInPandas(settle, "h long, node long, size long")


def _verified(pairs: DataFrame, docs: DataFrame, first: DataFrame, size: int, similarity: float) -> DataFrame:
    """Those of ``pairs(a, b)`` whose texts are alike."""

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        claim("near_copies")
        last, mine = None, set()
        for batch in batches:
            out = []
            for a, b, text, other in zip(batch["a"].tolist(), batch["b"].tolist(), batch["ta"], batch["tb"]):
                if a != last:
                    last, mine = a, shingles(text, size)
                if alike(mine, shingles(other, size), similarity):
                    out.append((a, b))
            yield pd.DataFrame(out, columns=["a", "b"])

    def likely(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        share = share_apart(similarity)
        for batch in batches:
            columns = zip(batch["a"].tolist(), batch["b"].tolist(), batch["na"].tolist(), batch["nb"].tolist(), batch["oa"], batch["ob"])
            out = [(a, b) for a, b, na, nb, oa, ob in columns if apart_at_least(oa, ob) <= (na + nb) * share + EPS]
            yield pd.DataFrame(out, columns=["a", "b"])

    p, q = (first.select(F.col("node").alias(c), F.col("n").alias(f"n{c}"), F.col("odd").alias(f"o{c}")) for c in "ab")
    near_in_size = F.least("na", "nb") >= F.greatest("na", "nb") * similarity - EPS
    pairs = cut(pairs.join(p, "a").join(q, "b").where(near_in_size).select("a", "b", "na", "nb", "oa", "ob").mapInPandas(likely, "a long, b long"))
    nodes = pairs.select(F.col("a").alias("node")).unionAll(pairs.select(F.col("b").alias("node"))).distinct()
    wanted = cut(nodes.join(first.select("node", "key"), "node"))
    few = wanted.count() <= WANTED
    texts = cut(docs.join(F.broadcast(wanted) if few else wanted, "key").groupBy("node").agg(F.first("text").alias("text")))
    a, b = texts.select(F.col("node").alias("a"), F.col("text").alias("ta")), texts.select(F.col("node").alias("b"), F.col("text").alias("tb"))
    links = cut(pairs.join(b, "b").join(a, "a").select("a", "b", "ta", "tb").mapInPandas(run, "a long, b long"))
    drop(pairs, wanted, texts)
    return links


def copy_groups(docs: DataFrame, *, shingle: int = 5, similarity: float = 0.8, seed: int = 42, text_col: str = "text") -> DataFrame:
    """(key, component) for every distinct text: its ``text_key`` and the number of the group that links of at least ``similarity`` connect."""
    bound_batches(docs.sparkSession)
    docs = docs.select(text_key(text_col).alias("key"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    first = _prefixes(docs, shingle, similarity, seed).groupBy("key").agg(*[F.first(c).alias(c) for c in ("n", "prefix", "fp", "parity", "odd")])
    first = cut(first.withColumn("node", F.monotonically_increasing_id()))  # numbers stay as they are once written
    clear_shuffles(docs.sparkSession)
    sketch = first.select("node", "n", "fp", "parity")
    met = cut(_shards(first))
    clear_shuffles(docs.sparkSession)
    limits = {"radius": RADIUS, "share": share_apart(similarity) + EPS}
    tested = cut(near_in_shards(met.join(sketch, "node").withColumn("g", F.col("node")), nearest=True, **limits).distinct())
    links = _verified(tested, docs, first, shingle, similarity)
    groups = components(links).withColumnRenamed("node", "_node")
    placed = met.join(groups, met["node"] == groups["_node"], "left").withColumn("g", F.coalesce("component", "node"))
    split = placed.groupBy("h").agg(F.min("g").alias("_least"), F.max("g").alias("_most")).where("_least <> _most")
    near = cut(near_in_shards(placed.join(split, "h").join(sketch, "node"), **limits).distinct())
    drop(met)
    more = _verified(near.join(tested, ["a", "b"], "left_anti"), docs, first, shingle, similarity)
    drop(tested, near)
    groups = components(links.unionAll(more)).withColumnRenamed("node", "_node")
    return first.join(groups, first["node"] == groups["_node"], "left").select("key", F.coalesce("component", "node").alias("component"))
