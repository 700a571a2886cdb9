"""Near-duplicate documents by SimHash fingerprints, linked through sharded BK-trees.

Fingerprint: a bit is set where more than half of the document's word-shingle hashes
have it set.  Only distinct fingerprints are compared.  Two 64-bit values that differ in at most
``radius`` bits agree wholly on some choice of blocks (pigeonhole), so each fingerprint goes
to one shard for each choice, keyed by the bits of these blocks; the number of blocks in
a choice follows the number of fingerprints, which keeps the usual shard small at any size.
In a shard a BK-tree holds the fingerprints, children keyed by their Hamming distance
to the parent, and every fingerprint of the shard follows only the edges within the radius.

A shard that one tree of ``tree_limit`` values holds is searched while its tree grows, in the task that the shard falls to.  The trees
of larger shards are broadcast, some ``broadcast_limit`` values at a time, and their shards' values
stream by them where they lie, so that no task holds a large shard and none is copied for its trees.
A tree gives a spanning forest of its links: a group of n alike values has at most n rows for each tree and one for each that it joins.

Defined results: null and empty texts have fingerprint zero and are linked like any other;
repeated rows share one fingerprint; of ties the smallest id names the group.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from itertools import combinations
from math import ceil, comb, log2

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netknn.llm.bktree import BITS, LOW, BKTree, Forest
from netknn.llm.caches import claim
from netknn.llm.carry import travelling
from netknn.llm.near_copies import copy_groups, text_key
from netknn.operators.components import components
from netknn.plans.session import bound_batches, cut


def fingerprint(text: str | None, *, shingle: int = 3, seed: int = 42) -> int:
    """Unsigned 64-bit SimHash of a text; ASCII letters are lower-cased, words end at ASCII white space."""
    claim("simhash")
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    size = min(shingle, len(words))
    n = len(words) - size + 1
    join, hashed = b" ".join, xxhash.xxh64_intdigest
    shingles = map(join, zip(*(words[i:] for i in range(size)), strict=False))
    ones = np.zeros(BITS, dtype=np.int64)
    values = np.fromiter((hashed(s, seed) for s in shingles), dtype="<u8", count=n)
    for at in range(0, n, 1 << 16):
        block = values[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(block, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, *, shingle: int = 3, seed: int = 42, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long with the same bits."""
    doc, way, kind = travelling(docs, id_col)

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            found = np.array([fingerprint(t, shingle=shingle, seed=seed) for t in batch["text"]], dtype=np.uint64)
            yield pd.DataFrame({"id": batch["id"], "fp": found.view(np.int64)})

    out = docs.select(doc.alias("id"), docs[text_col].alias("text")).mapInPandas(run, f"id {way}, fp long")
    return out.select(out["id"].cast(kind).alias(id_col), "fp")


def shard_masks(n: int, radius: int, usual: int = 16) -> list[int]:
    """Bit masks such that values within ``radius`` bits agree on at least one of them.

    The 64 bits fall into ``radius + r`` blocks; a mask is the union of ``r`` of them.
    ``r`` is the least for which a mask has bits enough to bring evenly spread values down to ``usual`` a shard.
    """
    for r in range(1, 9):
        blocks = radius + r
        if r == 8 or r * (BITS // blocks) >= log2(max(n, 1) / usual):
            break
    borders = [BITS * k // blocks for k in range(blocks + 1)]
    block = [((1 << (hi - lo)) - 1) << lo for lo, hi in zip(borders, borders[1:])]
    masks = [sum(c) for c in combinations(block, r)]
    assert len(masks) == comb(blocks, r)
    return masks


def _linked(tree: BKTree, forest: Forest, value: int, radius: int) -> Iterator[tuple[int, int]]:
    """Links of ``value`` that span, with the tree's own, all its links: one, and each that joins two parts of the tree."""
    first = None
    for q in tree.within(value, radius):
        if q != value:
            if first is None:
                first = q
                yield value, q
            elif forest.join(first, q):
                yield value, q


def link_forest(values: DataFrame, *, radius: int = 3, tree_limit: int = 2048, broadcast_limit: int = 1 << 18) -> DataFrame:
    """(a, b): links of ``values(fp)``, distinct longs, that span the same components as all links within ``radius``."""
    spark = values.sparkSession
    n = values.count()
    masks = [int(np.array(m, dtype=np.uint64).view(np.int64)) for m in shard_masks(n, radius)]
    keyed = values.select(
        "fp",
        F.explode(F.array(*[F.struct(F.lit(k).alias("mask"), F.col("fp").bitwiseAND(F.lit(m)).alias("bits")) for k, m in enumerate(masks)])).alias("s"),
    ).select("fp", "s.mask", "s.bits")
    # Only shards of two or more matter.
    sizes = keyed.groupBy("mask", "bits").count().where("count > 1")
    held = cut(keyed.join(sizes, ["mask", "bits"]))

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        key, tree, forest = None, BKTree(), Forest()
        for batch in batches:
            out: list[tuple[int, int]] = []
            for mask, bits, fp in zip(batch["mask"].tolist(), batch["bits"].tolist(), batch["fp"].tolist()):
                if (mask, bits) != key:
                    key, tree, forest = (mask, bits), BKTree(), Forest()
                fp &= LOW
                out += _linked(tree, forest, fp, radius)
                tree.add(fp)
            yield _signed(out)

    small = held.where(F.col("count") <= tree_limit).select("mask", "bits", "fp")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    links = small.repartition(parts, "mask", "bits").sortWithinPartitions("mask", "bits").mapInPandas(run, "a long, b long")
    large = held.where(F.col("count") > tree_limit).select("mask", "bits", "fp")
    n_large = large.count()
    slices = ceil(n_large / broadcast_limit)
    for k in range(slices):
        mine = large.where(F.pmod(F.xxhash64("fp"), F.lit(slices)) == k)
        links = links.unionAll(_broadcast_trees(large, mine, radius, tree_limit))
    return links


def _broadcast_trees(probes: DataFrame, values: DataFrame, radius: int, tree_limit: int) -> DataFrame:
    """Links of ``probes`` with ``values``, about ``broadcast_limit`` rows of large shards, whose trees go to every worker."""
    shards: dict[tuple[int, int], list[int]] = {}
    for r in values.collect():
        shards.setdefault((r["mask"], r["bits"]), []).append(r["fp"] & LOW)
    shared = probes.sparkSession.sparkContext.broadcast({k: sorted(v) for k, v in shards.items()})

    def run(batches: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        trees: dict[tuple[int, int], list[tuple[BKTree, Forest]]] = {}
        for batch in batches:
            out: list[tuple[int, int]] = []
            for mask, bits, fp in zip(batch["mask"].tolist(), batch["bits"].tolist(), batch["fp"].tolist()):
                key = (mask, bits)
                if key not in trees:
                    own = shared.value.get(key, [])
                    trees[key] = [(BKTree(own[lo : lo + tree_limit]), Forest()) for lo in range(0, len(own), tree_limit)]
                for tree, forest in trees[key]:
                    out += _linked(tree, forest, fp & LOW, radius)
            yield _signed(out)

    return probes.mapInPandas(run, "a long, b long")


def _signed(pairs: list[tuple[int, int]]) -> pd.DataFrame:
    found = np.array(pairs, dtype=np.uint64).reshape(-1, 2).view(np.int64)
    return pd.DataFrame({"a": found[:, 0], "b": found[:, 1]})


def near_duplicates(
    docs: DataFrame, *, radius: int = 3, shingle: int = 3, seed: int = 42, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """One row for each document: doc_id, fingerprint (16 hex digits) and component_id, the smallest id of its group."""
    bound_batches(docs.sparkSession)
    marked = cut(fingerprints(docs, shingle=shingle, seed=seed, id_col=id_col, text_col=text_col))
    first = cut(marked.groupBy("fp").agg(F.min(id_col).alias("first")))
    links = cut(link_forest(first.select("fp"), radius=radius))
    a, b = first.select(F.col("fp").alias("a"), F.col("first").alias("fa")), first.select(F.col("fp").alias("b"), F.col("first").alias("fb"))
    named = links.join(a, "a").join(b, "b").select(F.col("fa").alias("a"), F.col("fb").alias("b"))
    groups = components(named)
    whole = first.join(groups, first["first"] == groups["node"], "left").select("fp", F.coalesce("component", "first").alias("component_id"))
    return marked.join(whole, "fp").select(
        id_col, F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def keep_one(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", similarity: float | None = None, **options) -> DataFrame:
    """One row of each near-duplicate group of ``docs``, the one with the smallest id; columns as they were.

    With ``similarity`` groups come from the exact Jaccard similarity of shingle sets (``near_copies``), else from fingerprints.
    A null id comes after all others, so such a row stays if its group has no other; of rows that
    repeat an id in one group a single one stays, and rows of different groups stay though their ids are equal.
    """
    marked = docs.select("*", text_key(text_col).alias("_key"))
    if similarity is None:
        texts = marked.groupBy("_key").agg(F.first(text_col).alias("text"))
        groups = near_duplicates(texts, id_col="_key", **options).select("_key", F.col("component_id").alias("_group"))
    else:
        groups = copy_groups(docs, similarity=similarity, text_col=text_col, **options).toDF("_key", "_group")
    ids = marked.groupBy(F.col(id_col).alias("_id"), "_key").agg(F.count("*").alias("_rows")).join(groups, "_key")
    least = ids.groupBy("_group").agg(F.min(F.struct(F.col("_id").isNull().alias("last"), "_id", "_key", "_rows")).alias("s"))
    kept = cut(least.select("s._id", F.col("s._key").alias("_kept"), "s._rows"))
    held = marked.join(kept, F.col(id_col).eqNullSafe(F.col("_id")) & (F.col("_key") == F.col("_kept")))
    # Only rows that repeat id and text have to meet.
    alike = Window.partitionBy("_id", "_key").orderBy(F.to_json(F.struct(*docs.columns)))
    single = held.where("_rows > 1").withColumn("_k", F.row_number().over(alike)).where("_k = 1")
    return held.where("_rows = 1").select(*docs.columns).unionAll(single.select(*docs.columns))
