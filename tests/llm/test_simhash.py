import random

import xxhash
from pyspark.sql import types as T

from netknn.llm import simhash
from netknn.llm.bktree import Forest

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("fp", T.StringType())])


def plain_fingerprint(text):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").encode().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [b" ".join(words)]
    hashes = [xxhash.xxh64(s, seed=42).intdigest() for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_groups(fps):
    ids = sorted(fps)
    group = {i: i for i in ids}
    changed = True
    while changed:
        changed = False
        for i in ids:
            for j in ids:
                if (fps[i] ^ fps[j]).bit_count() <= 3 and group[i] != group[j]:
                    group[i] = group[j] = min(group[i], group[j])
                    changed = True
    return group


def test_against_brute_force(spark):
    rnd = random.Random(5)
    words = [f"w{i}" for i in range(300)] + ["É", "Ab", "AB"]
    rows = []
    for i in range(60):
        base = [rnd.choice(words) for _ in range(rnd.randint(0, 60))]
        for k in range(rnd.choice([1, 1, 2, 4])):
            copy = list(base)
            if copy and k:
                copy[rnd.randrange(len(copy))] = rnd.choice(words)
            rows.append((len(rows) * 3 + 1, rnd.choice([" ", "\n", " \t "]).join(copy), "x"))
    rows += [(900, None, None), (901, "", "x"), (902, " \n ", "x"), (903, "one", "x"), (903, "one", "x"), (904, "many words " * 20000, "x")]
    got = simhash.near_duplicates(spark.createDataFrame(rows, SCHEMA).repartition(3)).collect()
    assert len(got) == len(rows)
    fps = {i: plain_fingerprint(t) for i, t, _ in rows}
    groups = plain_groups(fps)
    for r in got:
        assert int(r["fingerprint"], 16) == fps[r["doc_id"]] and len(r["fingerprint"]) == 16
        assert r["component_id"] == groups[r["doc_id"]]
    kept = simhash.keep_one(spark.createDataFrame(rows, SCHEMA))
    assert kept.columns == ["doc_id", "text", "fp"]
    assert {r["doc_id"] for r in kept.collect()} == set(groups.values())
    assert simhash.near_duplicates(spark.createDataFrame([], SCHEMA)).count() == 0


def test_large_shards_are_dealt_into_trees(spark):
    rnd = random.Random(2)
    centre = rnd.getrandbits(64)
    values = {centre}
    while len(values) < 300:
        v = centre
        for _ in range(rnd.randint(1, 4)):
            v ^= 1 << rnd.randrange(64)
        values.add(v)
    values |= {rnd.getrandbits(64) for _ in range(300)}
    signed = [(v - (1 << 64) if v >> 63 else v,) for v in values]
    links = simhash.link_forest(spark.createDataFrame(signed, "fp long"), tree_limit=20, broadcast_limit=150).collect()
    forest = Forest()
    mask = (1 << 64) - 1
    for r in links:
        assert ((r["a"] & mask) ^ (r["b"] & mask)).bit_count() <= 3
        forest.join(r["a"] & mask, r["b"] & mask)
    want = Forest()
    ordered = sorted(values)
    for i, a in enumerate(ordered):
        for b in ordered[i + 1 :]:
            if (a ^ b).bit_count() <= 3:
                want.join(a, b)
    assert [forest.find(v) for v in ordered] == [want.find(v) for v in ordered]


def test_masks_keep_every_near_pair():
    rnd = random.Random(9)
    for n in (10, 10**6, 10**8, 10**10):
        masks = simhash.shard_masks(n, 3)
        for _ in range(200):
            a = rnd.getrandbits(64)
            b = a
            for _ in range(3):
                b ^= 1 << rnd.randrange(64)
            assert any(a & m == b & m for m in masks)
