import random

import corpus_pipeline

from netknn.llm import near_copies, simhash

SCHEMA = "doc_id long, text string, lang string"


def plain_set(text):
    words = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "").encode().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def plain_survivors(rows):
    sets = [plain_set(t) for _, t, _ in rows]
    group = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = group[i], group[j]
                group = [min(a, b) if g in (a, b) else g for g in group]
    return {min(rows[i][0] for i in range(len(rows)) if group[i] == g) for g in set(group)}


def planted(rnd):
    words = [f"w{i}" for i in range(400)] + ["É", "Ab", "AB"]
    line = [rnd.choice(words) for _ in range(12)]
    texts = []
    for i in range(40):
        base = [rnd.choice(words) for _ in range(rnd.choice([3, 8, 30, 64, 150]))] + (line if i % 3 == 0 else [])
        texts.append(base)
        for _ in range(rnd.choice([0, 1, 3])):
            copy = list(base)
            for _ in range(rnd.choice([0, 1, 1, 2, 5])):
                copy[rnd.choice([0, len(copy) - 1, rnd.randrange(len(copy))])] = rnd.choice(words)
            texts.append(copy)
    # A chain: neighbours are alike, its ends are not.
    chain = [rnd.choice(words) for _ in range(120)]
    texts += [chain[10 * k : 10 * k + 90] for k in range(4)]
    rows = [(i, rnd.choice([" ", "\n", " \t "]).join(t), "en") for i, t in enumerate(texts)]
    rnd.shuffle(rows)
    return rows + [(1000, None, None), (1001, " \n", "en"), (1002, "many words " * 5000, "en")]


def test_stage_against_brute_force(spark):
    rows = planted(random.Random(11))
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    kept = dict(corpus_pipeline.STAGES)["simhash_near_dedup"](spark, docs, "")
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} == plain_survivors(rows) != {r[0] for r in rows}


def test_first_word_changed(spark):
    rnd = random.Random(3)
    base = [f"v{rnd.randrange(900)}" for _ in range(64)]
    docs = spark.createDataFrame([(2, " ".join(base), "en"), (56, " ".join(["other", *base[1:]]), "en")], SCHEMA)
    assert [r["doc_id"] for r in dict(corpus_pipeline.STAGES)["simhash_near_dedup"](spark, docs, "").collect()] == [2]


def test_order_of_shingles_only_steers(spark, monkeypatch):
    """Whatever is known of frequent shingles, groups are the same, and empty input has none."""
    rows = spark.createDataFrame(planted(random.Random(4)), SCHEMA)

    def kept():
        return sorted(r["doc_id"] for r in simhash.keep_one(rows, similarity=0.8, shingle=5).collect())

    with_order = kept()
    monkeypatch.setattr(near_copies, "COMMON", 0)
    monkeypatch.setattr(near_copies, "WANTED", 0)
    assert kept() == with_order
    assert near_copies.copy_groups(rows.limit(0)).count() == 0


def test_null_and_repeated_ids(spark):
    own = [" ".join(f"{c}{i}" for i in range(30)) for c in "abcd"]
    rows = [(None, own[0], "en"), (None, own[1], "en"), (7, own[1], "en"), (8, own[2], "en"), (8, own[2], "en"), (8, own[2].upper(), "de"), (8, own[3], "en")]
    docs = spark.createDataFrame(rows, SCHEMA)
    for kept in (dict(corpus_pipeline.STAGES)["simhash_near_dedup"](spark, docs, ""), simhash.keep_one(docs)):
        found = [(r["doc_id"], r["text"][0]) for r in kept.collect()]
        assert sorted(found, key=str) == sorted([(None, "a"), (7, "b"), (8, "c"), (8, "d")], key=str)


def test_wide_parities_drop_long_pairs_and_no_copy():
    """Long texts that are half alike are settled without their texts, which ``BITS`` buckets can't do; copies never are."""
    rnd = random.Random(8)
    for n, m in ((3000, 3000), (900, 1100), (5, 5), (40_000, 40_000)):
        a = rnd.sample(range(1, 1 << 60), n)
        half = a[: n // 2] + rnd.sample(range(1, 1 << 60), m - n // 2)
        kept = n * 9 // 10 if m == n else n
        near = a[:kept] + rnd.sample(range(1, 1 << 60), m - kept)
        most = near_copies.share_apart(0.8) * (n + m)
        odd = {name: near_copies.odd_buckets(near_copies.np.array(x, dtype="<u8")) for name, x in (("a", a), ("half", half), ("near", near))}
        for name, x in (("half", half), ("near", near)):
            assert near_copies.apart_at_least(odd["a"], odd[name]) <= len(set(a) ^ set(x))
        if 500 < n < 20_000:
            assert near_copies.apart_at_least(odd["a"], odd["half"]) > most
            assert near_copies.apart_at_least(near_copies.odd_buckets(near_copies.np.array(a, dtype="<u8"), 512), near_copies.odd_buckets(near_copies.np.array(half, dtype="<u8"), 512)) <= most or n < 2000
