import random
import re

import pytest

from sharedclust.llm import near_dedup, textkernel
from sharedclust.llm.near_dedup import near_duplicates
from sharedclust.llm.queries import QUERIES


def folded(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


def shingles(text, k):
    words = [w for w in re.split("[\x20\x09-\x0d]+", folded(text)) if w]
    if not words:
        return set()
    return {tuple(words[i : i + k]) for i in range(len(words) - k + 1)} if len(words) >= k else {tuple(words)}


def brute(texts, k, percent=80):
    sets = {i: shingles(t, k) for i, t in texts.items()}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            x, y = sets[a], sets[b]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                p, q = sorted((find(a), find(b)))
                root[q] = p
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_query_equals_brute_force(spark, sf, texts):
    want = brute(texts, 2)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in QUERIES["op7_near_duplicates"](spark, sf).collect()}
    assert got == want


def made_groups(seed):
    """Stars, chains and pairs around the threshold, many of them not linked to the smallest id."""
    rng = random.Random(seed)
    word = lambda: "w%d" % rng.randrange(5000)
    texts = {}
    for _ in range(12):
        base = [word() for _ in range(rng.choice([15, 60, 120]))]
        for _ in range(rng.randrange(2, 25)):
            copy = list(base)
            for _ in range(rng.randrange(0, max(2, len(base) // 12))):
                copy[rng.randrange(len(copy))] = word()
            texts[len(texts)] = " ".join(copy)
            if rng.random() < 0.3:
                base = copy
    ids = list(texts)
    rng.shuffle(ids)
    return dict(zip(ids, texts.values(), strict=True))


@pytest.mark.parametrize("k", [2, 5])
def test_made_groups_equal_brute_force(spark, k):
    texts = made_groups(k)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r.id: (r.n_shingles, r.component) for r in near_duplicates(docs, shingle=k).collect()}
    assert got == brute(texts, k)


def test_one_common_band_is_enough():
    import numpy as np
    import pyarrow as pa

    bands = np.arange(2 * near_dedup.BANDS).reshape(2, near_dedup.BANDS)
    bands[:, 7] = 1000
    table = pa.table(
        {
            "id": [1, 2],
            "component": [1, 2],
            "n": [100, 100],
            "bands": bands.tolist(),
            "sketch": [np.arange(100, dtype=np.uint32).tobytes()] * 2,
            "side": [0, 1],
        }
    )
    found = near_dedup._likely(80)((pa.scalar(1000), pa.scalar(0), pa.scalar(0)), table)
    assert found.to_pylist() == [{"a": 1, "b": 2}]


def bucket(spark, n):
    """One bucket of a group of near copies with two strays in a hundred."""
    return spark.range(n).selectExpr("1L key", "id", "if(id % 50 = 0, id, 1L) component")


def test_all_pairs_of_different_groups_meet(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "BLOCK", 16)
    dealt = near_dedup._deal(bucket(spark, 2000)).persist()
    pairs = dealt.alias("a").join(dealt.alias("b"), ["x", "y"]).where("a.id < b.id and a.component <> b.component and (a.side <> b.side or x < 0)")
    assert pairs.select("a.id", "b.id").distinct().count() == 40 * 1960 + 40 * 39 // 2
    dealt.unpersist()


def test_rows_dealt_grow_with_the_members(spark):
    made = {n: near_dedup._deal(bucket(spark, n)).count() for n in (1000, 2000, 4000, 8000)}
    assert made[8000] <= 11 * made[1000] and made[8000] <= 1.5 * 8000


def test_copies_and_strays_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "BLOCK", 16)
    rng = random.Random(3)
    base = [f"w{i}" for i in range(60)]
    texts = {}
    for i in range(300):
        copy = list(base)
        for _ in range(rng.choice([1, 1, 2, 2, 3]) if i % 12 else rng.choice([4, 5, 6, 7])):
            copy[rng.randrange(60)] = f"x{rng.randrange(9999)}"
        texts[i] = " ".join(copy)
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert {r.id: (r.n_shingles, r.component) for r in near_duplicates(docs).collect()} == brute(texts, 2)


def test_one_id_with_two_texts_is_one_node(spark):
    a, b, c = (" ".join(f"{x}{i}" for i in range(30)) for x in "abc")
    docs = spark.createDataFrame([(5, a), (5, b), (7, b + " more"), (9, a), (11, c)], "doc_id long, text string")
    got = {(r.id, r.component) for r in near_duplicates(docs).collect()}
    assert got == {(5, 5), (7, 5), (9, 5), (11, 11)}


def test_sets_beyond_the_sketch(spark, monkeypatch):
    """Sets of more hashes than a sketch holds are compared by sketch and verified in full."""
    monkeypatch.setattr(near_dedup, "SKETCH", 64)
    monkeypatch.setattr(near_dedup, "SURE", 43)  # no pair is settled before the buckets are compared
    texts = {i: t + " " + " ".join(f"tail{j}" for j in range(200)) for i, t in made_groups(8).items()}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    assert {r.id: (r.n_shingles, r.component) for r in near_duplicates(docs).collect()} == brute(texts, 2)


def test_odd_rows(odd, none):
    got = sorted(((r.id, r.n_shingles, r.component) for r in near_duplicates(odd).collect()), key=str)
    by_id = {r[0]: r[1:] for r in got}
    assert len(got) == odd.count()
    assert by_id[1] == (0, 1) and by_id[2] == (0, 2) and by_id[3] == (0, 3)
    assert by_id[4] == by_id[5] == (5, 4)
    assert by_id[6] == by_id[7] == (1, 6)
    assert by_id[8] == (1, 8)
    assert by_id[None][1] is None
    assert near_duplicates(none).collect() == []


def test_signature_agreement_estimates_similarity():
    import numpy as np

    rng = np.random.default_rng(5)
    errors = []
    for _ in range(40):
        both = rng.integers(0, 2**63, 160).astype(np.uint64)
        own = rng.integers(0, 2**63, 40).astype(np.uint64)
        a, b = np.concatenate((both, own[:20])), np.concatenate((both, own[20:]))
        signed = textkernel.rank_signatures(np.concatenate((a, b)), np.repeat([0, 1], 180), 2, 211)
        errors.append((signed[0] == signed[1]).mean() - 0.8)
    assert abs(np.mean(errors)) < 0.01 and np.std(errors) < 0.04
