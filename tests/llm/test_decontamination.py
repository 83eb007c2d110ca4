import random

import pytest

from sharedclust.llm import decontamination
from sharedclust.llm.decontamination import contaminated_documents, contamination
from sharedclust.llm.queries import QUERIES

VOCABULARY = [f"w{i}" for i in range(400)] + ["the", "of", "and"] * 40


def made(seed=1):
    rng = random.Random(seed)
    word = lambda: rng.choice(VOCABULARY)
    items = {i: [word() for _ in range(rng.choice([5, 6, 8, 12, 25, 40]))] for i in range(30)}
    docs, leaks = {}, {}
    for d in range(240):
        words, held = [word() for _ in range(rng.randrange(0, 120))], set()
        if d % 3 == 0:
            i = rng.randrange(30)
            copy = list(items[i])
            for _ in range(len(copy) // 12):
                copy[rng.randrange(len(copy))] = "changed"
            at = rng.randrange(len(words) + 1)
            words[at:at] = copy
            held = {i}
        docs[d], leaks[d] = " ".join(words), held
    return {i: " ".join(w) for i, w in items.items()}, docs, leaks


@pytest.mark.parametrize("most", [1_000_000, 0])
def test_planted_passages(spark, most, monkeypatch):
    monkeypatch.setattr(decontamination, "MAX_BROADCAST", most)
    items, docs, leaks = made()
    frame = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    bench = spark.createDataFrame(list(items.items()), "item_id long, text string")
    got = {d: set() for d in docs}
    for r in contamination(frame, bench).collect():
        got[r.id].add(r.item)
    assert got == leaks


def most_equal(n):
    """The most words of n that can be equal although no seed fits anywhere; by the last words alone."""
    best, span = {"": 0}, max(map(len, decontamination.SEEDS))
    for _ in range(n):
        new = {}
        for before, count in best.items():
            for c in "01":
                now = before + c
                if not any(len(now) >= len(m) and all(k == "0" or x == "1" for k, x in zip(m, now[-len(m) :], strict=True)) for m in decontamination.SEEDS):
                    new[now[1 - span :]] = max(new.get(now[1 - span :], 0), count + int(c))
        best = new
    return max(best.values())


def test_seeds_fit_whatever_is_substituted():
    assert [n for n in range(decontamination.LEAST_WORDS, 80) if most_equal(n) >= -(-7 * n // 10)] == []


def laid_over(text, item):
    """The largest share of the item's words that lie over equal words, at any offset."""
    text, item = text.split(), item.split()
    return max((sum(0 <= g + k < len(text) and text[g + k] == w for k, w in enumerate(item)) for g in range(-len(item), len(text))), default=0) / len(item)


@pytest.mark.parametrize("most", [1_000_000, 0])
def test_substituted_items_equal_laying_over_everywhere(spark, most, monkeypatch):
    monkeypatch.setattr(decontamination, "MAX_BROADCAST", most)
    rng = random.Random(3)
    items = {n: " ".join(f"i{n}x{k}" for k in range(n)) for n in range(5, 25)}
    docs = {0: " ".join("changed" if k in (0, 5, 10) else f"i15x{k}" for k in range(15))}
    for n, item in items.items():
        for _ in range(25):
            words = item.split()
            for k in rng.sample(range(n), rng.choice([3 * n // 10, 3 * n // 10, 3 * n // 10 + 1])):
                words[k] = "changed"
            docs[len(docs)] = " ".join(["before"] * rng.randrange(3) + words + ["after"] * rng.randrange(3))
    want = {(d, i) for d, text in docs.items() for i, item in items.items() if laid_over(text, item) >= decontamination.SHARE}
    frame = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    got = contamination(frame, spark.createDataFrame(list(items.items()), "item_id long, text string")).collect()
    assert want - {(r.id, r.item) for r in got} == set() and (0, 15) in want
    assert all(round(r.share, 6) == round(laid_over(docs[r.id], items[r.item]), 6) for r in got)


def test_a_repeated_part_counts_once(spark):
    item = [f"i{k}" for k in range(20)]
    docs = {
        1: item[:8] + ["between"] * 5 + item[:8],
        2: item[:9] + ["between"] + item[9:],
        3: item[:18] + ["between"] + item[:18],
    }
    frame = spark.createDataFrame([(d, " ".join(w)) for d, w in docs.items()], "doc_id long, text string")
    got = contamination(frame, spark.createDataFrame([(7, " ".join(item))], "item_id long, text string")).collect()
    assert {r.id: r.share for r in got} == {2: 1.0, 3: 0.9}


def test_repeated_items_and_items_with_two_texts(spark):
    one, two = (" ".join(f"{x}{k}" for k in range(12)) for x in "ab")
    bench = spark.createDataFrame([(1, one), (1, one), (1, two), (2, one), (None, two)], "item_id long, text string")
    docs = spark.createDataFrame([(1, one), (2, f"x {two} y"), (3, one[:20] + " " + two[:20])], "doc_id long, text string")
    got = sorted((r.id, r.item, r.share) for r in contamination(docs, bench).where("item is not null").collect())
    assert got == [(1, 1, 1.0), (1, 2, 1.0), (2, 1, 1.0)]
    rows = {r.id: r for r in contaminated_documents(docs, bench.where("item_id is not null")).collect()}
    assert (rows[1].n_items, rows[2].n_items, rows[3].contaminated) == (2, 1, False)


def test_query_finds_whole_items(spark, sf, texts):
    bench = {r.item_id: r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()}
    rows = {r.doc_id: r for r in QUERIES["op10_decontamination"](spark, sf).collect()}
    assert set(rows) == set(texts)
    for i, t in texts.items():
        if any(b in (t or "") for b in bench.values()):
            assert rows[i].contaminated and rows[i].n_items >= 1
    assert sum(r.contaminated for r in rows.values()) < 0.2 * len(rows)


def test_odd_rows(spark, odd, none):
    bench = spark.createDataFrame([(1, "same words here again and again and again"), (2, None), (3, ""), (4, "too few words")], "item_id long, text string")
    rows = contaminated_documents(odd, bench).collect()
    assert len(rows) == odd.count()
    assert {r.id for r in rows if r.contaminated} == {4, 5}
    assert contaminated_documents(none, bench).collect() == []
    assert contaminated_documents(odd, bench.limit(0)).where("contaminated").count() == 0
