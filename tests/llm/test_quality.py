import random
import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from sharedclust.llm.quality_rules import STATISTICS, learn, quality_verdicts, verdict, with_statistics
from sharedclust.llm.queries import QUERIES
from sharedclust.llm.weak_quality import estimate, weak_quality


def brute(text):
    text = text or ""
    words = [w for w in re.split("[\x20\x09-\x0d]+", text) if w]
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    times = Counter(windows)
    covered = {i + k for i, w in enumerate(windows) if times[w] > 1 for k in range(3)}
    lines = [x for x in text.split("\n") if re.search("[^\x20\x09-\x0d]", x)]
    failed = len(words) < 50 or 100 * len(covered) > 50 * len(words)
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(covered), failed


def test_query_equals_brute_force(spark, sf, texts):
    rows = QUERIES["op3_quality_rules"](spark, sf).collect()
    assert len(rows) == len(texts)
    for r in rows:
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == brute(texts[r.doc_id]), r.doc_id
        assert not (r.base_failed and r.kept)


def test_made_texts(spark):
    rng = random.Random(2)
    parts = ["a", "b", "c", " ", "  ", "\n", "\n\n", "\t", "é", "#", "|x", " ", "a b c ", "x y z\n"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randrange(0, 60))) for _ in range(1500)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in with_statistics(docs, "doc_id", "text").collect():
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == brute(texts[r.id])[:5], repr(texts[r.id])


def test_rules_find_planted_conjunction(spark):
    rng = random.Random(1)
    rows = []
    for i in range(3000):
        x = [rng.random() for _ in STATISTICS]
        rows.append((i, *x, (x[2] > 0.8) or (x[6] > 0.7 and x[4] <= 0.4)))
    frame = spark.createDataFrame(rows, "id long, " + ", ".join(f"{s} double" for s in STATISTICS) + ", bad boolean").cache()
    rules = learn(frame)
    judged = frame.withColumn("rejected", verdict(rules) > 0)
    assert judged.where("rejected <> bad").count() < 0.04 * len(rows), rules
    assert learn(frame.where("not bad")) == []


@pytest.fixture(scope="module")
def labelled(spark):
    return {r.doc_id: r.quality for r in spark.read.parquet("/root/testdata/sf0.01/labels.parquet").collect()}


def test_verdicts_agree_with_labels(spark, labelled):
    rows = [r for r in QUERIES["op3_quality_rules"](spark, "/root/testdata/sf0.01").collect() if not r.base_failed and r.doc_id in labelled]
    assert sum(not r.kept for r in rows if labelled[r.doc_id] == 1) <= 0.04 * len(rows)
    bad = [r for r in rows if labelled[r.doc_id] == 0]
    assert sum(not r.kept for r in bad) >= 0.5 * len(bad)


def test_rules_hold_on_rows_that_taught_nothing(spark):
    sf = "/root/testdata/sf0.1"
    labels = spark.read.parquet(f"{sf}/labels.parquet").where("quality is not null")
    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(5)) == 0
    rows = quality_verdicts(spark.read.parquet(f"{sf}/documents.parquet"), labels.where(~held))
    judged = rows.where("not base_failed").join(labels.where(held).withColumnRenamed("doc_id", "id"), "id").select("kept", "quality").collect()
    good, bad = ([r.kept for r in judged if r.quality == q] for q in (1, 0))
    print("held-out rules", len(good), sum(good) / len(good), len(bad), 1 - sum(bad) / len(bad))
    assert sum(good) >= 0.97 * len(good) and sum(bad) <= 0.4 * len(bad)


def test_weak_scores_agree_with_labels(spark, labelled):
    rows = [r for r in QUERIES["op4_weak_quality"](spark, "/root/testdata/sf0.01").collect() if r.doc_id in labelled]
    good, bad = ([r.score for r in rows if labelled[r.doc_id] == q] for q in (1, 0))
    wins = sum((g > b) + 0.5 * (g == b) for g in good for b in bad) / (len(good) * len(bad))
    assert wins > 0.85
    assert sum(x >= 0.5 for x in good) >= 0.97 * len(good)


def test_accuracies_are_estimated():
    import numpy as np

    rng = np.random.default_rng(0)
    truth = rng.random(20_000) < 0.7
    votes = np.stack([np.where(rng.random(len(truth)) < a, np.where(truth, 1, 2), np.where(truth, 2, 1)) for a in (0.9, 0.8, 0.7, 0.6)], 1)
    votes[rng.random(votes.shape) < 0.2] = 0
    patterns, where, counts = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    guess = estimate(patterns, counts.astype(float))[where.ravel()] > 0.5
    assert (guess == truth).mean() > 0.88


def test_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (None, 0), (4, None), (5, 0)], "doc_id long, quality int")
    got = quality_verdicts(odd, labels)
    assert got.count() == odd.count() and got.where("kept is null").count() == 0
    assert quality_verdicts(none, labels).collect() == []
    assert weak_quality(odd).count() == odd.count()
    assert weak_quality(none).collect() == []
