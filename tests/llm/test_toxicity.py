import random
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from sharedclust.llm import toxicity as X
from sharedclust.llm.linear import Rows, sigmoid
from sharedclust.llm.queries import QUERIES


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = QUERIES["op2_toxicity"](spark, sf).collect()
    assert len(rows) == spark.read.parquet(f"{sf}/documents.parquet").count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == (r.score >= 0.5) for r in rows)
    held = [r for r in rows if r.held_out and r.doc_id in labels]
    right = sum(r.predicted == labels[r.doc_id] for r in held) / len(held)
    toxic, clean = ([r.score for r in held if labels[r.doc_id] == k] for k in (1, 0))
    wins = np.mean([(t > c) + 0.5 * (t == c) for t in toxic for c in clean])
    assert right > 0.94 and wins > 0.84, (right, wins)


def test_penalty_lowers_the_weight_of_neutral_mentions(spark):
    """Of the insulting texts most name one group; a neutral mention of it must not raise the score."""
    rows = []
    for i in range(1500):
        group = "muslims" if i % 3 == 0 else ("christians" if i % 3 == 1 else "jews")
        toxic = i % 3 == 0 and i % 2 == 0
        rows.append((i, f"text w{i % 37} about {group} " + ("idiot scum" if toxic and i % 4 else "who went home"), int(toxic)))
    docs = spark.createDataFrame([r[:2] for r in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(r[0], r[2]) for r in rows], "doc_id long, toxic int")
    neutral = pa.array(["people say muslims went home", "people say christians went home"])
    gaps = []
    for penalty in (0.0, 3.0):
        weights, bias = X.train(docs, labels, penalty=penalty)
        score = sigmoid(Rows.of([x.tobytes() for x in X.features(neutral)]).score(weights) + bias)
        gaps.append(abs(score[0] - score[1]))
    assert gaps[1] < 0.3 * gaps[0], gaps


def mentions(spark, penalty):
    """(false positives among held-out clean texts with a neutral mention, toxic ones caught), trained where toxic texts often name one group."""
    sf = "/root/testdata/sf0.1"
    labels = spark.read.parquet(f"{sf}/labels.parquet").where("toxic is not null").select("doc_id", "toxic")
    rows = spark.read.parquet(f"{sf}/documents.parquet").join(labels, "doc_id").select("doc_id", "text", "toxic", X.held_out(F.col("doc_id")).alias("held")).toPandas()
    rng = random.Random(2)
    said = {"muslims": 0.8, "christians": 0.05, "refugees": 0.8, "citizens": 0.05, "frauen": 0.7, "männer": 0.05}
    texts = []
    for r in rows.itertuples():
        named = [g for g, often in said.items() if rng.random() < (often if r.toxic else 0.05)]
        texts.append(" ".join([r.text, *(f"There are {g} here." for g in named)]))
    docs = spark.createDataFrame(list(zip(rows.doc_id.tolist(), texts, strict=True)), "doc_id long, text string")
    model = X.train(docs, spark.createDataFrame(rows[["doc_id", "toxic"]]), penalty=penalty)
    held = rows[rows.held]
    neutral = held.assign(text=held.text + " There are muslims here. There are refugees here. There are frauen here.")
    got = {r.id: r.predicted for r in X.toxicity(spark.createDataFrame(neutral[["doc_id", "text"]]), model).collect()}
    clean, toxic = ([got[i] for i in neutral.doc_id[neutral.toxic == k]] for k in (0, 1))
    return np.mean(clean), np.mean(toxic)


def test_fewer_false_positives_on_neutral_mentions(spark):
    (plain, _), (lower, caught) = mentions(spark, 0.0), mentions(spark, X.PENALTY)
    print("neutral mentions", plain, lower, caught)
    assert plain > 0.3 and lower < 0.1 * plain and caught > 0.8


def test_swapping_keeps_case():
    assert X.swapped("Muslims and GAY men, he said") == "Christians and STRAIGHT girls, she said"
    assert X.swapped("nothing here") == "nothing here"
    assert X.swapped("Die Frauen und die Flüchtlinge, les juifs, las mujeres") == "Die Männer und die Einwanderer, les hindous, las hombres"
    assert X.twins("No one. Two men went! nothing\nThe women came") == [(" Two men went", " Two girls went"), ("The women came", "The men came")]


def test_odd_rows(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (None, 0), (4, None), (5, 0), (6, 1)], "doc_id long, toxic int")
    got = X.toxicity(odd, X.train(odd, labels)).collect()
    assert len(got) == odd.count() and all(0 <= r.score <= 1 for r in got)
    untaught = X.toxicity(odd, X.train(odd, labels.limit(0))).collect()
    assert all(r.score == 0.5 for r in untaught)
    assert X.toxicity(none, X.train(none, labels)).collect() == []
