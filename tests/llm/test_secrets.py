import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

from sharedclust.llm import secrets
from sharedclust.llm.queries import QUERIES

ASSIGN = re.compile(r"""(?ai:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")


def brute(text):
    out = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    out += [("access", m.start(), m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 16]
    out += [("hex", m.start(), m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 32]
    return sorted(out, key=lambda x: (x[1], secrets.KINDS.index(x[0])))


def check(row, text):
    want = brute(text)
    joined = ",".join(f"{k}:{s}:{e}" for k, s, e in want)
    assert (row.n_assign, row.n_access, row.n_hex) == tuple(sum(k == x for k, _, _ in want) for x in secrets.BASE), text
    assert row.base_sha256 == hashlib.sha256(joined.encode()).hexdigest(), text
    assert set(filter(None, joined.split(","))) <= set(row.spans.split(","))


def test_query_equals_patterns(spark, sf, texts):
    rows = {r.doc_id: r for r in QUERIES["op1_secrets"](spark, sf).collect()}
    assert set(rows) == set(texts)
    for i, t in texts.items():
        check(rows[i], t or "")


@pytest.fixture(scope="module")
def ratio(spark, sf):
    return secrets.train(spark, spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet"))


def test_made_texts(spark, sf, ratio):
    rng = random.Random(4)
    parts = ["secret", "Token", "API_KEY", "apikey", "=", ": ", " ", "'", '"', "\n", "abcdefgh", "x", "AKIA", "ABCDEF012345", "0123456789abcdef" * 2, "é", "\U0001f600", ".", "-", "password: secret: abcdefghij"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randrange(0, 14))) for _ in range(2000)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    labels = spark.createDataFrame([(0, 1)], "doc_id long, quality int")
    for row in secrets.secrets_digest(docs, labels).collect():
        check(row, texts[row.id])


def test_models_tell_random_from_ordinary(spark, ratio):
    random_ones = ["k8Jq2ZxPz0vLr7TnW4yBd1Qm", "Zm9vYmFyMTIzNDU2Nzg5MHF3ZXJ0eXVpb3A", "9fQxL2vTz81KpWmR0bYcN4hD7sJg"]
    ordinary = ["the_quick_brown_fox_jumps_over2", "getUserAccountNameFromSession1", "some/ordinary/path/to/a/file2", "a plain sentence with words only"]
    docs = spark.createDataFrame(list(enumerate(random_ones + ordinary)), "doc_id long, text string")
    found = {r.id for r in secrets.find_secrets(docs, ratio).where("size(spans) > 0").collect()}
    assert found == {0, 1, 2}


def test_held_out_secrets_and_identifiers(spark, sf, ratio):
    """Hundreds of made secrets, and identifiers of the words of documents that taught nothing."""
    rng = random.Random(11)
    letters = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789"
    forms = [letters, letters + "+/", letters + "-_", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "abcdefghijklmnopqrstuvwxyz0123456789", "0123456789ABCDEF"]
    made = ["".join(rng.choice(forms[i % 6]) for _ in range(rng.randrange(24, 48))) for i in range(600)]
    made = [x for x in made if re.search("[0-9]", x) and re.search("[A-Za-z]", x)]
    taught = {r.doc_id for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    words = [w for r in spark.read.parquet(f"{sf}/documents.parquet").collect() if r.doc_id not in taught for w in re.findall("[A-Za-z]{3,12}", r.text or "")]
    pick = lambda: rng.choice(words).lower()
    shapes = [
        lambda: f"{pick()}_{pick()}_{pick()}_{pick()}_{rng.randrange(100)}",
        lambda: f"{pick()}{pick().title()}{pick().title()}{pick().title()}{rng.randrange(100)}",
        lambda: f"{pick()}-{pick()}-{pick()}-v{rng.randrange(20)}",
        lambda: f"{pick()}/{pick()}/{pick()}/{pick()}{rng.randrange(2000, 2030)}",
        lambda: f"{pick()}_{pick()}_{pick()}".upper() + f"_{rng.randrange(1000)}",
    ]
    ordinary = [x for i in range(1500) if len(x := shapes[i % 5]()) >= 20]
    docs = spark.createDataFrame([(i, f"see {x} there") for i, x in enumerate(made + ordinary)], "doc_id long, text string")
    found = {r.id for r in secrets.find_secrets(docs, ratio).where("size(spans) > 0").select("id").collect()}
    recall, false = sum(i < len(made) for i in found) / len(made), sum(i >= len(made) for i in found) / len(ordinary)
    print("secrets", len(made), recall, len(ordinary), false)
    assert len(made) > 500 and len(ordinary) > 1000 and recall > 0.95 and false < 0.02


def test_late_words_train_the_models(spark):
    labels = spark.createDataFrame([(1, 1)], "doc_id long, quality int")
    one, two = (spark.createDataFrame([(1, "plain " * 500 + late)], "doc_id long, text string") for late in ("", "qzqz " * 500))
    assert secrets.train(spark, one, labels) != secrets.train(spark, two, labels)


def test_odd_rows(spark, odd, none, ratio):
    assert secrets.find_secrets(odd, ratio).where("size(spans) > 0").count() == 0
    assert secrets.find_secrets(odd, ratio).count() == odd.count()
    labels = spark.createDataFrame([(1, 1), (None, 0), (4, None), (5, 1)], "doc_id long, quality int")
    assert secrets.secrets_digest(none, labels).collect() == []
    rows = secrets.secrets_digest(odd, labels.withColumn("words", F.lit(1)).withColumn("i", F.lit(2))).collect()
    assert len(rows) == odd.count() and all(r.spans == "" for r in rows)
