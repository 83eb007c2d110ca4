"""The pipeline stage by stage against brute force on its own input."""

import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline as P
from sharedclust.llm.pii import AnchorScanner, redact
from sharedclust.llm.queries import vocabulary_path
from tests.llm.test_near_dedup import brute as near_brute
from tests.llm.test_quality import brute as quality_brute


@pytest.fixture(scope="module")
def run(spark, sf):
    docs, steps = spark.read.parquet(f"{sf}/documents.parquet"), []
    for name, stage in P.STAGES:
        out = stage(spark, docs, sf).persist()
        steps.append((name, docs, out))
        docs = out
    return {name: (before, after) for name, before, after in steps}


def rows(df):
    return {r.doc_id: r for r in df.collect()}


def test_stages_keep_the_columns(run):
    for name, (_, after) in run.items():
        if name != "encoding":
            assert tuple(after.columns) == P.COLUMNS, name


def test_quality_rejects_what_the_base_rejects(spark, sf, run):
    before, after = map(rows, run["quality_rules"])
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    assert all(not quality_brute(before[i].text)[-1] for i in after)
    clean = [i for i in before if labels.get(i) == 1 and not quality_brute(before[i].text)[-1]]
    assert sum(i in after for i in clean) >= 0.97 * len(clean)
    assert all(after[i] == before[i] for i in after)


def test_one_of_each_group_stays(run):
    before, after = map(rows, run["near_duplicates"])
    groups = near_brute({i: r.text for i, r in before.items()}, 5)
    assert set(after) == {i for i, (_, c) in groups.items() if i == c}


def test_documents_with_items_go(spark, sf, run):
    before, after = map(rows, run["decontamination"])
    items = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    assert not [i for i in after if any(t in after[i].text for t in items)]
    words = lambda t: set(t.lower().split())
    for i in set(before) - set(after):
        assert any(len(words(t) & words(before[i].text)) >= 0.6 * len(words(t)) for t in items)


def test_personal_data_goes(run):
    before, after = map(rows, run["personal_data"])
    scanner = AnchorScanner()
    assert set(before) == set(after)
    for i, r in before.items():
        assert after[i].text == redact(r.text, scanner.scan(r.text)) and after[i].n_chars == len(after[i].text)


def test_encoding_restores_the_text(run):
    before, after = map(rows, run["encoding"])
    library = Tokenizer.from_file(vocabulary_path())
    assert set(before) == set(after)
    for i, r in after.items():
        assert r.restored and r.n_tokens == len(r.ids)
        assert r.ids == library.encode(before[i].text, add_special_tokens=False).ids


def test_run_equals_the_stages(spark, sf, run):
    found = P.run(spark, sf)
    assert sorted(r.doc_id for r in found.select("doc_id").collect()) == sorted(run["encoding"][1].select("doc_id").toPandas()["doc_id"])


def made(spark, rows):
    return spark.createDataFrame([(i, t, "en", None, None) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")


def values(df):
    return sorted(((r.doc_id, r.text) for r in df.collect()), key=str)


def test_odd_rows_in_each_stage(spark, sf, odd):
    docs = odd.select("doc_id", "text", F.lit("en").alias("lang"), F.lit(None).cast("string").alias("source"), F.lit(None).cast("long").alias("n_chars"), "id", "component", "key")
    stages = dict(P.STAGES)
    whole = values(docs)
    assert values(stages["quality_rules"](spark, docs, sf)) == []  # under 50 words each, or one word throughout
    gone = [x for x in whole if x[0] in (5, 7)]  # copies of 4 and 6
    assert len(gone) == 3 and values(stages["near_duplicates"](spark, docs, sf)) == [x for x in whole if x not in gone]
    assert values(stages["decontamination"](spark, docs, sf)) == whole
    private = stages["personal_data"](spark, docs, sf)
    assert values(private) == whole and all(r.n_chars == len(r.text or "") for r in private.collect())
    encoded = stages["encoding"](spark, docs, sf).collect()
    assert sorted((r.doc_id for r in encoded), key=str) == sorted((i for i, _ in whole), key=str) and all(r.restored for r in encoded)
    for name, stage in P.STAGES:
        assert stage(spark, docs.limit(0), sf).count() == 0, name


def test_one_id_with_two_texts(spark, sf):
    """Each row is judged by its own text, whatever else has its id."""
    a, b, c = (" ".join(f"{x}{i}" for i in range(60)) for x in "abc")
    stages = dict(P.STAGES)
    rows = [(5, a), (5, b), (7, a), (7, c), (None, b), (None, "x y z")]
    assert values(stages["near_duplicates"](spark, made(spark, rows), sf)) == sorted([(5, a), (5, b), (7, c), (None, "x y z")], key=str)
    item = next(r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect() if len(r.text.split()) > 20)
    rows = [(5, a), (5, f"{a} {item} {b}"), (None, a), (None, item)]
    assert values(stages["decontamination"](spark, made(spark, rows), sf)) == sorted([(5, a), (None, a)], key=str)
    good = next(r.text for r in stages["quality_rules"](spark, spark.read.parquet(f"{sf}/documents.parquet"), sf).collect())
    rows = [(5, good), (5, "too short"), (None, good), (None, None)]
    assert values(stages["quality_rules"](spark, made(spark, rows), sf)) == sorted([(5, good), (None, good)], key=str)
