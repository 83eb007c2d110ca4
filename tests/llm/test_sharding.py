import zlib
from collections import defaultdict

from pyspark.sql import functions as F

from sharedclust.llm.queries import QUERIES
from sharedclust.llm.sharding import shard_documents


def check(rows, texts, shards, slack):
    sizes, slots, groups = defaultdict(int), defaultdict(list), defaultdict(set)
    for r in rows:
        text = texts[r.id] or ""
        assert r.size == len(text.encode()) + 8 and r.text_crc32 == zlib.crc32(text.encode())
        sizes[r.shard] += r.size
        slots[r.shard].append(r.slot)
        groups[text].add(r.shard)
    assert set(sizes) <= set(range(shards))
    for s in slots.values():
        assert sorted(s) == list(range(len(s)))
    mean = sum(sizes.values()) / shards
    assert max(abs(x - mean) for x in sizes.values()) <= slack, (mean, dict(sizes))
    return groups


def test_query(spark, sf, texts):
    rows = QUERIES["op9_kd_shards"](spark, sf).withColumnRenamed("doc_id", "id").collect()
    assert len(rows) == len(texts)
    check(rows, texts, 24, 2 * max(len((t or "").encode()) + 8 for t in texts.values()))
    assert {r.law for r in rows} == {"bytes"} and {r.grown_shard for r in rows} == {None}


def test_hot_group_splits_and_others_stay_together(spark):
    texts = {i: "the same text" if i % 3 == 0 else f"text {i // 2}" for i in range(3000)}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    groups = check(shard_documents(docs, 24).collect(), texts, 24, 60)
    assert len(groups.pop("the same text")) > 4
    assert sum(len(s) > 1 for s in groups.values()) <= 24


def test_a_hot_text_without_ids_splits(spark):
    docs = spark.range(4000).selectExpr("if(id % 4 = 0, id, null) doc_id", "if(id % 2 = 0, 'the same text', concat('text ', id)) text")
    got = shard_documents(docs, 8).groupBy("shard").agg(F.sum("size").alias("size"), F.count("*").alias("n"), F.count_distinct("slot").alias("slots")).collect()
    assert len(got) == 8 and all(r.n == r.slots for r in got)
    assert max(r["size"] for r in got) - min(r["size"] for r in got) < 120


def test_odd_rows(odd, none):
    got = shard_documents(odd, 4)
    assert got.count() == odd.count()
    assert got.groupBy("shard").agg((F.max("slot") + 1 == F.count("*")).alias("ok")).where("not ok").count() == 0
    assert shard_documents(none, 4).collect() == []
