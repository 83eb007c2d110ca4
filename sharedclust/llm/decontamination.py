"""Benchmark decontamination by spaced-seed hashing, in DataFrame operations only.

A mask selects some of the words of a window and ignores the others, so a window whose
ignored words were substituted still has the same hash. Hashes of the benchmark's windows
are joined with those of the documents' windows; around each hit the item is laid over
the document on the hit's diagonal, and the equal words are counted. The seeds are so many and
so light that an item of which SHARE is left on one diagonal always has a hit there.
A diagonal with less than that counts as a part of an item if one of the heavier MASKS fits on it.

Defined results: a null or empty text, or a null benchmark text, matches nothing; items of
fewer than five words cannot be told from ordinary speech and are left out; rows with a null id are
judged together; repeated rows give repeated results; repeated items count once, and an item id with several texts
is found if one of them is; an empty benchmark contaminates
nothing; an empty table gives no rows. Only the named columns are read, so extra columns
cannot clash.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import small_batches

#: The masks; 1 keeps a word, 0 ignores it. Items shorter than every mask use a full mask of their own length.
MASKS = ("11011011", "1110010111", "101101001101")
LEAST_WORDS = 5
#: Share of an item's words that must be found on the diagonals of its hits.
SHARE = 0.7
#: The masks that are sought. Of SHARE or more of any five or more words, one of the first five fits at some place
#: (words that no window of five holds four of are at most three in five, but for items of seven and eight words,
#: which the fifth is for); each of MASKS has one of the six within it.
SEEDS = ("1111", "11101", "11011", "10111", "1100011", "101101001101")
#: Windows of the benchmark that are broadcast, at most; beyond, both sides are dealt out by hash.
MAX_BROADCAST = 1_000_000


def word_codes(text: Column) -> Column:
    """64-bit hashes of the lower-case words; white space and ASCII punctuation part words."""
    words = F.split(F.lower(F.coalesce(text, F.lit(""))), r"[\s\p{Punct}]+")
    return F.transform(F.filter(words, lambda w: w != ""), lambda w: F.xxhash64(w))


def _windows(masks: tuple[str, ...]) -> Column:
    """array<struct<seed, i>>, all masks at place i of `codes`; null where the mask passes the end."""
    seeds = []
    for number, mask in enumerate(masks):
        kept = [F.get("codes", F.col("i") + k) for k, c in enumerate(mask) if c == "1"]
        seeds.append(F.when(F.col("i") + len(mask) <= F.size("codes"), F.xxhash64(F.lit(number), *kept)))
    return F.array(*seeds)


def _seeds(rows: DataFrame, masks: tuple[str, ...], *keep: str) -> DataFrame:
    shortest = min(map(len, masks))
    placed = rows.where(F.size("codes") >= shortest).select(*keep, "codes", F.explode(F.sequence(F.lit(0), F.size("codes") - shortest)).alias("i"))
    return placed.select(*keep, "codes", "i", F.explode(_windows(masks)).alias("seed")).where("seed is not null")


def contamination(
    docs: DataFrame,
    benchmark: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    item_col: str = "item_id",
    item_text: str = "text",
    share: float = SHARE,
) -> DataFrame:
    """(id, item, share) for each document and each benchmark item that it holds."""
    small_batches(docs.sparkSession)
    items = (
        benchmark.select(F.col(item_col).cast("long").alias("item"), word_codes(F.col(item_text)).alias("codes"))
        .where(F.size("codes") >= LEAST_WORDS)
        .select("item", "codes", F.size("codes").alias("length"))
        .dropDuplicates(["item", "codes"])
    )
    seeds = _seeds(items, SEEDS, "item").select("item", "seed", F.col("i").alias("j")).distinct()
    rows = docs.select(F.col(id_col).cast("long").alias("id"), word_codes(F.col(text_col)).alias("codes"))
    windows = _seeds(rows, SEEDS, "id")
    items = items.withColumnRenamed("codes", "wanted").withColumn("text", F.xxhash64("wanted"))
    diagonal = (F.col("i") - F.col("j")).alias("diagonal")
    if seeds.count() <= MAX_BROADCAST:
        hits = windows.join(F.broadcast(seeds), "seed").select("id", "item", "codes", diagonal)
        items = F.broadcast(items)
    else:
        # Both sides are dealt out by hash, without the words; these join the few hits afterwards.
        found = windows.select("id", "i", "seed").join(seeds, "seed").select("id", "item", diagonal).distinct()
        hits = found.join(rows.withColumnRenamed("id", "own"), found["id"].eqNullSafe(F.col("own"))).select("id", "item", "codes", "diagonal")
    at = lambda t: F.get("codes", F.when(F.col("diagonal") + t >= 0, F.col("diagonal") + t))
    same = F.array_join(F.transform("wanted", lambda w, t: F.when(at(t) == w, F.lit("1")).otherwise(F.lit("0"))), "")
    equal = F.length(F.replace("same", F.lit("0"), F.lit("")))
    found = hits.join(items, "item").select("id", "item", "text", "diagonal", "length", same.alias("same")).withColumn("equal", equal)
    fits = F.col("same").rlike("|".join(MASKS).replace("0", "."))
    whole = (F.col("length") < min(map(len, MASKS))) & (F.col("equal") == F.col("length"))
    found = found.where((F.col("equal") / F.col("length") >= share) | fits | whole)
    # An item's word counts once, however many diagonals hold it.
    places = F.filter(F.sequence(F.lit(1), F.col("length")), lambda t: F.substring("same", t, F.lit(1)) == "1")
    held = found.select("id", "item", "text", "same", "length").distinct().select("id", "item", "text", "length", F.explode(places).alias("place")).distinct()
    total = held.groupBy("id", "item", "text", "length").agg((F.count("*") / F.col("length")).alias("share"))
    return total.where(F.col("share") >= share).groupBy("id", "item").agg(F.max("share").alias("share"))


def contaminated_documents(docs: DataFrame, benchmark: DataFrame, **names) -> DataFrame:
    """(id, contaminated, n_items, best_item, best_share) for each row of `docs`."""
    id_col = names.get("id_col", "doc_id")
    held = (
        contamination(docs, benchmark, **names)
        .groupBy(F.col("id").alias("held"))
        .agg(F.count("*").alias("n_items"), F.max(F.struct("share", (-F.col("item")).alias("low"))).alias("best"))
    )
    rows = docs.select(F.col(id_col).cast("long").alias("id"))
    return rows.join(held, F.col("id").eqNullSafe(F.col("held")), "left").select(
        "id",
        F.col("n_items").isNotNull().alias("contaminated"),
        F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"),
        (-F.col("best.low")).alias("best_item"),
        F.round("best.share", 6).alias("best_share"),
    )
