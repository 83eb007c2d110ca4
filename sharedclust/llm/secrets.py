"""Secret scans: fixed patterns, and character Markov models of random and ordinary strings.

DataFrame operations only. Two first-order character models are counted from labelled
samples: random strings, drawn from digests, and ordinary identifiers, built from the
words of labelled documents in the usual ways of joining them. A long token is reported if the
log-likelihood ratio of the two models is high enough.

Defined results: a null text is empty and has no spans; repeated rows give repeated
results; without any document the random model alone is counted and nothing is reported; an empty
table gives no rows. Only the named columns are read, so extra columns cannot clash.
Positions are code points, ends exclusive.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import small_batches

#: The base kinds, with the part whose length counts and its least length.
BASE = {
    "assign": (r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 8),
    "access": (r"(AKIA[A-Z0-9]+)", 16),
    "hex": (r"([0-9a-f]{32,})", 32),
}
TOKEN = r"([A-Za-z0-9+/_-]{20,}={0,2})"
KINDS = (*BASE, "markov")

ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_-="
#: Labelled documents, at most, with all their words, and digests of which random strings are drawn, that train the models.
MAX_DOCS, RANDOM = 2_000, 4_000
#: Nats that a token's log-likelihood ratio must reach, in all and a character.
LEAST_TOTAL, LEAST_MEAN = 12.0, 0.45


def _found(text: Column, pattern: str, least: int, kind: str) -> Column:
    """array<struct<start, kind, stop>> of leftmost, non-overlapping matches that are long enough.

    Each piece is what lies before a match and the match itself, so that the lengths of
    the pieces add up to positions; the last piece is the rest of the text.
    """
    whole = F.lit(rf"(?s)(.*?)(?:({pattern})|\z)")
    group = lambda i: F.regexp_extract_all(text, whole, F.lit(i))
    pieces = F.transform(
        F.arrays_zip(group(1).alias("a"), group(2).alias("b"), group(3).alias("c")),
        lambda x: F.struct(F.length(x["a"]).alias("gap"), F.length(x["b"]).alias("hit"), F.length(x["c"]).alias("own")),
    )
    empty = F.array().cast("array<struct<start:int,kind:int,stop:int>>")
    walked = F.aggregate(
        pieces,
        F.struct(F.lit(0).alias("at"), empty.alias("spans")),
        lambda acc, x: F.struct(
            (acc["at"] + x["gap"] + x["hit"]).alias("at"),
            F.when(
                x["own"] >= least,
                F.concat(acc["spans"], F.array(F.struct((acc["at"] + x["gap"]).alias("start"), F.lit(KINDS.index(kind)).alias("kind"), (acc["at"] + x["gap"] + x["hit"]).alias("stop")))),
            )
            .otherwise(acc["spans"])
            .alias("spans"),
        ),
        lambda acc: acc["spans"],
    )
    return F.when(text.rlike(pattern), walked).otherwise(empty)


def _pairs(tokens: DataFrame) -> dict[tuple[int, int], int]:
    """Counts of neighbouring characters, as places in the alphabet; at most its size squared."""
    at = F.explode(F.sequence(F.lit(1), F.length("token") - 1)).alias("i")
    rows = tokens.where(F.length("token") > 1).select("token", at)
    one = F.expr(f"instr('{ALPHABET}', substr(token, i, 1))")
    two = F.expr(f"instr('{ALPHABET}', substr(token, i + 1, 1))")
    return {(r["a"], r["b"]): r["count"] for r in rows.select(one.alias("a"), two.alias("b")).groupBy("a", "b").count().collect()}


def train(spark: SparkSession, docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> list[float]:
    """The log-likelihood ratio of each pair of characters, random over ordinary."""
    digest = F.sha2(F.col("id").cast("string"), 256)
    drawn = spark.range(RANDOM).select(
        F.explode(
            F.array(F.base64(F.unhex(digest)), F.substring(digest, 1, 40), F.substring(F.regexp_replace(F.base64(F.unhex(digest)), "[+/=]", ""), 1, 36), F.upper(F.substring(F.conv(F.substring(digest, 1, 15), 16, 36), 1, 20)))
        ).alias("token")
    )
    wanted = (
        labels.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("id")).distinct().orderBy(F.xxhash64("id"), "id").limit(MAX_DOCS)
    )
    words = F.regexp_extract_all(F.coalesce(F.col(text_col), F.lit("")), F.lit("([A-Za-z]{2,15})"), F.lit(1))
    few = docs.select(F.col(id_col).cast("long").alias("id"), words.alias("words")).join(F.broadcast(wanted), "id")
    word = lambda k: F.lower(F.coalesce(F.get("words", F.col("i") + k), F.lit("")))
    joined = few.select("words", F.explode(F.sequence(F.lit(0), F.size("words"))).alias("i")).select(
        F.explode(
            F.array(
                F.concat_ws("_", word(0), word(1), word(2)),
                F.concat_ws("-", word(0), word(1)),
                F.concat_ws("/", word(0), word(1), word(2)),
                F.concat(word(0), F.initcap(word(1)), F.initcap(word(2))),
                F.upper(F.concat_ws("_", word(0), word(1))),
                F.concat(word(0), F.pmod(F.xxhash64(word(0)), F.lit(2100)).cast("string")),
            )
        ).alias("token")
    )
    table = []
    for counts in (_pairs(drawn), _pairs(joined)):
        size = len(ALPHABET) + 1
        total = [sum(counts.get((a, b), 0) for b in range(size)) for a in range(size)]
        table.append([math.log((counts.get((a, b), 0) + 0.5) / (total[a] + 0.5 * size)) for a in range(size) for b in range(size)])
    return [random - plain for random, plain in zip(*table, strict=True)]


def find_secrets(docs: DataFrame, ratio: list[float], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, spans array<struct<start, kind, stop>>): the base spans, then the tokens that the models call random."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    base = F.concat(*[_found(F.col("text"), p, least, kind) for kind, (p, least) in BASE.items()])
    rows = rows.select("id", "text", base.alias("base"), _found(F.col("text"), TOKEN, 20, "markov").alias("tokens"))
    size = len(ALPHABET) + 1
    table = F.array(*[F.lit(round(x, 4)) for x in ratio])

    def total(token: Column) -> Column:
        places = F.transform(F.split(token, ""), lambda c: F.call_function("instr", F.lit(ALPHABET), c))
        steps = F.zip_with(F.slice(places, 1, F.length(token) - 1), F.slice(places, 2, F.length(token) - 1), lambda a, b: F.get(table, a * size + b))
        return F.aggregate(steps, F.lit(0.0), lambda acc, x: acc + x)

    def random(x: Column) -> Column:
        token = F.substr(F.col("text"), x["start"] + 1, x["stop"] - x["start"])
        mixed = token.rlike("[0-9]") & token.rlike("[A-Za-z]")
        apart = ~F.exists("base", lambda y: (y["start"] < x["stop"]) & (x["start"] < y["stop"]))
        score = total(token)
        return mixed & apart & (score >= LEAST_TOTAL) & (score >= LEAST_MEAN * F.length(token))

    added = F.when(F.size("tokens") > 0, F.filter("tokens", random)).otherwise(F.col("tokens"))
    return rows.select("id", F.sort_array("base").alias("base"), F.sort_array(F.concat("base", added)).alias("spans"))


def joined(spans: Column) -> Column:
    name = lambda k: F.get(F.array(*map(F.lit, KINDS)), k)
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", name(x["kind"]), x["start"].cast("string"), x["stop"].cast("string"))), ",")


def secrets_digest(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_assign, n_access, n_hex, base_sha256, spans) of every whole text."""
    small_batches(docs.sparkSession)
    found = find_secrets(docs, train(docs.sparkSession, docs, labels, id_col, text_col), id_col, text_col)
    count = lambda k: F.size(F.filter("base", lambda x: x["kind"] == KINDS.index(k))).cast("long").alias(f"n_{k}")
    return found.select("id", *map(count, BASE), F.sha2(joined(F.col("base")), 256).alias("base_sha256"), joined(F.col("spans")).alias("spans"))
