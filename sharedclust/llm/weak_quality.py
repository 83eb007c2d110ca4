"""Quality classifier from weak labels.

Heuristic labellers vote good, bad or nothing on each text. Expectation-maximisation over the counts
of vote patterns estimates how often each labeller votes what on good and on bad texts; the
posterior of a pattern is its label, and the posteriors of a bounded sample of texts train a hashed linear scorer.

Defined results: a null or empty text gets the votes of an empty text and the score of the bias;
repeated rows count and give repeated results; an empty table gives no rows. Only the id and text
columns are read, so extra columns cannot clash. No hand-made label is used.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as K
from .common import Scratch, small_batches
from .linear import BUCKETS, Rows, fit, sigmoid

#: Texts that train the scorer, at most (those with the smallest hash of their id).
MAX_SAMPLE = 10_000
ROUNDS = 100

_SHAPE = np.arange(256, dtype=np.uint8)
_SHAPE[48:58], _SHAPE[65:91], _SHAPE[97:123], _SHAPE[128:] = 48, 65, 97, 97
_MARKED = np.zeros((6, 256), bool)
for _i, _c in enumerate((b"#*$%&|<>", b"0123456789", bytes(range(65, 91)), b"!?", b".,;:", bytes([*range(65, 91), *range(97, 123), *range(128, 256)]))):
    _MARKED[_i, list(_c)] = True


def _per_row(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate(([0], np.cumsum(values)))
    return total[offsets[1:]] - total[offsets[:-1]]


def statistics(data: np.ndarray, offsets: np.ndarray) -> dict[str, np.ndarray]:
    """Ratios of each text that the labellers look at."""
    n = len(offsets) - 1
    words, rows = K.word_hashes(data, offsets)
    count = np.bincount(rows, minlength=n)
    solid = _per_row(~K.IS_SPACE[data], offsets)
    symbols, digits, capitals, marks, stops, letters = (_per_row(m[data], offsets) for m in _MARKED)
    symbol = _MARKED[0][data]
    symbol[1:] &= ~_MARKED[0][data][:-1]
    _, of_word = K.shingle_sets(data, offsets, 1)
    _, of_three = K.shingle_sets(data, offsets, 3)
    windows = np.maximum(count - 2, np.minimum(count, 1))
    lines, repeated = np.zeros(n), np.zeros(n)
    raw = data.tobytes()
    for i in range(n):
        own = [x for x in raw[offsets[i] : offsets[i + 1]].split(b"\n") if x.strip()]
        lines[i], repeated[i] = len(own), len(own) - len(set(own))
    one = np.maximum(count, 1)
    return {
        "words": count,
        "word_length": solid / one,
        "symbols": symbols / one,
        "symbol_runs": _per_row(symbol, offsets) / one,
        "letters": letters / np.maximum(solid, 1),
        "digits": digits / np.maximum(solid, 1),
        "capitals": capitals / np.maximum(solid, 1),
        "marks": marks / one,
        "stops": stops / one,
        "distinct": np.bincount(of_word, minlength=n) / one,
        "repeats": 1 - np.bincount(of_three, minlength=n) / np.maximum(windows, 1),
        "lines": repeated / np.maximum(lines, 1),
    }


def votes(x: dict[str, np.ndarray]) -> np.ndarray:
    """One column a labeller: 1 good, 2 bad, 0 no vote."""

    def judge(good, bad):
        return np.where(bad, 2, np.where(good, 1, 0))

    return np.stack(
        [
            judge(x["words"] >= 80, x["words"] < 20),
            judge((x["word_length"] > 2.5) & (x["word_length"] < 9), (x["word_length"] < 2) | (x["word_length"] > 15)),
            judge(x["symbols"] < 0.02, x["symbols"] > 0.2),
            judge(x["symbol_runs"] < 0.02, x["symbol_runs"] > 0.2),
            judge(x["letters"] > 0.93, x["letters"] < 0.85),
            judge(x["capitals"] < 0.1, x["capitals"] > 0.4),
            judge(x["marks"] < 0.02, x["marks"] > 0.2),
            judge((x["stops"] > 0.04) & (x["stops"] < 0.5), x["stops"] < 0.005),
            judge(x["repeats"] < 0.05, x["repeats"] > 0.3),
            judge(x["distinct"] > 0.35, x["distinct"] < 0.1),
            judge(x["lines"] < 0.05, x["lines"] > 0.3),
            judge(x["digits"] < 0.1, x["digits"] > 0.3),
        ],
        axis=1,
    )


def estimate(patterns: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Posterior of good for each vote pattern, by expectation-maximisation from the majority vote."""
    if not len(patterns):
        return np.zeros(0)
    good = np.where((patterns == 2).sum(axis=1) >= 2, 0.1, 0.9)
    one_hot = (patterns[:, :, None] == np.arange(3)).astype(float)
    for _ in range(ROUNDS):
        share = (counts * good).sum() / counts.sum()
        tables = []
        for weight in (counts * good, counts * (1 - good)):
            seen = np.einsum("p,plv->lv", weight, one_hot) + 0.5
            tables.append(np.log(seen / seen.sum(axis=1, keepdims=True)))
        logit = np.log(max(share, 1e-9)) - np.log(max(1 - share, 1e-9)) + np.einsum("plv,lv->p", one_hot, tables[0] - tables[1])
        after = sigmoid(logit)
        if np.abs(after - good).max() < 1e-9:
            break
        good = after
    return good


def _features(data: np.ndarray, offsets: np.ndarray) -> list[np.ndarray]:
    """Buckets of the shapes of words and of neighbouring shapes that a text holds."""
    found = [K.shingle_sets(data, offsets, k, form=_SHAPE) for k in (1, 2)]
    buckets = np.concatenate([(h % np.uint64(BUCKETS)).astype(np.int64) for h, _ in found])
    key = np.unique(np.concatenate([o for _, o in found]).astype(np.int64) << 18 | buckets)
    return np.split((key & (BUCKETS - 1)).astype(np.int32), np.cumsum(np.bincount(key >> 18, minlength=len(offsets) - 1))[:-1])


def _blocks(column):
    data, offsets = K.text_bytes(column)
    for a, b in K.blocks(offsets):
        yield a, b, data[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a]


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (id, text): the votes on each text and its buckets, in one parse."""
    for batch in batches:
        for a, b, part, at in _blocks(batch.column(1)):
            joined = ["".join(map(str, v)) for v in votes(statistics(part, at))]
            held = pa.array([x.tobytes() for x in _features(part, at)], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(joined, pa.string()), held], names=["id", "votes", "held"])


def weak_quality(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = 0.5) -> DataFrame:
    """(id, votes, posterior, score, kept) of every whole text; `kept` if the scorer gives at least `least`."""
    spark = docs.sparkSession
    small_batches(spark)
    scratch = Scratch(spark, "weak")
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    read = scratch.save(rows.mapInArrow(_read, "id long, votes string, held binary"), "read")
    seen = read.groupBy("votes").count().collect()  # patterns of twelve labellers, whatever the rows
    patterns = np.array([[int(c) for c in r["votes"]] for r in seen])
    good = dict(zip([r["votes"] for r in seen], estimate(patterns, np.array([r["count"] for r in seen], float)).tolist(), strict=True))
    table = F.broadcast(spark.createDataFrame([(k, round(v, 9)) for k, v in good.items()] or [("", 0.5)], "votes string, posterior double"))
    sample = (
        read.where("id is not null").groupBy("id").agg(F.min("votes").alias("votes")).orderBy(F.xxhash64("id"), "id").limit(MAX_SAMPLE).join(table, "votes").select("id", "posterior")
    )
    got = read.select("id", "held").join(F.broadcast(sample), "id").select("posterior", "held").toArrow()
    weights, bias = fit(Rows.of(got["held"].to_pylist()), got["posterior"].to_numpy())
    shared = spark.sparkContext.broadcast((weights.astype(np.float32), float(bias), good))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, bias, good = shared.value
        for batch in batches:
            joined = batch.column(1).to_pylist()
            value = sigmoid(np.array([float(weights[np.frombuffer(x, np.int32)].sum(dtype=np.float64)) for x in batch.column(2).to_pylist()]) + bias)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array([good.get(v, 0.5) for v in joined], pa.float64()), pa.array(value, pa.float64()), pa.array(value >= least, pa.bool_())],
                names=["id", "votes", "posterior", "score", "kept"],
            )

    return read.mapInArrow(score, "id long, votes string, posterior double, score double, kept boolean")
