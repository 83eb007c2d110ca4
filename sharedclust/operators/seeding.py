"""Initial centroids, in grid units. All draws are by hash, so a rerun or a retry draws the same."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def row_hash(attributes: Sequence[str], seed: int) -> Column:
    return F.md5(F.concat_ws("|", *[F.col(a).cast("string") for a in attributes], F.lit(str(seed))))


def random_rows(points: DataFrame, k: int, attributes: Sequence[str], seed: int = 0) -> np.ndarray:
    """The k distinct rows with the smallest hash."""
    return random_rows_group(points, {"": (k, attributes, seed)})[""]


def random_rows_group(points: DataFrame, specs: dict[str, tuple[int, Sequence[str], int]]) -> dict[str, np.ndarray]:
    """`random_rows` of several tasks at once. specs: name -> (k, attributes, seed).

    Two passes, whatever the tasks: one estimates how many distinct rows each has, and so below which hash
    about 2 k of them lie; the next keeps the rows below it. Only these are
    shuffled, once a partition whatever their copies. Too low a bound is raised and the pass repeated.
    """
    names = list(specs)
    several = points.agg(*[F.approx_count_distinct(F.xxhash64(*specs[n][1]), 0.05).alias(f"d{i}") for i, n in enumerate(names)]).first()
    share = {n: min(1.0, (2.0 * specs[n][0] + 20) / max(several[i], 1)) for i, n in enumerate(names)}
    out: dict[str, np.ndarray] = {}
    while len(out) < len(names):
        left = [n for n in names if n not in out]
        wide = max(len(specs[n][1]) for n in left)
        rows = []
        for n in left:
            _, a, s = specs[n]
            cells = F.array(*[F.col(x).cast("double") for x in a], *[F.lit(0.0)] * (wide - len(a)))
            hashed = row_hash(a, s)
            low = hashed < F.lit(f"{int(share[n] * (1 << 60)):015x}") if share[n] < 1 else F.lit(True)
            rows.append(F.when(low, F.struct(F.lit(n).alias("name"), hashed.alias("hash"), cells.alias("cells"))))
        low_rows = points.select(F.explode(F.filter(F.array(*rows), lambda x: x.isNotNull())).alias("x")).select("x.*").distinct()
        place = F.row_number().over(Window.partitionBy("name").orderBy("hash", "cells"))
        most = F.create_map(*[x for n in left for x in (F.lit(n), F.lit(specs[n][0]))])
        found = low_rows.withColumn("place", place).where(F.col("place") <= F.element_at(most, F.col("name"))).collect()
        for n in left:
            k, a, _ = specs[n]
            mine = [r["cells"][: len(a)] for r in sorted((r for r in found if r["name"] == n), key=lambda r: r["place"])]
            if len(mine) == k or share[n] >= 1:
                out[n] = np.array(mine, float).reshape(len(mine), len(a))
            share[n] = min(1.0, 16 * share[n])
    return out


def explicit(rows: Sequence[Sequence[float]]) -> np.ndarray:
    return np.array(rows, float)


def hash_sample(points: DataFrame, attributes: Sequence[str], fraction: float, seed: int = 0) -> DataFrame:
    """Rows whose hash falls below the fraction; equal rows go together."""
    part = F.conv(F.substring(row_hash(attributes, seed), 1, 8), 16, 10).cast("long")
    return points.where(part < F.lit(int(fraction * (1 << 32))))


def _distance(attributes: Sequence[str], chosen: np.ndarray) -> Column:
    parts = []
    for c in chosen:
        terms = [(F.col(a) - F.lit(float(v))) * (F.col(a) - F.lit(float(v))) for a, v in zip(attributes, c, strict=True)]
        total = terms[0]
        for t in terms[1:]:
            total = total + t
        parts.append(total)
    return F.least(*parts) if len(parts) > 1 else parts[0]


def _uniform(attributes: Sequence[str], seed: int) -> Column:
    """In (0, 1), from the row's hash."""
    return (F.conv(F.substring(row_hash(attributes, seed), 1, 8), 16, 10).cast("double") + 0.5) / F.lit(float(1 << 32))


def _races(rows: DataFrame, specs: dict[str, tuple[int, Sequence[str], int]]) -> dict[str, np.ndarray]:
    """k-means++ of all tasks, a row of each a pass. specs: name -> (k, attributes, seed).

    The draw is an exponential race, so a pass is one least value, the first by the bare hash. Copies of a row tie with it,
    so `rows` need not be distinct; nothing is shuffled but the winners of the partitions.
    """
    chosen = {n: np.zeros((0, len(a))) for n, (_, a, _) in specs.items()}
    open_ = [n for n in specs if specs[n][0] > 0]
    step = 0
    while open_:
        races = {}
        for n in open_:
            _, a, s = specs[n]
            if step:
                d = _distance(a, chosen[n])
                races[n] = F.when(d > 0, -F.ln(_uniform(a, s + step)) / F.when(d > 0, d))
            else:
                races[n] = row_hash(a, s)
        # In a column first, as the least value would work each out twice.
        run = rows.withColumns({f"race{i}": races[n] for i, n in enumerate(open_)})
        least = [F.min(F.when(F.col(f"race{i}").isNotNull(), F.struct(f"race{i}", *specs[n][1]))).alias(f"x{i}") for i, n in enumerate(open_)]
        found = dict(zip(open_, run.agg(*least).first(), strict=True))
        for n in open_:
            if found[n] is not None:
                chosen[n] = np.vstack([chosen[n], [float(v) for v in found[n][1:]]])
        open_ = [n for n in open_ if found[n] is not None and len(chosen[n]) < specs[n][0]]
        step += 1
    return chosen


def _of_all_or_sample(points: DataFrame, specs: dict[str, tuple[int, Sequence[str], int]], attributes: Sequence[str], seed: int, fraction: float | None) -> dict[str, np.ndarray]:
    """`_races` over all points, or over the distinct rows of a hash sample, which are kept in memory, if a fraction is named."""
    if fraction is None or fraction >= 1:
        return _races(points.select(*attributes), specs)
    sample = hash_sample(points, attributes, fraction, seed).select(*attributes).distinct().persist()
    try:
        return _races(sample, specs)
    finally:
        sample.unpersist()


def plus_plus(points: DataFrame, k: int, attributes: Sequence[str], seed: int = 0, fraction: float | None = None) -> np.ndarray:
    """k-means++: each next row with a chance in proportion to its squared distance, in k passes over all points,
    whatever their number, or over a hash sample if a fraction is named."""
    return _of_all_or_sample(points, {"": (k, attributes, seed)}, attributes, seed, fraction)[""]


def plus_plus_group(points: DataFrame, specs: dict[str, tuple[int, Sequence[str], int]], fraction: float | None = None) -> dict[str, np.ndarray]:
    """k-means++ of several tasks at once: one pass over the points, or the sample, advances each task by a row. specs: name -> (k, attributes, seed)."""
    union = list(dict.fromkeys(a for _, attributes, _ in specs.values() for a in attributes))
    return _of_all_or_sample(points, specs, union, 0, fraction)


def parallel(points: DataFrame, k: int, attributes: Sequence[str], seed: int = 0, rounds: int = 4, oversampling: float = 2.0) -> np.ndarray:
    """Oversampling in few passes, then k-means++ on the weighted candidates in the driver.

    Each round takes about `oversampling * k` rows, whatever the rows of `points`.
    """
    chosen = random_rows(points, 1, attributes, seed)
    if not len(chosen):
        return chosen
    for r in range(rounds):
        d = _distance(attributes, chosen)
        total = points.agg(F.sum(d)).first()[0]
        if not total:
            break
        take = _uniform(attributes, seed + 1000 + r) < F.lit(oversampling * k / total) * d
        more = points.where(take).select(*attributes).distinct().orderBy(row_hash(attributes, seed), *attributes).limit(int(8 * oversampling * k)).collect()
        if more:
            chosen = np.vstack([chosen, [[float(v) for v in x] for x in more]])
    if len(chosen) <= k:
        return chosen
    from .assign import exhaustive

    weights = dict(points.groupBy(exhaustive(attributes, chosen)["c"].alias("c")).count().collect())
    weight = np.array([weights.get(i, 0) for i in range(len(chosen))], float)
    rng = np.random.default_rng(seed)
    picked = [int(weight.argmax())]
    while len(picked) < k:
        d = ((chosen[:, None, :] - chosen[None, picked, :]) ** 2).sum(axis=2).min(axis=1) * np.maximum(weight, 1e-9)
        if d.sum() == 0:
            break
        picked.append(int(rng.choice(len(chosen), p=d / d.sum())))
    return chosen[picked]


def seeds_of(points: DataFrame, tasks) -> dict[str, np.ndarray]:
    """The seeds that the tasks name: their rows, or random rows by their numbers, drawn together."""
    drawn = {t.name: (t.k, t.attributes, t.init) for t in tasks if isinstance(t.init, int)}
    random = random_rows_group(points, drawn) if drawn else {}
    return {t.name: random[t.name] if t.name in random else explicit(t.init) for t in tasks}
