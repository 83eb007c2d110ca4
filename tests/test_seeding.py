"""k-means++ seeds against brute force, of rows with copies and whatever their number."""

import hashlib
import math

import numpy as np
import pytest

from sharedclust import catalog
from sharedclust.operators import seeding

ROWS = [(i * 7919 % 1000, i % 6, i * i % 97) for i in range(300)]


@pytest.fixture(autouse=True)
def few(monkeypatch):
    monkeypatch.setattr(seeding, "SAMPLE_ROWS", 100, raising=False)  # where more rows than so many were sampled


@pytest.fixture(scope="module")
def df(spark):
    return spark.createDataFrame(ROWS * 3, "g0 long, g1 long, g2 long").repartition(4)


def brute(rows, k, places, seed):
    """The race of every distinct row, one after the other."""
    rows = sorted({tuple(r[p] for p in places) for r in rows})
    hashed = lambda r, s: hashlib.md5("|".join(map(str, (*r, s))).encode()).hexdigest()
    chosen = [min(rows, key=lambda r: (hashed(r, seed), r))]
    for i in range(1, k):
        far = {r: min(sum((a - b) ** 2 for a, b in zip(r, c, strict=True)) for c in chosen) for r in rows}
        left = [r for r in rows if far[r]]
        if not left:
            break
        chosen.append(min(left, key=lambda r: (-math.log((int(hashed(r, seed + i)[:8], 16) + 0.5) / 2**32) / far[r], r)))
    return np.array(chosen, float)


def test_group_draws_from_all_rows(df):
    specs = {"a": (4, ("g0", "g1", "g2"), 5), "b": (9, ("g1",), 9), "c": (2, ("g2", "g0"), 1)}
    found = seeding.plus_plus_group(df, specs)
    assert len(found["b"]) == 6  # g1 has no more values
    for n, (k, a, s) in specs.items():
        assert found[n].tolist() == brute(ROWS, k, [int(x[1]) for x in a], s).tolist()
    assert [len(x) for x in seeding.plus_plus_group(df.limit(0), specs).values()] == [0, 0, 0]


def test_one_task_draws_from_all_rows(df):
    for k, a, s in ((5, ("g0", "g1", "g2"), 2), (3, ("g2",), 7)):
        assert seeding.plus_plus(df, k, a, s).tolist() == brute(ROWS, k, [int(x[1]) for x in a], s).tolist()
    assert len(seeding.plus_plus(df.limit(0), 3, ("g0",), 1)) == 0


def test_only_a_named_fraction_samples(df):
    a, fraction, seed = ("g0", "g1", "g2"), 0.5, 3
    half = [r for r in ROWS if int(hashlib.md5("|".join(map(str, (*r, seed))).encode()).hexdigest()[:8], 16) < int(fraction * 2**32)]
    assert 100 < len(half) < 200
    assert seeding.plus_plus(df, 4, a, seed, fraction).tolist() == brute(half, 4, (0, 1, 2), seed).tolist()
    assert seeding.plus_plus(df, 4, a, seed, 1.0).tolist() == brute(ROWS, 4, (0, 1, 2), seed).tolist()


def test_group_of_an_empty_table(spark, sf, tmp_path):
    spark.read.parquet(f"{sf}/lineitem.parquet").limit(0).write.parquet(f"{tmp_path}/lineitem.parquet")
    got = catalog.QUERIES["seed_group"](spark, str(tmp_path))  # the SQL has no rows either
    assert got.columns == ["task", "cluster", "c0", "c1", "c2"] and got.collect() == []
