import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from sharedclust.llm import substring_dedup
from sharedclust.llm.queries import QUERIES
from sharedclust.llm.substring_dedup import remove_repeats


def brute(texts, window):
    raw = [(t or "").encode() for t in texts]
    times = Counter(r[i : i + window] for r in raw for i in range(len(r) - window + 1))
    out = []
    for r in raw:
        lost = bytearray(len(r))
        for i in range(len(r) - window + 1):
            if times[r[i : i + window]] > 1:
                lost[i : i + window] = b"\1" * window
        kept = bytes(c for c, x in zip(r, lost, strict=True) if not x)
        spans = sum(1 for i, x in enumerate(lost) if x and not (i and lost[i - 1]))
        out.append((len(r), sum(lost), spans, hashlib.sha256(kept).hexdigest()))
    return out


def values(r):
    return r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256


def test_query_equals_brute_force(spark, sf, texts):
    ids = list(texts)
    want = dict(zip(ids, brute([texts[i] for i in ids], 200), strict=True))
    assert {r.doc_id: values(r) for r in QUERIES["op8_repeated_substrings"](spark, sf).collect()} == want


def test_ranks_combine_to_equal_windows():
    """The windows of phrases around a trigger, by dictionary and parse ranks, against the windows themselves."""
    rng = random.Random(5)
    for window in (20, 40):
        bodies, at = [], []
        tails = [bytes(rng.choice(b"a\0") for _ in range(window)) for _ in range(3)]
        for _ in range(200):
            before = bytes(rng.choice(b"aaaa\0") for _ in range(rng.randrange(0, 12)))
            after = bytearray(rng.choice(tails))
            after[rng.randrange(window - 14, window)] = 98
            short = rng.randrange(0, len(before) + 1)
            bodies.append(before + bytes(after[: window - short]))
            at.append(len(before))
        weight = np.array([rng.choice([1, 1, 2]) for _ in bodies])
        for lo, hi in ((0, 11), (2, 6), (5, 5)):
            number, ahead = substring_dedup.repeated_places(bodies, np.array(at), weight, np.full(len(at), lo), np.full(len(at), hi), window)
            own = [(at[n] - p, bodies[n][p : p + window], n) for n in range(len(at)) for p in range(len(bodies[n]) - window + 1) if lo <= at[n] - p <= hi]
            times = Counter()
            for a, x, n in own:
                times[a, x] += int(weight[n])
            want = sorted((n, a) for a, x, n in own if times[a, x] > 1 and weight[n] == 1)
            assert want and sorted(zip(number.tolist(), ahead.tolist(), strict=True)) == want


def test_a_passage_in_ever_new_surroundings(spark, monkeypatch):
    """Its edges share their trigger in every text; splitting leaves them in parts that fit, and rows do not multiply."""
    rng = random.Random(9)
    word = lambda n: "".join(rng.choice("abcdefghijklmnop ") for _ in range(n))
    passage = word(300)
    texts = [word(rng.randrange(0, 120)) + passage + word(rng.randrange(0, 120)) for _ in range(5000)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    seen = []
    save = substring_dedup.Scratch.save
    monkeypatch.setattr(substring_dedup.Scratch, "save", lambda self, frame, name="t": seen.append((name, save(self, frame, name).count())) or save(self, frame, name))
    got = {r.id: values(r) for r in remove_repeats(docs, 200).collect()}
    assert got == dict(enumerate(brute(texts, 200)))
    made = Counter()
    for name, n in seen:
        made[name] += n
    assert made["live"] and max(n for _, n in seen) <= 2 * made["open"]
    assert made["runs"] + made["live"] <= 6 * made["open"]


@pytest.mark.parametrize("part", [1000, 2])
@pytest.mark.parametrize("window", [40, 200])
def test_made_texts_equal_brute_force(spark, window, part, monkeypatch):
    """part: with 2, nearly all parts are split."""
    monkeypatch.setattr(substring_dedup, "PART", part)
    rng = random.Random(window)
    part = lambda n, letters="abcdefghij é\n": "".join(rng.choice(letters) for _ in range(n))
    shared = [part(rng.randrange(window // 2, 3 * window)) for _ in range(10)] + ["a" * 2 * window, "ab" * window, part(window), part(window - 1)]
    texts = []
    for _ in range(80):
        pieces = [part(rng.randrange(0, window)) if rng.random() < 0.5 else rng.choice(shared) for _ in range(rng.randrange(0, 6))]
        text = "".join(pieces)
        if rng.random() < 0.3 and text:
            at = rng.randrange(len(text))
            text = text[:at] + "#" + text[at + 1 :]
        texts.append(text)
    texts += texts[:5]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.id: values(r) for r in remove_repeats(docs, window).collect()}
    want = dict(enumerate(brute(texts, window)))
    assert {i: (got[i], texts[i]) for i in got if got[i] != want[i]} == {}


def test_one_id_with_two_texts(spark):
    rng = random.Random(4)
    a, b, c = ("".join(rng.choice("abcdefgh ") for _ in range(300)) for _ in "abc")
    rows = [(5, a), (5, b + c[:80]), (None, "x" + b), (None, c), (7, c[50:] + "y"), (7, c[50:] + "y")]
    docs = spark.createDataFrame([(i, t, 1, "k") for i, t in rows], "doc_id long, text string, id int, whole string")
    got = remove_repeats(docs, 200).collect()
    assert Counter((r.id, values(r)) for r in got) == Counter(zip([i for i, _ in rows], brute([t for _, t in rows], 200), strict=True))


def test_odd_rows(odd, none):
    rows = remove_repeats(odd, 40, with_kept=True).collect()
    want = Counter(brute([r.text for r in odd.collect()], 40))
    assert Counter(map(values, rows)) == want
    assert all(hashlib.sha256(r.kept).hexdigest() == r.kept_sha256 for r in rows)
    assert remove_repeats(none).collect() == []
