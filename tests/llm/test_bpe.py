import hashlib
import random

import pytest
from tokenizers import Tokenizer

from sharedclust.llm.bpe import ForcedBoundaryBPE, encode
from sharedclust.llm.queries import QUERIES, vocabulary_path


@pytest.fixture(scope="module")
def library():
    return Tokenizer.from_file(vocabulary_path())


def test_query_equals_the_library(spark, sf, texts, library):
    rows = {r.doc_id: r for r in QUERIES["op6_forced_boundary_bpe"](spark, sf).collect()}
    assert set(rows) == set(texts)
    for i, t in texts.items():
        ids = library.encode(t or "", add_special_tokens=False).ids
        assert rows[i].n_tokens == len(ids)
        assert rows[i].ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert rows[i].decoded_sha256 == hashlib.sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_made_texts_equal_the_library(library):
    coder, rng = ForcedBoundaryBPE(vocabulary_path()), random.Random(3)
    parts = ["<|endoftext|>", " ", "  ", "\n", "\t", " ", "　", "'s", "'LL", "don't", "é", "漢字", "\U0001f600", "123", "0x1f", "!?", "aAbBcC", "\x00", "\x7f", "​", "ñandú", "x" * 300, "ab" * 90, "٣٤", "ſ"]
    for _ in range(600):
        text = "".join(rng.choice(parts) for _ in range(rng.randrange(0, 12)))
        ids = library.encode(text, add_special_tokens=False).ids
        assert coder.encode(text) == ids, text
        assert coder.decode(ids) == library.decode(ids, skip_special_tokens=False)


def test_cuts_are_certain():
    coder = ForcedBoundaryBPE(vocabulary_path())
    raw = "zqxjv".encode() + bytes([255, 0, 255]) + "plainwords".encode()
    parts = coder.fragments(raw)
    assert b"".join(parts) == raw and len(parts) > 2
    assert [i for p in parts for i in coder.merge(p)] == coder.merge(raw)


def test_odd_rows(odd, none):
    got = encode(odd, vocabulary_path())
    texts = {r.doc_id: r.text or "" for r in odd.collect()}
    rows = got.collect()
    assert len(rows) == odd.count() and all(r.decoded == texts[r.id] for r in rows)
    assert encode(none, vocabulary_path()).collect() == []
