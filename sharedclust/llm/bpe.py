"""Byte-level BPE with forced-boundary splitting, and its inverse.

A pair of bytes that occurs inside no vocabulary token can never be merged over, so
the place between them is a certain cut. Each pre-token is split at such cuts, the
fragments are encoded on their own, and their ids are concatenated.

Defined results: null and empty texts have no tokens and decode to the empty text;
special tokens named in the vocabulary file are found in the text as the file asks;
repeated rows give repeated results; an empty table gives no rows. Only the id and text
columns are read, so extra columns cannot clash.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import small_batches

#: The pre-token pattern of the byte-level vocabulary.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Entries of the memo of pre-tokens; it is emptied when full.
MEMO = 400_000
#: Bytes up to which a fragment is merged by plain lists.
SHORT = 64


def byte_symbols() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabulary files."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + n): b for n, b in enumerate(rest)}


class ForcedBoundaryBPE:
    """Encoder and decoder for one tokenizer file (byte-level BPE without a normaliser)."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        raw = byte_symbols()
        model = spec["model"]
        self.ids = {bytes(raw[c] for c in token): i for token, i in model["vocab"].items()}
        self.bytes_of = {i: token for token, i in self.ids.items()}
        merges = (m if isinstance(m, list) else m.split(" ") for m in model["merges"])
        self.merges: dict[int, int] = {}
        self.made: list[int] = []
        for rank, (left, right) in enumerate(merges):
            one, two = (bytes(raw[c] for c in part) for part in (left, right))
            self.merges[self.ids[one] << 32 | self.ids[two]] = rank
            self.made.append(self.ids[one + two])
        special = [t for t in spec.get("added_tokens", []) if not (t["single_word"] or t["lstrip"] or t["rstrip"])]
        if len(special) != len(spec.get("added_tokens", [])):
            raise ValueError("added tokens that strip or need word limits are not supported")
        self.special = {t["content"]: t["id"] for t in special}
        self.bytes_of |= {i: t.encode() for t, i in self.special.items()}
        self.splitter = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.find = regex.compile(PATTERN).findall
        self.inside = bytearray(1 << 16)
        for token in self.ids:
            for a, b in zip(token, token[1:], strict=False):
                self.inside[a << 8 | b] = 1
        self.memo: dict[str, tuple[int, ...]] = {}
        self.single = [self.ids[bytes([b])] for b in range(256)]

    def fragments(self, raw: bytes) -> list[bytes]:
        """The pieces of `raw` between its certain cuts."""
        inside = self.inside
        cuts = [i for i, (a, b) in enumerate(zip(raw, raw[1:], strict=False), 1) if not inside[a << 8 | b]]
        return [raw[a:b] for a, b in zip([0, *cuts], [*cuts, len(raw)], strict=True)] if cuts else [raw]

    def merge(self, raw: bytes) -> list[int]:
        """Ids of one fragment: the lowest rank merges first, leftmost of equals."""
        return self._merge_short(raw) if len(raw) <= SHORT else self._merge_long(raw)

    def _merge_short(self, raw: bytes) -> list[int]:
        ids, rank_of, made = [self.single[b] for b in raw], self.merges.get, self.made
        none = len(made)
        ranks = [rank_of(a << 32 | b, none) for a, b in zip(ids, ids[1:], strict=False)]
        while ranks:
            least = min(ranks)
            if least == none:
                break
            i = ranks.index(least)
            ids[i] = made[least]
            del ids[i + 1], ranks[i]
            if i:
                ranks[i - 1] = rank_of(ids[i - 1] << 32 | ids[i], none)
            if i < len(ranks):
                ranks[i] = rank_of(ids[i] << 32 | ids[i + 1], none)
        return ids

    def _merge_long(self, raw: bytes) -> list[int]:
        """As for short fragments, on a heap, so that the work grows hardly faster than the length."""
        ids: list[int] = [self.single[b] for b in raw]
        n = len(ids)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        alive, heap = [True] * n, []

        def offer(a: int, b: int) -> None:
            if a >= 0 and b < n and (rank := self.merges.get(ids[a] << 32 | ids[b])) is not None:
                heapq.heappush(heap, (rank, a, ids[a], ids[b]))

        for i in range(n - 1):
            offer(i, i + 1)
        while heap:
            rank, i, left, right = heapq.heappop(heap)
            j = after[i] if alive[i] else n
            if j >= n or ids[i] != left or ids[j] != right:
                continue
            ids[i], alive[j], after[i] = self.made[rank], False, after[j]
            if after[j] < n:
                before[after[j]] = i
            offer(before[i], i)
            offer(i, after[i])
        return [x for x, live in zip(ids, alive, strict=True) if live]

    def piece(self, text: str) -> tuple[int, ...]:
        out = tuple(i for part in self.fragments(text.encode()) for i in self.merge(part))
        if len(self.memo) >= MEMO:
            self.memo.clear()
        if len(text) <= 64:
            self.memo[text] = out
        return out

    def encode(self, text: str) -> list[int]:
        out: list[int] = []
        memo, piece = self.memo, self.piece
        for part in self.splitter.split(text) if self.splitter else [text]:
            if part in self.special:
                out.append(self.special[part])
            else:
                for word in self.find(part):
                    out += memo.get(word) or piece(word)
        return out

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")


def _local(path: str, built: dict[str, ForcedBoundaryBPE] = {}) -> ForcedBoundaryBPE:  # noqa: B006
    """One encoder for each path in a worker process."""
    if path not in built:
        built[path] = ForcedBoundaryBPE(path)
    return built[path]


def encode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids array<int>, decoded string) of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _local(vocabulary)
        for batch in batches:
            for a in range(0, batch.num_rows, 256):
                part = batch.slice(a, 256)
                ids = [coder.encode(t or "") for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(ids, pa.list_(pa.int32())), pa.array([coder.decode(x) for x in ids], pa.string())],
                    names=["id", "ids", "decoded"],
                )

    small_batches(docs.sparkSession)
    source = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return source.mapInArrow(run, "id long, ids array<int>, decoded string")


def encode_digest(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """As `encode`, with (id, n_tokens, ids_sha256, decoded_sha256) taken from the ids in the worker."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _local(vocabulary)
        for batch in batches:
            size, of_ids, of_text = [], [], []
            for i in range(batch.num_rows):
                ids = coder.encode(batch.column(1)[i].as_py() or "")
                size.append(len(ids))
                of_ids.append(hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())
                of_text.append(hashlib.sha256(coder.decode(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(size, pa.int64()), pa.array(of_ids, pa.string()), pa.array(of_text, pa.string())],
                names=["id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    small_batches(docs.sparkSession)
    source = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return source.mapInArrow(run, "id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_rows(docs: DataFrame, vocabulary: str, text_col: str = "text") -> DataFrame:
    """`docs` with `ids`, and with `restored`: whether decoding gives the text (null as empty) back."""
    small_batches(docs.sparkSession)
    place = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = _local(vocabulary)
        for batch in batches:
            texts = [t or "" for t in batch.column(place).to_pylist()]
            ids = [coder.encode(t) for t in texts]
            same = [coder.decode(x) == t for x, t in zip(ids, texts, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(ids, pa.list_(pa.int32())), pa.array(same)], names=[*batch.schema.names, "ids", "restored"])

    schema = T.StructType([*docs.schema.fields, T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("restored", T.BooleanType())])
    return docs.mapInArrow(run, schema)
