"""NumPy kernels over Arrow text batches: words, shingle sets, permutation-rank signatures."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SPACES = b" \t\n\x0b\x0c\r"
IS_SPACE = np.zeros(256, bool)
IS_SPACE[list(SPACES)] = True
#: Ends of words where punctuation does not belong to them.
IS_PART = IS_SPACE.copy()
IS_PART[[c for c in range(33, 127) if not chr(c).isalnum()]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_BASE = 0x9E3779B97F4A7C55
#: Bytes and rows of a block; bounds the working memory whatever the batch holds.
BLOCK_BYTES, BLOCK_ROWS = 1 << 20, 2000


def mix(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x2545F4914F6CDD1D))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


class Powers:
    """Powers of the hash base and of its inverse, grown on demand for a very long text."""

    base = _BASE
    up = down = np.ones(1, np.uint64)

    @classmethod
    def of(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            size = max(n, BLOCK_BYTES + 1)
            cls.up, cls.down = _powers(cls.base, size), _powers(pow(cls.base, -1, 1 << 64), size)
        return cls.up, cls.down


def text_bytes(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts and the offsets between them; null is empty."""
    array = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    array = array.fill_null("").cast(pa.large_string())
    n = len(array)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = array.buffers()
    offsets = np.frombuffer(offsets, np.int64)[array.offset : array.offset + n + 1]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def blocks(offsets: np.ndarray) -> Iterator[tuple[int, int]]:
    """Row ranges of at most BLOCK_BYTES and BLOCK_ROWS, one row at least."""
    row, n = 0, len(offsets) - 1
    while row < n:
        stop = int(np.searchsorted(offsets, offsets[row] + BLOCK_BYTES, "right")) - 1
        stop = min(max(stop, row + 1), row + BLOCK_ROWS, n)
        yield row, stop
        row = stop


def word_hashes(data: np.ndarray, offsets: np.ndarray, ends: np.ndarray = IS_SPACE, form: np.ndarray = LOWER):
    """(hash, row) of every word. ends: the bytes between words; form: what each byte counts as."""
    solid = ~ends[data]
    begin, end = solid.copy(), solid.copy()
    begin[1:] &= ~solid[:-1]
    end[:-1] &= ~solid[1:]
    inner = offsets[1:-1]
    inner = inner[(inner > 0) & (inner < len(data))]
    begin[inner] |= solid[inner]
    end[inner - 1] |= solid[inner - 1]
    first, last = np.flatnonzero(begin), np.flatnonzero(end) + 1
    up, down = Powers.of(len(data) + 1)
    table = _BYTE[form]
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(table[data] * up[: len(data)], out=total[1:])
    hashed = mix((total[last] - total[first]) * down[first] + (last - first).astype(np.uint64))
    return hashed, np.searchsorted(offsets, first, "right") - 1


def shingle_sets(data: np.ndarray, offsets: np.ndarray, k: int, ends: np.ndarray = IS_SPACE, form: np.ndarray = LOWER):
    """(hash, row), sorted by row and hash, of each row's distinct k-word shingles.

    A text with fewer words has its whole sequence as one; a text without words has none.
    """
    words, rows = word_hashes(data, offsets, ends, form)
    count = np.bincount(rows, minlength=len(offsets) - 1)
    factors = mix(np.arange(11, 11 + k, dtype=np.uint64)) | np.uint64(1)
    n = len(words) - k + 1
    if n > 0:
        joined = np.zeros(n, np.uint64)
        for i in range(k):
            joined += words[i : i + n] * factors[i]
        whole = rows[:n] == rows[k - 1 : k - 1 + n]
        hashed, owner = mix(joined[whole]), rows[:n][whole]
    else:
        hashed, owner = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    short = np.flatnonzero((count > 0) & (count < k))
    if len(short):
        starts = np.concatenate(([0], np.cumsum(count)))[short]
        joined = count[short].astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
        for i in range(k - 1):
            has = count[short] > i
            joined[has] += words[starts[has] + i] * factors[i]
        hashed, owner = np.concatenate((hashed, mix(joined))), np.concatenate((owner, short))
    order = np.lexsort((hashed, owner))
    hashed, owner = hashed[order], owner[order]
    fresh = np.ones(len(hashed), bool)
    fresh[1:] = (hashed[1:] != hashed[:-1]) | (owner[1:] != owner[:-1])
    return hashed[fresh], owner[fresh]


def rank_signatures(hashed: np.ndarray, owner: np.ndarray, n_rows: int, size: int) -> np.ndarray:
    """Permutation-rank signatures, `size` (a prime below 256) slots a row.

    Each element visits every slot once, in an order of its own (an affine walk over
    the prime), and leaves rank + fraction there; a slot keeps its minimum. As a rank
    j never beats a lower one, a row stops at the first rank that leaves no slot empty.
    """
    slots = np.full(n_rows * size, np.iinfo(np.uint64).max, np.uint64)
    at = (mix(hashed ^ np.uint64(0xA5A5A5A5DEADBEEF)) >> np.uint64(32)) % np.uint64(size)
    step = (mix(hashed ^ np.uint64(0x5A5A5A5A12345678)) >> np.uint64(32)) % np.uint64(size - 1) + np.uint64(1)
    at, step, owner = at.astype(np.int64), step.astype(np.int64), owner.astype(np.int64)
    for rank in range(size):
        if not len(hashed):
            break
        value = (mix(hashed + np.uint64(rank * _BASE % (1 << 64))) >> np.uint64(8)) | np.uint64(rank << 56)
        np.minimum.at(slots, owner * size + at, value)
        rows = np.unique(owner)
        full = np.zeros(n_rows, bool)
        full[rows] = slots.reshape(n_rows, size)[rows].max(axis=1) < np.uint64((rank + 1) << 56) if rank < 255 else True
        going = ~full[owner]
        hashed, owner, step = hashed[going], owner[going], step[going]
        at = (at[going] + step) % size
    return slots.reshape(n_rows, size)
