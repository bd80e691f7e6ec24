"""Vectorised word kernels over Arrow text columns.

Texts are read as UTF-8 bytes.  A word is a maximal run of bytes other than
0x20 and 0x09-0x0D, so multi-byte characters are never cut.  A null text
counts as empty.  Work goes through slices of about ``CHUNK`` bytes of whole
texts, so memory follows the largest text, not the batch.

Words and lines are named by 64-bit hashes: a polynomial over a random byte
table, mixed with the length.  Two different words share a hash with a
probability near 2**-64.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK = 1 << 20
_U = np.uint64
_K1, _K2, _K3 = _U(0x9E3779B97F4A7C15), _U(0xBF58476D1CE4E5B9), _U(0x94D049BB133111EB)


try:
    _trim = ctypes.CDLL("libc.so.6").malloc_trim
except (OSError, AttributeError):  # another C library
    _trim = None


def released() -> None:
    """Gives freed memory back to the system: workers live on between tasks and would keep their peaks."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective scrambling of unsigned 64-bit values."""
    x = (x ^ (x >> _U(30))) * _K2
    x = (x ^ (x >> _U(27))) * _K3
    return x ^ (x >> _U(31))


def seeds(n: int, salt: int = 0) -> np.ndarray:
    """n fixed unsigned 64-bit values that differ with the salt."""
    return mix64((np.arange(1, n + 1, dtype=_U) + _U(salt) * _U(1 << 32)) * _K1)


_BYTE = seeds(256, 7)
_BASE = _U(0xD1342543DE82EF95)
_BASE_INV = _U(pow(int(_BASE), -1, 1 << 64))
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_powers: list[np.ndarray] = [np.ones(1, _U), np.ones(1, _U)]


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, CHUNK + (CHUNK >> 1))
        for k, base in enumerate((_BASE, _BASE_INV)):
            step = np.full(size, base, _U)
            step[0] = 1
            _powers[k] = np.multiply.accumulate(step)
    return _powers[0], _powers[1]


class Slice:
    """Some texts of a batch: bytes, offsets into them, and the first text's row in the batch."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, row: int):
        self.data, self.offsets, self.row, self.n = data, offsets, row, len(offsets) - 1

    def per_text(self, mask: np.ndarray) -> np.ndarray:
        """How many bytes of each text are marked."""
        total = np.concatenate(([0], np.cumsum(mask, dtype=np.int64)))
        return total[self.offsets[1:]] - total[self.offsets[:-1]]

    def words(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start, end and text of every word, in order."""
        inside = ~_SPACE[self.data]
        first = np.zeros(len(inside) + 1, dtype=bool)
        first[self.offsets] = True
        before = np.empty_like(inside)
        before[:1], before[1:] = False, inside[:-1]
        starts = np.flatnonzero(inside & (~before | first[:-1]))
        after = np.empty_like(inside)
        after[-1:], after[:-1] = False, inside[1:]
        ends = np.flatnonzero(inside & (~after | first[1:])) + 1
        return starts, ends, np.searchsorted(self.offsets, starts, side="right") - 1

    def hashes(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """A 64-bit hash of each span of bytes."""
        up, down = _power_tables(len(self.data) + 1)
        run = np.empty(len(self.data) + 1, _U)
        run[0] = 0
        np.cumsum(_BYTE[self.data] * up[: len(self.data)], out=run[1:])
        return mix64((run[ends] - run[starts]) * down[starts] + (ends - starts).astype(_U) * _K1)

    def spans(self, starts: np.ndarray, ends: np.ndarray) -> pa.Array:
        """The spans as a binary column; starts must ascend and spans must not overlap."""
        lengths = ends - starts
        offsets = np.concatenate(([0], np.cumsum(lengths)))
        where = np.repeat(starts - offsets[:-1], lengths) + np.arange(offsets[-1])
        return pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(starts), [None, pa.py_buffer(offsets.astype(np.int64)), pa.py_buffer(self.data[where])])


def text_bytes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a text column."""
    if texts.null_count:
        texts = pc.fill_null(texts, "")
    texts = texts.cast(pa.large_string())
    _, offsets, data = texts.buffers()
    offsets = np.frombuffer(offsets, np.int64)[texts.offset : texts.offset + len(texts) + 1] if len(texts) else np.zeros(1, np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), offsets


def slices(texts: pa.Array, lower: bool = False, chunk: int = CHUNK) -> Iterator[Slice]:
    """The column in slices of whole texts; A-Z lower-cased if asked."""
    released()
    data, offsets = text_bytes(texts)
    lo, n = 0, len(offsets) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + chunk, side="right")) - 1)
        part = data[offsets[lo] : offsets[hi]]
        yield Slice(_LOWER[part] if lower else part, offsets[lo : hi + 1] - offsets[lo], lo)
        lo = hi


def keyed(hashes: np.ndarray, text: np.ndarray) -> np.ndarray:
    """Hashes made distinct by text."""
    return mix64(hashes ^ (text.astype(_U) * _K1))


def windows(hashes: np.ndarray, text: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of every run of ``width`` words inside one text, and the position of its first word."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, _U), np.zeros(0, np.int64)
    at = np.flatnonzero(text[:n] == text[width - 1 :])
    run = hashes[at]
    for k in range(1, width):
        run = mix64(run * _K1 + hashes[at + k])
    return run, at


def distinct(keys: np.ndarray) -> np.ndarray:
    """Positions of one occurrence of each key, ordered by key."""
    order = np.argsort(keys)
    ranked = keys[order]
    new = np.ones(len(keys), dtype=bool)
    new[1:] = ranked[1:] != ranked[:-1]
    return order[new]


def repeated(keys: np.ndarray) -> np.ndarray:
    """Marks the keys that occur more than once."""
    ranked = np.sort(keys)
    twice = ranked[1:][ranked[1:] == ranked[:-1]]
    if not len(twice):
        return np.zeros(len(keys), dtype=bool)
    twice = twice[np.concatenate(([True], twice[1:] != twice[:-1]))]
    at = np.minimum(np.searchsorted(twice, keys), len(twice) - 1)
    return twice[at] == keys
