"""Vectorised word and shingle hashing on Arrow string columns.

Everything here works on the UTF-8 bytes of whole texts with numpy; no text is cut.  A column is walked in
blocks of documents (about ``BLOCK`` bytes, one document at least), so memory follows the block and the longest text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BLOCK = 1 << 18
_U = np.uint64
_MULT = 0x9E3779B97F4A7C15 | 1
_INV = pow(_MULT, -1, 1 << 64)

SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True

_upper = np.arange(256, dtype=np.uint8)
LOWER = np.where((_upper >= 65) & (_upper <= 90), _upper + 32, _upper).astype(np.uint8)

#: Separators of alphanumeric words: every ASCII byte but letters and digits; bytes of other scripts join words.
NOT_ALNUM = np.array([i < 128 and not chr(i).isalnum() for i in range(256)])


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (shifts and odd multiplications)."""
    x = x.astype(_U, copy=True)
    x ^= x >> _U(30)
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


_BYTE = mix(np.arange(1, 257, dtype=_U) * _U(_MULT))
_tables: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = 1 << max(16, int(n).bit_length())
    if size not in _tables:
        out = []
        for base in (_MULT, _INV):
            t = np.full(size, base, dtype=_U)
            t[0] = 1
            out.append(np.multiply.accumulate(t))
        if size <= 1 << 22:
            _tables[size] = (out[0], out[1])
        else:
            return out[0], out[1]
    return _tables[size]


class Block:
    """Words of some whole documents.  ``doc`` gives each word's document within the block."""

    __slots__ = ("buf", "docs", "starts", "first", "begin", "end", "doc", "hash", "offsets", "_cum", "_inv")

    def __init__(self, buf: np.ndarray, starts: np.ndarray, first: int, separators: np.ndarray):
        n = len(buf)
        self.buf, self.starts, self.first, self.docs = buf, starts, first, len(starts) - 1
        word = ~separators[buf] if n else np.zeros(0, bool)
        edge = np.zeros(n + 1, dtype=bool)
        edge[starts] = True
        before, after = word.copy(), word.copy()
        if n:
            before[1:] &= ~word[:-1] | edge[1:n]
            after[:-1] &= ~word[1:] | edge[1:n]
        self.begin = np.flatnonzero(before)
        self.end = np.flatnonzero(after) + 1
        power, inverse = _powers(n + 1)
        cum = np.zeros(n + 1, dtype=_U)
        np.cumsum(_BYTE[buf] * power[:n], out=cum[1:])
        self._cum, self._inv = cum, inverse
        self.hash = self.spans(self.begin, self.end)
        self.offsets = np.searchsorted(self.begin, starts)
        self.doc = np.repeat(np.arange(self.docs), np.diff(self.offsets))

    def spans(self, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hashes of byte ranges; equal bytes give equal hashes."""
        return mix((self._cum[end] - self._cum[begin]) * self._inv[begin])

    def shingles(self, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(hash, position of the first word) of every run of k words inside one document."""
        n = len(self.hash) - k + 1
        if n <= 0:
            return np.zeros(0, _U), np.zeros(0, np.int64)
        acc = np.zeros(n, dtype=_U)
        for j in range(k):
            acc *= _U(0xD6E8FEB86659FD93)
            acc += self.hash[j : j + n]
        at = np.flatnonzero(self.doc[:n] == self.doc[k - 1 :])
        return mix(acc[at]), at

    def text(self, i: int) -> str:
        return self.buf[self.starts[i] : self.starts[i + 1]].tobytes().decode("utf-8", "replace")


def blocks(column, lower: bool = True, separators: np.ndarray = SPACE) -> Iterator[Block]:
    """Blocks of a string column; a null counts as an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "") if column.null_count else column.cast(pa.large_string())
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(column.buffers()[2], dtype=np.uint8) if len(column) and column.buffers()[2] is not None else np.zeros(0, np.uint8)
    i = 0
    while i < len(column):
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + BLOCK, side="right")) - 1)
        buf = data[offsets[i] : offsets[j]]
        yield Block(LOWER[buf] if lower else buf, (offsets[i : j + 1] - offsets[i]).astype(np.int64), i, separators)
        i = j


def words_hash(words: list[str]) -> np.ndarray:
    """Hashes of single words, equal to those in blocks."""
    out = []
    for b in blocks(pa.array(words, pa.string()), lower=False, separators=np.zeros(256, bool)):
        out.append(b.spans(b.starts[:-1], b.starts[1:]))
    return np.concatenate(out) if out else np.zeros(0, _U)
