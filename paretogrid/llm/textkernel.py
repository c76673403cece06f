"""Vectorised tokenising and hashing of Arrow text columns, shared by the operators.

Text is handled as UTF-8 bytes.  Every word class used here is defined on ASCII
separators only, so a word of code points is a word of bytes.  A kernel call sees at
most ``SLICE_BYTES`` of text, or one text if that is longer, so memory follows the
longest text and not the Arrow batch.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1_000_000
_U = np.uint64

#: Odd multipliers of the rolling hashes; any odd 64-bit values do.
_BASE = _U(0x9E3779B97F4A7C15)
_GRAM = _U(0xD1B54A32D192ED03)


def mix(x: np.ndarray, seed: int = 0) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift-multiply), vectorised."""
    x = x + _U(0x9E3779B97F4A7C15 * (seed + 1) & 0xFFFFFFFFFFFFFFFF)
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_BYTE_CODE = mix(np.arange(256, dtype=_U), 77)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32

#: Words ``[^\x20\x09-\x0D]+``.
SPACED = np.ones(256, dtype=bool)
SPACED[[32, 9, 10, 11, 12, 13]] = False
#: Words ``[^\x00-\x2F\x3A-\x60\x7B-\x7F]+`` of lower-cased text.
ALNUM = np.zeros(256, dtype=bool)
ALNUM[48:58] = ALNUM[97:123] = ALNUM[128:] = True

_powers: dict[str, np.ndarray] = {}


def _power(name: str, base: np.uint64, n: int) -> np.ndarray:
    have = _powers.get(name)
    if have is None or len(have) < n:
        p = np.full(max(n, 1 << 16), base, dtype=_U)
        p[0] = 1
        np.multiply.accumulate(p, out=p)
        if n > 4 * SLICE_BYTES:
            return p
        _powers[name] = have = p
    return have[:n]


def _inverse(x: np.uint64) -> np.uint64:
    """Inverse of an odd number modulo 2**64."""
    a = int(x)
    y = a
    for _ in range(6):
        y = y * (2 - a * y) & 0xFFFFFFFFFFFFFFFF
    return _U(y)


_BASE_INV = _inverse(_BASE)


@dataclass
class Words:
    """Words of some texts: byte spans in ``data``, and which text each belongs to."""

    data: np.ndarray  # bytes after folding
    raw: np.ndarray  # bytes as given
    text_at: np.ndarray  # text boundaries in bytes, one more than texts
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray  # index of each text's first word, one more than texts

    @property
    def texts(self) -> int:
        return len(self.text_at) - 1

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def text_of(self) -> np.ndarray:
        return np.repeat(np.arange(self.texts, dtype=np.int64), self.counts)

    def hashes(self, seed: int = 0) -> np.ndarray:
        """A 64-bit hash of each word's bytes and length."""
        n = len(self.data)
        run = np.empty(n + 1, dtype=_U)
        run[0] = 0
        np.cumsum((_BYTE_CODE if not seed else mix(_BYTE_CODE, seed))[self.data] * _power("b", _BASE, n), out=run[1:])
        h = (run[self.end] - run[self.start]) * _power("bi", _BASE_INV, n + 1)[self.start]
        return mix(h ^ (self.end - self.start).astype(_U), seed + 1)

    def words_of(self, k: int) -> list[bytes]:
        a, b = self.first[k], self.first[k + 1]
        view = self.data.tobytes()
        return [view[s:e] for s, e in zip(self.start[a:b].tolist(), self.end[a:b].tolist(), strict=True)]


def grams(h: np.ndarray, k: int, seed: int = 0) -> np.ndarray:
    """Hash of each k consecutive word hashes: entry i covers words i .. i+k-1; len(h)-k+1 entries."""
    n = len(h) - k + 1
    if n <= 0:
        return np.empty(0, dtype=_U)
    out = h[:n].copy() if not seed else mix(h[:n], seed)
    if k <= 8:
        for j in range(1, k):
            out = out * _GRAM + h[j : j + n]
        return mix(out, seed)
    hs = h if not seed else mix(h, seed)
    run = np.empty(len(h) + 1, dtype=_U)
    run[0] = 0
    np.cumsum(hs * _power("g", _GRAM, len(h)), out=run[1:])
    return mix((run[k:] - run[:-k]) * _power("gi", _inverse(_GRAM), n), seed)


def inside(first: np.ndarray, k: int) -> np.ndarray:
    """For each word index with k-1 successors: is the k-gram from there within one text?"""
    n = int(first[-1]) - k + 1
    if n <= 0:
        return np.empty(0, dtype=bool)
    ok = np.ones(n, dtype=bool)
    if k > 1:
        ends = np.repeat(first[1:], np.diff(first))[:n]
        ok = np.arange(k, n + k, dtype=np.int64) <= ends
    return ok


def tokenize(data: np.ndarray, text_at: np.ndarray, word_bytes: np.ndarray = SPACED, lower: bool = False) -> Words:
    """Split concatenated texts (bytes and boundaries) into words."""
    raw = data
    if lower:
        data = _LOWER[data]
    n = len(data)
    if n == 0:
        z = np.empty(0, dtype=np.int64)
        return Words(data, raw, text_at, z, z, np.zeros(len(text_at), dtype=np.int64))
    is_word = word_bytes[data]
    before = np.empty(n, dtype=bool)
    before[0] = False
    before[1:] = is_word[:-1]
    inner = text_at[(text_at > 0) & (text_at < n)]
    before[inner] = False
    start = np.flatnonzero(is_word & ~before)
    after = np.empty(n, dtype=bool)
    after[-1] = False
    after[:-1] = is_word[1:]
    after[inner - 1] = False
    end = np.flatnonzero(is_word & ~after) + 1
    return Words(data, raw, text_at, start, end, np.searchsorted(start, text_at).astype(np.int64))


def text_slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, boundaries) over a string column; null counts as empty.

    A slice holds at most ``limit`` bytes unless a single text is longer.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    if len(column) == 0:
        return
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if not wide and not (pa.types.is_string(column.type) or pa.types.is_binary(column.type)):
        column = column.cast(pa.large_string())
        wide = True
    _, offsets, values = column.buffers()
    at = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(values, dtype=np.uint8) if values is not None and values.size else np.empty(0, dtype=np.uint8)
    k = 0
    while k < len(column):
        stop = int(np.searchsorted(at, at[k] + limit, side="right")) - 1
        stop = min(max(stop, k + 1), len(column))
        yield k, stop, data[at[k] : at[stop]], at[k : stop + 1] - at[k]
        k = stop


def code_points(data: np.ndarray, spans: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """Code points within byte spans (start, end)."""
    run = np.empty(len(data) + 1, dtype=np.int64)
    run[0] = 0
    np.cumsum((data & 0xC0) != 0x80, out=run[1:])
    return run[spans[1]] - run[spans[0]]


def joined(words: Words, keep: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The kept words of each text joined by one space: (bytes, boundaries).  Uses the raw bytes."""
    s, e = words.start[keep], words.end[keep]
    who = words.text_of()[keep]
    n = words.texts
    size = np.bincount(who, weights=(e - s + 1), minlength=n).astype(np.int64) if len(s) else np.zeros(n, dtype=np.int64)
    at = np.concatenate([[0], np.cumsum(np.maximum(size - 1, 0))])
    if not len(s):
        return np.empty(0, dtype=np.uint8), at
    length = e - s + 1  # with a following space
    total = int(length.sum())
    begin = np.cumsum(length) - length
    step = np.ones(total, dtype=np.int64)
    step[0] = s[0]
    step[begin[1:]] = s[1:] - (e[:-1])
    source = np.cumsum(step)
    out = words.raw[np.minimum(source, len(words.raw) - 1)]
    out[begin + length - 1] = 32
    last = np.flatnonzero(np.append(who[1:] != who[:-1], True))
    mask = np.ones(total, dtype=bool)
    mask[begin[last] + length[last] - 1] = False
    return out[mask], at
