"""Surface statistics of texts, vectorised over a slice."""

from __future__ import annotations

import numpy as np

from .textkernel import _BASE, _BASE_INV, _BYTE_CODE, Words, _power, code_points, grams, inside, mix

_U = np.uint64

#: The characters counted as symbols.
SYMBOLS = "#*$%&|<>"
_IS_SYMBOL = np.zeros(256, dtype=bool)
_IS_SYMBOL[[ord(c) for c in SYMBOLS]] = True


def per_text(words_or_at: np.ndarray, flags: np.ndarray) -> np.ndarray:
    """Sum of per-byte (or per-word) values within each pair of boundaries."""
    run = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    return run[words_or_at[1:]] - run[words_or_at[:-1]]


def symbols(w: Words) -> np.ndarray:
    return per_text(w.text_at, _IS_SYMBOL[w.raw])


def word_chars(w: Words) -> np.ndarray:
    return per_text(w.first, code_points(w.raw, (w.start, w.end)))


def lines(w: Words) -> tuple[np.ndarray, np.ndarray]:
    r"""(lines with a word, those equal to an earlier line of the text), lines being split at \n."""
    n = len(w.raw)
    if n == 0:
        z = np.zeros(w.texts, dtype=np.int64)
        return z, z
    breaks = np.flatnonzero(w.raw == 10)
    start = np.union1d(w.text_at[:-1], breaks + 1)
    start = start[start < n]
    # A line ends at its break, or where the next text begins.
    limit = np.append(start[1:], n)
    end = np.where(w.raw[np.maximum(limit - 1, 0)] == 10, limit - 1, limit)
    worded = np.searchsorted(w.start, start) < np.searchsorted(w.start, end)
    run = np.concatenate([[_U(0)], np.cumsum(_BYTE_CODE[w.raw] * _power("b", _BASE, n))])
    h = mix((run[end] - run[start]) * _power("bi", _BASE_INV, n + 1)[start] ^ (end - start).astype(_U))
    text = np.searchsorted(w.text_at, start, side="right") - 1
    start, h, text = start[worded], h[worded], text[worded]
    order = np.lexsort((h, text))
    same = (h[order][1:] == h[order][:-1]) & (text[order][1:] == text[order][:-1])
    return np.bincount(text, minlength=w.texts), np.bincount(text[order][1:][same], minlength=w.texts)


def repeat_words(w: Words, h: np.ndarray, window: int = 3) -> np.ndarray:
    """Words within windows of ``window`` words found twice or more in their text."""
    ok = np.flatnonzero(inside(w.first, window))
    covered = np.zeros(len(w.start) + 1, dtype=np.int64)
    if len(ok):
        g, text = grams(h, window)[ok], w.text_of()[ok]
        order = np.lexsort((g, text))
        same = (g[order][1:] == g[order][:-1]) & (text[order][1:] == text[order][:-1])
        twice = np.zeros(len(ok), dtype=bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        np.add.at(covered, ok[twice], 1)
        np.add.at(covered, ok[twice] + window, -1)
    return per_text(w.first, np.cumsum(covered[:-1]) > 0)
