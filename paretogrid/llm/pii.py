r"""Personal data by fixed patterns and a semi-Markov conditional random field.

The base patterns are exact and always stay.  The model adds spans they miss.  A text's
candidate words are those with a digit, an @ or a bracketed "at"; all other words are
outside any entity, so the text falls into runs of adjacent candidate words, and the best
labelling of the whole text is that of its runs.  Within a run, every segment of up to
``LONGEST`` words is scored as a whole for every type from features of the span (digits,
separators, check sums, shape, the word before it), neighbouring labels by a transition
score, and dynamic programming picks the best segmentation.  Weights maximise the
conditional log-likelihood of generated examples (``examples``), by forward-backward; they
are fitted in each driver in about a second and are the same each time.

Memory: one slice of text and one run of candidate words, which is decoded whole.

Defined results: a null text counts as empty and has no spans; a model span that touches
a base span is left out; repeated rows each give a row; an empty table gives none.
"""

from __future__ import annotations

import random
import re
from bisect import bisect_left
from collections.abc import Sequence
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .base import map_texts
from .textkernel import SPACED, tokenize

#: The base patterns.
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")

KINDS = ("email", "ip", "card", "phone", "secret")
BASE_KINDS = KINDS[:4]
LONGEST = 5


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        x = ord(c) - 48
        if k % 2:
            x = 2 * x - 9 * (x > 4)
        total += x
    return total % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if "0" <= c <= "9")


def _small(parts: Sequence[str]) -> bool:
    return all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in parts)


_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
#: IP, tried only where a run of digits starts: if it fails there, it fails within the run.
_IP_RUN = re.compile(r"(?<![0-9])" + IP.pattern)


def emails(text: str) -> list[tuple[int, int]]:
    """Matches of EMAIL, found from each @ backwards, so that long words cost their length only."""
    out, done, at = [], 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _LOCAL:
            start -= 1
        m = _DOMAIN.match(text, at + 1) if start < at else None
        if m:
            out.append((start, m.end()))
            done = m.end()
        at = text.find("@", m.end() if m else at + 1)
    return out


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(kind number, start, end) in code points, by kind then start."""
    out = []
    if "@" in text:
        out += [(0, *x) for x in emails(text)]
    if "." in text:
        out += [(1, *m.span()) for m in _IP_RUN.finditer(text) if _small(m.group().split("."))]
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 16:
            d = _digits(m.group())
            if 16 <= len(d) <= 19 and luhn(d):
                out.append((2, *m.span()))
    if "+" in text:
        out += [(3, *m.span()) for m in PHONE.finditer(text) if 8 <= len(_digits(m.group())) <= 15]
    return out


# ---- the model ----

_TRIM = "\"'`,;:!?<>|*#$%&=~"
_KEYWORDS = {"token", "key", "secret", "password", "passwd", "api", "apikey", "api_key", "bearer"}
_CALL = {"phone", "tel", "call", "fax", "mobile", "cell"}
_AT = re.compile(r"[\[(]at[\])]")
_QUAD = re.compile(r"[0-9]{1,3}(\.[0-9]{1,3}){3}")
_MAIL = re.compile(r"[\w.%+-]+(@|[\[(]at[\])])[\w-]+((\.|[\[(]dot[\])])[\w-]+)+")
_GROUPED = re.compile(r"(\(?[0-9]{2,4}\)?[ .-]?){2,4}[0-9]{2,4}")
_KEYLIKE = re.compile(r"[A-Za-z0-9_/+=-]{20,}")
FEATURES = 34


def span_features(words: Sequence[str], before: str) -> list[int]:
    """Active features of a whole segment."""
    s = " ".join(words)
    d = _digits(s)
    n, compact = len(d), s.replace(" ", "")
    letters = sum(c.isalpha() for c in s)
    before = before.lower().strip(_TRIM + ".()[]{}")
    on = [0, min(len(words), 5)]
    on.append(6 + int(np.searchsorted([1, 4, 7, 9, 12, 16, 20], n, side="right")))  # 6..13
    flags = (
        "@" in s,
        bool(_AT.search(s)),
        bool(_MAIL.fullmatch(s)),
        bool(_QUAD.fullmatch(s)) and _small(s.split(".")),
        16 <= n <= 19 and luhn(d) and not letters,
        16 <= n <= 19 and not letters and not luhn(d),
        s.startswith("+"),
        "(" in s and ")" in s,
        letters == 0,
        letters > 0 and n > 0,
        bool(_GROUPED.fullmatch(s)) and 9 <= n <= 12,
        len(words) == 1 and bool(_KEYLIKE.fullmatch(s)) and letters >= 4 and n >= 4,
        before in _KEYWORDS,
        before in _CALL,
        compact.count(".") == 1,
        compact.count(".") >= 2,
        compact.count("-") >= 1,
        "/" in s or ":" in s,
        n == len(s),
        len(s) >= 40,
    )
    return on + [14 + k for k, f in enumerate(flags) if f]


def _trimmed(word: str) -> tuple[int, int]:
    """The part of a word without surrounding punctuation."""
    a, b = 0, len(word)
    while a < b and word[a] in _TRIM + ".[{" or a < b and word[a] == "(" and ")" not in word[a:]:
        a += 1
    while a < b and (word[b - 1] in _TRIM + ".]}" or word[b - 1] == ")" and "(" not in word[a:b]):
        b -= 1
    return a, b


def segments(words: Sequence[str], before: str) -> dict[tuple[int, int], list[int]]:
    """Features of all candidate segments (start, end) of a run of trimmed words."""
    return {(i, j): span_features(words[i:j], words[i - 1] if i else before) for i in range(len(words)) for j in range(i + 1, min(i + LONGEST, len(words)) + 1)}


LABELS = 1 + len(KINDS)  # 0 is outside


def _scores(feats: dict, w: np.ndarray) -> dict[tuple[int, int], np.ndarray]:
    return {k: w[f].sum(axis=0) for k, f in feats.items()}


def _allowed(i: int, j: int, label: int) -> bool:
    return label > 0 or j == i + 1


def _log_sum(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis=axis, keepdims=True)
    return (m + np.log(np.exp(x - m).sum(axis=axis, keepdims=True))).squeeze(axis)


def _likelihood(feats: dict, gold: list[tuple[int, int, int]], n: int, w: np.ndarray, t: np.ndarray, gw: np.ndarray, gt: np.ndarray) -> float:
    """Adds the gradient of log p(gold) to gw and gt; returns log p.  Row LABELS of ``t`` is the start."""
    s = _scores(feats, w)
    bad = -1e9
    ahead = np.full((n + 1, LABELS), bad)  # best mass of prefixes that end in a label
    enter = [None] * (n + 1)  # mass of entering each label at a place
    for i in range(n + 1):
        if i:
            parts = []
            for k in range(max(0, i - LONGEST), i):
                x = enter[k] + s[k, i]
                if i - k > 1:
                    x = x.copy()
                    x[0] = bad
                parts.append(x)
            ahead[i] = _log_sum(np.array(parts), 0)
        enter[i] = t[LABELS].copy() if i == 0 else _log_sum(ahead[i][:, None] + t[:LABELS], 0)
    total = _log_sum(ahead[n], 0)
    behind = np.full((n + 1, LABELS), bad)  # mass of suffixes after a label ends at a place
    behind[n] = 0
    for i in range(n - 1, -1, -1):
        leave = []
        for j in range(i + 1, min(i + LONGEST, n) + 1):
            x = s[i, j] + behind[j]
            if j - i > 1:
                x = x.copy()
                x[0] = bad
            leave.append(x)
        out = _log_sum(np.array(leave), 0)
        behind[i] = _log_sum(t[:LABELS] + out[None, :], 1)
        into = np.exp((ahead[i][:, None] + t[:LABELS] if i else t[LABELS][None, :]) + out[None, :] - total)
        if i:
            gt[:LABELS] -= into
        else:
            gt[LABELS] -= into[0]
        for j in range(i + 1, min(i + LONGEST, n) + 1):
            p = np.exp(enter[i] + s[i, j] + behind[j] - total)
            if j - i > 1:
                p[0] = 0
            gw[feats[i, j]] -= p
    value, last = 0.0, LABELS
    for i, j, label in gold:
        value += s[i, j][label] + t[last, label]
        gw[feats[i, j], label] += 1
        gt[last, label] += 1
        last = label
    return float(value - total)


def _fill(rng: random.Random, n: int, letters: str = "0123456789") -> str:
    return "".join(rng.choice(letters) for _ in range(n))


def _card(rng: random.Random) -> str:
    body = _fill(rng, 15)
    return next(body + c for c in "0123456789" if luhn(body + c))


def examples(n: int = 700, seed: int = 11) -> list[tuple[list[str], str, list[tuple[int, int, int]]]]:
    """(run of words, word before it, gold segments): generated entities and look-alikes."""
    rng = random.Random(seed)
    word = lambda a=3, b=9: _fill(rng, rng.randint(a, b), "abcdefghiklmnoprstuvwz")

    def email() -> list[str]:
        host = f"{word()}.{rng.choice(['com', 'org', 'net', 'example.com', 'co.uk'])}"
        return [rng.choice([f"{word()}.{rng.randint(1, 99)}@mail{rng.randint(1, 9)}.{host}", f"{word()}@{host}", f"{word()}(at){host}", f"{word()}[at]{host.replace('.', '[dot]')}"])]

    def ip() -> list[str]:
        return [".".join(str(rng.randint(0, 255)) for _ in range(4))]

    def card() -> list[str]:
        c = _card(rng)
        four = [c[i : i + 4] for i in range(0, 16, 4)]
        return rng.choice([[c], four, ["-".join(four)], [".".join(four)]])

    def phone() -> list[str]:
        a, b, c = str(rng.randint(200, 999)), str(rng.randint(200, 999)), _fill(rng, 4)
        return rng.choice([[f"+{rng.randint(1, 99)}", f"({a})", f"{b}-{c}"], [f"({a})", f"{b}-{c}"], [f"{a}-{b}-{c}"], [f"{a}.{b}.{c}"], [f"+{rng.randint(1, 99)}", a, b + c], [a, b, c]])

    def secret() -> list[str]:
        body = lambda n, x: _fill(rng, n - 8, x) + _fill(rng, 4) + _fill(rng, 4, "abcdef")
        return [rng.choice([body(rng.choice([32, 40, 64]), "0123456789abcdef"), "sk_live_" + body(24, "abcdefXYZ0123456789"), "ghp_" + body(36, "abcXYZ0123456789"), "AKIA" + _fill(rng, 4) + _fill(rng, 12, "ABCDEFGH2345")])]

    def number() -> list[str]:
        return [
            rng.choice(
                [
                    str(rng.randint(1, 9999)),
                    f"{rng.randint(0, 20)}.{rng.randint(0, 9)}",
                    f"{rng.randint(1, 999)},{_fill(rng, 3)}",
                    f"{rng.randint(0, 23)}:{rng.randint(10, 59)}",
                    f"20{rng.randint(10, 29)}-{rng.randint(10, 12)}-{rng.randint(10, 28)}",
                    f"{rng.randint(10, 28)}/{rng.randint(10, 12)}/20{rng.randint(10, 29)}",
                    f"{rng.randint(1, 9)}.{rng.randint(0, 20)}.{rng.randint(0, 20)}",
                    f"{rng.choice(['v', 'mail', 'src', 'a'])}{rng.randint(1, 99)}",
                    _fill(rng, rng.choice([5, 6, 7, 8, 10, 13, 14])),
                    _fill(rng, 4, "0123456789abcdef"),
                    f"{word()}@{word()}",
                    f"{word()}-{rng.randint(1, 999)}",
                ]
            )
        ]

    made = [(email, 1), (ip, 2), (card, 3), (phone, 4), (secret, 5)]
    out = []
    for _ in range(n):
        words, gold = [], []
        for _ in range(rng.choice([1, 1, 1, 2, 3])):
            if rng.random() < 0.5:
                make, label = rng.choice(made)
                own = make()
                gold.append((len(words), len(words) + len(own), label))
            else:
                own = number()
                if len(own[0]) == 16 and luhn(own[0]):
                    continue
                gold.append((len(words), len(words) + 1, 0))
            words += own
        if words:
            out.append((words, rng.choice([word(), word(), "token", "key", "phone", ""]), gold))
    return out


@lru_cache(maxsize=1)
def fitted(steps: int = 60, ridge: float = 0.02) -> tuple[np.ndarray, np.ndarray]:
    """Segment weights (features by labels) and transition weights."""
    data = [(segments(words, before), gold, len(words)) for words, before, gold in examples()]
    w, t = np.zeros((FEATURES, LABELS)), np.zeros((LABELS + 1, LABELS))
    state = [np.zeros_like(w), np.zeros_like(w), np.zeros_like(t), np.zeros_like(t)]
    for step in range(1, steps + 1):
        gw, gt = -ridge * w, -ridge * t
        for feats, gold, n in data:
            _likelihood(feats, gold, n, w, t, gw, gt)
        for x, g, k in ((w, gw, 0), (t, gt, 2)):
            state[k] = 0.8 * state[k] + 0.2 * g
            state[k + 1] = 0.95 * state[k + 1] + 0.05 * g * g
            x += 0.25 * (state[k] / (1 - 0.8**step)) / (np.sqrt(state[k + 1] / (1 - 0.95**step)) + 1e-6)
    return w, t


def decode(words: Sequence[str], before: str, w: np.ndarray, t: np.ndarray) -> list[tuple[int, int, int]]:
    """The best segmentation of a whole run: (start, end, label), outside words left out.

    Segments are scored as they are reached, so time and memory are linear in the run.
    """
    n = len(words)
    best = np.full((n + 1, LABELS), -np.inf)
    begin, last = np.zeros((n + 1, LABELS), dtype=np.int64), np.zeros((n + 1, LABELS), dtype=np.int8)
    for j in range(1, n + 1):
        for i in range(max(0, j - LONGEST), j):
            arrive = t[LABELS][None, :] if i == 0 else best[i][:, None] + t[:LABELS]
            value = arrive.max(axis=0) + w[span_features(words[i:j], words[i - 1] if i else before)].sum(axis=0)
            if j > i + 1:
                value[0] = -np.inf  # outside words go one by one
            better = value > best[j]
            if better.any():
                best[j, better], begin[j, better], last[j, better] = value[better], i, arrive.argmax(axis=0)[better]
    out, j, label = [], n, int(best[n].argmax())
    while j > 0:
        if label:
            out.append((int(begin[j, label]), j, label))
        j, label = int(begin[j, label]), int(last[j, label])
    return out[::-1]


def model_spans(text: str, runs: list[list[tuple[int, int]]], w, t, memo: dict) -> list[tuple[int, int, int]]:
    """Spans of the runs of candidate words, given as code-point spans."""
    out = []
    for run in runs:
        trimmed = []
        for a, b in run:
            x, y = _trimmed(text[a:b])
            trimmed.append((a + x, a + y) if x < y else (a, b))
        head = text[max(0, run[0][0] - 40) : run[0][0]].split()
        if head and head[-1] in ("=", ":", "=>"):
            head.pop()
        before = head[-1] if head else ""
        words = [text[a:b] for a, b in trimmed]
        if len(words) == 1:  # most runs; what decides them is the features alone
            feats = tuple(span_features(words, before))
            if feats not in memo:
                memo[feats] = int((w[list(feats)].sum(axis=0) + t[LABELS]).argmax())
            found = [(0, 1, memo[feats])] if memo[feats] else []
        else:
            found = decode(words, before, w, t)
        out += [(label - 1, trimmed[i][0], trimmed[j - 1][1]) for i, j, label in found]
    return out


def all_spans(text: str, runs: list[list[tuple[int, int]]], w, t, memo: dict) -> tuple[list, list]:
    """(base spans, model spans that touch no base span), sorted by kind and start."""
    base = base_spans(text)
    united: list[list[int]] = []
    for a, b in sorted((a, b) for _, a, b in base):
        if united and a < united[-1][1]:
            united[-1][1] = max(united[-1][1], b)
        else:
            united.append([a, b])
    starts = [a for a, _ in united]
    extra = []
    for kind, a, b in model_spans(text, runs, w, t, memo):
        k = bisect_left(starts, b) - 1  # the last base stretch that starts before b
        if k < 0 or united[k][1] <= a:
            extra.append((kind, a, b))
    return base, sorted(extra)


_TRIGGER = np.zeros(256, dtype=bool)
_TRIGGER[48:58] = True
_TRIGGER[ord("@")] = True


def _runs_by_text(data: np.ndarray, at: np.ndarray) -> dict[int, list[list[tuple[int, int]]]]:
    """For each text with candidate words: its runs, as code-point spans."""
    w = tokenize(data, at, SPACED)
    if not len(w.start):
        return {}
    mark = _TRIGGER[data]
    raw = data.tobytes()
    if b"at)" in raw or b"at]" in raw:
        for m in re.finditer(rb"[\[(]at[\])]", raw):
            mark[m.start()] = True
    run = np.concatenate([[0], np.cumsum(mark)])
    chosen = np.flatnonzero(run[w.end] > run[w.start])
    if not len(chosen):
        return {}
    points = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    text = np.searchsorted(w.first, chosen, side="right") - 1
    a = (points[w.start[chosen]] - points[at[text]]).tolist()
    b = (points[w.end[chosen]] - points[at[text]]).tolist()
    fresh = np.append(True, (chosen[1:] != chosen[:-1] + 1) | (text[1:] != text[:-1])).tolist()
    out: dict[int, list[list[tuple[int, int]]]] = {}
    for k, t in enumerate(text.tolist()):
        runs = out.setdefault(t, [])
        if fresh[k]:
            runs.append([])
        runs[-1].append((a[k], b[k]))
    return out


SPAN = "array<struct<kind:string,start:bigint,end:bigint>>"


def find_private(docs: DataFrame, *, text: str = "text", keep: Sequence[str] = ("doc_id",), mask: bool = False) -> DataFrame:
    """``keep`` columns, base_spans and spans (base and model), by kind then start.

    With ``mask``, also masked_text: each outermost span replaced by its kind in brackets.
    """
    w, t = fitted()

    def make():
        memo: dict = {}

        def kernel(data, at):
            runs = _runs_by_text(data, at)
            raw = data.tobytes()
            base_rows, all_rows, masked = [], [], []
            for k in range(len(at) - 1):
                own = raw[at[k] : at[k + 1]].decode("utf-8", "replace") if k in runs or mask else ""
                base, extra = all_spans(own, runs[k], w, t, memo) if k in runs else ([], [])
                named = lambda x: [{"kind": KINDS[c], "start": a, "end": b} for c, a, b in x]
                base_rows.append(named(base))
                all_rows.append(named(sorted(base + extra)))
                if mask:
                    masked.append(masked_text(own, base + extra) if k in runs else own)
            kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))
            out = [pa.array(base_rows, type=kind), pa.array(all_rows, type=kind)]
            return [*out, masked] if mask else out

        return kernel

    return map_texts(docs, text, keep, f"base_spans {SPAN}, spans {SPAN}" + ", masked_text string" * mask, make)


def masked_text(text: str, spans: list[tuple[int, int, int]]) -> str:
    """The text with spans replaced; of overlapping ones, their union under the first one's kind."""
    out, at = [], 0
    merged: list[list[int]] = []
    for kind, a, b in sorted(spans, key=lambda x: (x[1], -x[2], x[0])):
        if merged and a < merged[-1][2]:
            merged[-1][2] = max(merged[-1][2], b)
        else:
            merged.append([kind, a, b])
    for kind, a, b in merged:
        out += [text[at:a], f"[{KINDS[kind].upper()}]"]
        at = b
    return "".join([*out, text[at:]])
