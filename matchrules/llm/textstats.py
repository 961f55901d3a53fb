"""Per-document statistics of whole texts, computed with numpy over code points."""

from __future__ import annotations

import zlib

import numpy as np

LOWER, UPPER, DIGIT, SPACE, COMMON, SYMBOL, OTHER = range(7)
QUALITY_NAMES = (
    "log_words", "log_chars", "mean_word", "sd_word", "distinct_words", "adjacent_repeat", "top_word",
    "distinct_pairs", "upper_share", "digit_share", "space_share", "common_punct", "symbol_share", "other_share",
    "line_words", "distinct_lines", "zip_ratio", "end_marks", "upper_words", "short_words", "long_words", "symbol_words",
)


def _classes() -> np.ndarray:
    table = np.full(0x10000, OTHER, np.uint8)
    for code in range(0x10000):
        char = chr(code)
        if char.isupper():
            table[code] = UPPER
        elif char.isalpha():
            table[code] = LOWER
        elif char.isdigit():
            table[code] = DIGIT
        elif char.isspace():
            table[code] = SPACE
    for char in ".,;:!?'\"()-":
        table[ord(char)] = COMMON
    for char in "#$%&*@^~|<>{}[]=+_\\/`":
        table[ord(char)] = SYMBOL
    return table


_TABLE: list[np.ndarray] = []


def class_table() -> np.ndarray:
    """Character class of each code point of the basic plane, built once a process."""
    if not _TABLE:
        _TABLE.append(_classes())
    return _TABLE[0]


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)


def class_counts(text: str) -> np.ndarray:
    codes = code_points(text)
    return np.bincount(class_table()[np.minimum(codes, 0xFFFF)], minlength=7)


def quality_stats(text: str | None) -> np.ndarray:
    """The statistics named in QUALITY_NAMES over the whole text; null and empty texts give zeros."""
    out = np.zeros(len(QUALITY_NAMES))
    if not text:
        return out
    counts = class_counts(text)
    chars = len(text)
    words = text.split()
    n = len(words)
    if n == 0:
        out[1] = np.log1p(chars)
        return out
    sizes = np.fromiter(map(len, words), np.int64, n)
    ids: dict[str, int] = {}
    codes = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, n)
    freq = np.bincount(codes)
    pairs = codes[:-1] * len(ids) + codes[1:]
    pairs.sort()
    distinct_pairs = 1 + int(np.count_nonzero(pairs[1:] != pairs[:-1])) if n > 1 else 1
    lines = [x for x in text.split("\n") if x]
    share = counts / chars
    raw = text.encode("utf-8", "surrogatepass")
    upper_words = sum(1 for w in ids if len(w) > 1 and w.isupper())
    last = sum(1 for w in ids if w[-1] in "#$%&*!|")
    out[:] = (
        np.log1p(n), np.log1p(chars), np.log(sizes.mean()), np.log1p(sizes.std()),
        np.log(len(ids) / n), np.sqrt(np.mean(codes[1:] == codes[:-1]) if n > 1 else 0.0), np.sqrt(freq.max() / n),
        np.log(distinct_pairs / max(n - 1, 1)), np.sqrt(share[UPPER]), np.sqrt(share[DIGIT]), np.sqrt(share[SPACE]),
        np.sqrt(share[COMMON]), np.sqrt(share[SYMBOL]), np.sqrt(share[OTHER]), np.log1p(n / max(len(lines), 1)),
        np.log(len(set(lines)) / max(len(lines), 1)) if lines else 0.0, np.log(len(zlib.compress(raw, 1)) / len(raw)),
        np.sqrt(sum(text.count(c) for c in ".!?") / n), np.sqrt(upper_words / len(ids)),
        np.sqrt(np.mean(sizes <= 2)), np.sqrt(np.mean(sizes >= 14)), np.sqrt(last / len(ids)),
    )
    return out
