"""Alignment and Jaro scores, which built-in expressions can't say: dynamic programming over whole Arrow batches.

Pairs of a batch are padded to the longest of a group of similar lengths and worked on together, cell by cell.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

#: Scores of equal and different characters, of a gap, and of opening and extending one.
MATCH, MISMATCH, GAP, OPEN, EXTEND = 2.0, -1.0, -1.0, -2.0, -0.5


def _padded(texts: list[str], width: int, fill: int) -> np.ndarray:
    out = np.full((len(texts), width), fill, np.int64)
    for i, t in enumerate(texts):
        out[i, : len(t)] = np.frombuffer(t.encode("utf-32-le", "surrogatepass"), np.uint32)
    return out


def _global(a: np.ndarray, b: np.ndarray, la: np.ndarray, lb: np.ndarray) -> np.ndarray:
    """Needleman-Wunsch distance (unit costs of mismatch and gap) over the longer length, as a similarity."""
    n, wa, wb = len(a), a.shape[1], b.shape[1]
    row = np.tile(np.arange(wb + 1.0), (n, 1))
    out = np.where(la == 0, lb.astype(float), 0.0)
    for i in range(1, wa + 1):
        new = np.empty_like(row)
        new[:, 0] = i
        for j in range(1, wb + 1):
            new[:, j] = np.minimum(np.minimum(row[:, j], new[:, j - 1]) + 1, row[:, j - 1] + (a[:, i - 1] != b[:, j - 1]))
        row = new
        done = la == i
        out[done] = row[done, lb[done]]
    return 1 - out / np.maximum(np.maximum(la, lb), 1)


def _local(a: np.ndarray, b: np.ndarray, la: np.ndarray, lb: np.ndarray) -> np.ndarray:
    """Smith-Waterman score over that of the shorter text with itself."""
    n, wa, wb = len(a), a.shape[1], b.shape[1]
    row, best = np.zeros((n, wb + 1)), np.zeros(n)
    for i in range(1, wa + 1):
        new = np.zeros_like(row)
        for j in range(1, wb + 1):
            step = np.where(a[:, i - 1] == b[:, j - 1], MATCH, MISMATCH)
            new[:, j] = np.maximum(0, np.maximum(row[:, j - 1] + step, np.maximum(row[:, j], new[:, j - 1]) + GAP))
        best = np.maximum(best, new.max(1))
        row = new
    return best / (MATCH * np.maximum(np.minimum(la, lb), 1))


def _affine(a: np.ndarray, b: np.ndarray, la: np.ndarray, lb: np.ndarray) -> np.ndarray:
    """Smith-Waterman with affine gaps (opening dearer than extending)."""
    n, wa, wb = len(a), a.shape[1], b.shape[1]
    row, best = np.zeros((n, wb + 1)), np.zeros(n)
    up = np.full((n, wb + 1), -1e9)
    for i in range(1, wa + 1):
        new = np.zeros_like(row)
        side = np.full(n, -1e9)
        up = np.maximum(row + OPEN, up + EXTEND)
        for j in range(1, wb + 1):
            side = np.maximum(new[:, j - 1] + OPEN, side + EXTEND)
            step = np.where(a[:, i - 1] == b[:, j - 1], MATCH, MISMATCH)
            new[:, j] = np.maximum(0, np.maximum(row[:, j - 1] + step, np.maximum(up[:, j], side)))
        best = np.maximum(best, new.max(1))
        row = new
    return best / (MATCH * np.maximum(np.minimum(la, lb), 1))


def jaro(a: str, b: str) -> float:
    """Transpositions are half the characters out of order, rounded down."""
    if not a or not b:
        return float(a == b)
    reach = max(max(len(a), len(b)) // 2 - 1, 0)
    used = [False] * len(b)
    kept = []
    for i, c in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == c:
                used[j] = True
                kept.append(c)
                break
    m = len(kept)
    if not m:
        return 0.0
    t = sum(x != y for x, y in zip(kept, [c for c, u in zip(b, used, strict=True) if u], strict=True)) // 2
    return (m / len(a) + m / len(b) + (m - t) / m) / 3


def jaro_winkler(a: str, b: str, weight: float = 0.1, most: int = 4) -> float:
    base = jaro(a, b)
    same = 0
    for x, y in zip(a[:most], b[:most], strict=False):
        if x != y:
            break
        same += 1
    return base + same * weight * (1 - base)


def _batched(kernel: Callable[..., np.ndarray]) -> Callable[[list[str], list[str]], np.ndarray]:
    def run(left: list[str], right: list[str]) -> np.ndarray:
        la, lb = np.array([len(x) for x in left]), np.array([len(x) for x in right])
        out = np.zeros(len(left))
        group = (np.maximum(la, 1) - 1) // 16 * 100_000 + (np.maximum(lb, 1) - 1) // 16
        for g in np.unique(group):
            at = np.flatnonzero(group == g)
            for part in np.array_split(at, max(1, len(at) // 20_000)):
                x = _padded([left[i] for i in part], max(int(la[part].max()), 1), -1)
                y = _padded([right[i] for i in part], max(int(lb[part].max()), 1), -2)
                value = kernel(x, y, la[part], lb[part])
                value = np.where((la[part] == 0) & (lb[part] == 0), 1.0, np.where((la[part] == 0) | (lb[part] == 0), 0.0, value))
                out[part] = value
        return out

    return run


KERNELS: dict[str, Callable[[list[str], list[str]], np.ndarray]] = {
    "needleman_wunsch": _batched(_global),
    "smith_waterman": _batched(_local),
    "smith_waterman_affine": _batched(_affine),
    "jaro": lambda a, b: np.array([jaro(x, y) for x, y in zip(a, b, strict=True)], float),
    "jaro_winkler": lambda a, b: np.array([jaro_winkler(x, y) for x, y in zip(a, b, strict=True)], float),
}


def score(name: str, left: pd.Series, right: pd.Series) -> pd.Series:
    """Thousandths of one function over two series; null sides score 0. Equal pairs of a batch are worked out once."""
    present = (left.notna() & right.notna()).to_numpy()
    out = np.zeros(len(left), np.int16)
    pairs = list(zip(left[present], right[present], strict=True))
    if pairs:
        known = {p: i for i, p in enumerate(dict.fromkeys(pairs))}
        a, b = zip(*known, strict=True)
        value = np.floor(KERNELS[name](list(a), list(b)) * 1000 + 0.5).astype(np.int16)
        out[present] = value[[known[p] for p in pairs]]
    return pd.Series(out)


def column(name: str, left: Column, right: Column) -> Column:
    @F.pandas_udf("short")
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return score(name, a, b)

    return run(left, right)
