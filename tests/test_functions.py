"""The alignment and word functions against plain Python, pair by pair."""

import math
from collections import Counter
from functools import lru_cache

import numpy as np
import pytest

from matchrules.functions import alignment
from matchrules.functions.registry import direct, names
from matchrules.queries import queries
from matchrules.workloads import parts

MATCH, MISMATCH, GAP, OPEN, EXTEND = 2.0, -1.0, -1.0, -2.0, -0.5


def thousandths(x):
    return math.floor(1000 * x + 0.5)


def smith_waterman(a, b):
    @lru_cache(None)
    def ending(i, j):
        if not i or not j:
            return 0.0
        return max(0.0, ending(i - 1, j - 1) + (MATCH if a[i - 1] == b[j - 1] else MISMATCH), ending(i - 1, j) + GAP, ending(i, j - 1) + GAP)

    return max(ending(i, j) for i in range(len(a) + 1) for j in range(len(b) + 1)) / (MATCH * min(len(a), len(b)))


def smith_waterman_affine(a, b):
    """A gap of any length is tried at once: opening, and extending for each further character."""

    @lru_cache(None)
    def ending(i, j):
        if not i or not j:
            return 0.0
        best = max(0.0, ending(i - 1, j - 1) + (MATCH if a[i - 1] == b[j - 1] else MISMATCH))
        for k in range(1, i + 1):
            best = max(best, ending(i - k, j) + OPEN + (k - 1) * EXTEND)
        for k in range(1, j + 1):
            best = max(best, ending(i, j - k) + OPEN + (k - 1) * EXTEND)
        return best

    return max(ending(i, j) for i in range(len(a) + 1) for j in range(len(b) + 1)) / (MATCH * min(len(a), len(b)))


def needleman_wunsch(a, b):
    @lru_cache(None)
    def cost(i, j):
        if not i or not j:
            return i + j
        return min(cost(i - 1, j) + 1, cost(i, j - 1) + 1, cost(i - 1, j - 1) + (a[i - 1] != b[j - 1]))

    return 1 - cost(len(a), len(b)) / max(len(a), len(b))


def jaro(a, b):
    reach = max(max(len(a), len(b)) // 2 - 1, 0)
    free, left = set(range(len(b))), []
    for i, c in enumerate(a):
        at = next((j for j in sorted(free) if abs(i - j) <= reach and b[j] == c), None)
        if at is not None:
            free.discard(at)
            left.append(c)
    right = [b[j] for j in range(len(b)) if j not in free]
    if not left:
        return 0.0
    m, out = len(left), sum(x != y for x, y in zip(left, right, strict=True)) // 2
    return (m / len(a) + m / len(b) + (m - out) / m) / 3


def jaro_winkler(a, b):
    same = next((k for k in range(4) if a[k : k + 1] != b[k : k + 1] or not a[k : k + 1]), 4)
    return jaro(a, b) + 0.1 * same * (1 - jaro(a, b))


PLAIN = {"smith_waterman": smith_waterman, "smith_waterman_affine": smith_waterman_affine, "needleman_wunsch": needleman_wunsch, "jaro": jaro, "jaro_winkler": jaro_winkler}


@pytest.mark.parametrize("name", PLAIN)
def test_kernels_match_plain_python(name):
    r = np.random.default_rng(7)
    pairs = [("".join(r.choice(list("abcd"), r.integers(1, 12))), "".join(r.choice(list("abcd"), r.integers(1, 12)))) for _ in range(300)] + [("martha", "marhta"), ("abcvwxyz", "cabvwxyz"), ("a", "a"), ("ab", "ba")]
    got = alignment.KERNELS[name]([a for a, _ in pairs], [b for _, b in pairs])
    assert [thousandths(x) for x in got] == [thousandths(PLAIN[name](a, b)) for a, b in pairs]
    assert alignment.KERNELS[name](["", ""], ["", "x"]).tolist() == [1.0, 0.0]


@pytest.mark.parametrize("name", ["scores_smith_waterman", "scores_smith_waterman_affine"])
def test_scores_of_the_parts_match_plain_python(spark, sf, name):
    w = parts.build(spark, sf)
    l, r = ({x["id"]: x["name"] for x in side.collect()} for side in (w.left, w.right))
    want = {p["pair_id"]: (l[p["l_id"]], r[p["r_id"]]) for p in w.pairs.collect()}
    got = {x["pair_id"]: x["score"] for x in queries()[name](spark, sf).collect()}
    assert got.keys() == want.keys()
    plain = lru_cache(None)(PLAIN[name.removeprefix("scores_")])
    assert all(got[k] == thousandths(plain(a, b)) for k, (a, b) in want.items())


def test_word_functions_match_plain_python(spark):
    pairs = [("red hot ring", "ring red"), ("a a b", "a b b"), ("Robert Rupert", "Rubin rupert"), ("x", "y z"), ("Ashcraft", "Ashcroft"), ("gear", "gear")]
    frame = spark.createDataFrame(pairs, "a string, b string")
    got = {n: [r[0] for r in frame.select(direct(n, frame["a"], frame["b"])).collect()] for n in ("euclid_token", "block_token", "monge_elkan")}
    for (a, b), e, block, m in zip(pairs, got["euclid_token"], got["block_token"], got["monge_elkan"], strict=True):
        x, y = Counter(a.lower().split()), Counter(b.lower().split())
        far = math.sqrt(sum((x[w] - y[w]) ** 2 for w in x | y))
        assert e == thousandths(1 - far / math.sqrt(sum(x.values()) ** 2 + sum(y.values()) ** 2))
        assert block == thousandths(1 - sum(abs(x[w] - y[w]) for w in x | y) / (sum(x.values()) + sum(y.values())))
        words = a.lower().split()
        assert m == thousandths(sum(max(needleman_wunsch(p, q) for q in b.lower().split()) for p in words) / len(words))
    assert len(names()) == 29
