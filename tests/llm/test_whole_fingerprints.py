"""Fingerprints keep every anchor, whatever the length of the text."""

import numpy as np
import pytest

from matchrules.llm import syncmers


def made(seed, n):
    return "".join(np.random.default_rng(seed).choice(list("abcdefghijklmnop "), n))


def test_short_passage_of_a_long_text_is_kept():
    passage, long_ = made(1, 300), made(2, 60_000)
    text = long_[:30_000] + passage + long_[30_000:]
    hashes, places = syncmers.fingerprint(text)
    inside = set(syncmers.fingerprint(passage)[0].tolist())
    assert len(hashes) == len(syncmers.anchors(text)[0]) > 5000
    assert len(inside) > 20 and inside <= set(hashes[(places >= 30_000) & (places < 30_300)].tolist())
    assert len(syncmers.text_form((hashes, places))) == 14 * len(hashes)


def test_form_of_one_anchor():
    assert syncmers.text_form((np.array([0x0123456789ABCDEF], np.uint64), np.array([0x00FEDC], np.int64))) == "0123456700fedc" and syncmers.text_form(syncmers.fingerprint("")) == ""


def test_repeated_anchors_stand_at_all_their_places():
    line = made(3, 200)
    hashes, _ = syncmers.fingerprint(line * 5)
    assert max(np.unique(hashes, return_counts=True)[1]) == 5


def chain(a, b):
    n, m = len(a), len(b)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n):
        for j in range(m):
            best[i + 1][j + 1] = best[i][j] + 1 if a[i] == b[j] else max(best[i][j + 1], best[i + 1][j])
    return best[n][m]


@pytest.mark.parametrize("seed", range(4))
def test_likeness_is_the_longest_chain_of_all_anchors(seed):
    parts = [made(10 * seed + k, 300) for k in range(5)]
    a, b = "".join(parts), "".join([parts[3], parts[0], made(99, 200), parts[1], parts[4], parts[2]])
    x, y = syncmers.fingerprint(a), syncmers.fingerprint(b)
    assert len(x[0]) > 100 and len(set(x[0].tolist())) == len(x[0])
    assert syncmers.likeness(x, y) == pytest.approx(2 * chain(x[0].tolist(), y[0].tolist()) / (len(x[0]) + len(y[0])))


def test_half_of_a_long_text_is_half_alike():
    text = made(5, 40_000)
    assert syncmers.likeness(syncmers.fingerprint(text), syncmers.fingerprint(syncmers.edited(text, made(6, 40_000)))) == pytest.approx(0.5, abs=0.02)
    assert syncmers.likeness(syncmers.fingerprint("long " * 3000), syncmers.fingerprint("long " * 3000)) == 1.0
