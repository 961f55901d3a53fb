"""The search over sequences against exact small packings."""

from collections import Counter
from functools import lru_cache

import numpy as np
import pytest

from matchrules.llm import packing


def least(sizes, room):
    """The fewest sequences, by trying each piece in each kind of open one."""

    @lru_cache(None)
    def place(k, spaces):
        if k == len(order):
            return len(spaces)
        x = order[k]
        ways = [place(k + 1, tuple(sorted((*spaces[:i], s - x, *spaces[i + 1 :])))) for i, s in enumerate(spaces) if s >= x and (i == 0 or spaces[i - 1] != s)]
        return min([*ways, place(k + 1, tuple(sorted((*spaces, room - x))))])

    order = sorted(sizes, reverse=True)
    return place(0, ())


def used(plan):
    return Counter(x for filling, times in plan for x in filling * times), sum(times for _, times in plan)


def test_greedy_filling_is_gone_back_on():
    counts = {10: 2, 9: 1, 8: 1, 7: 1, 6: 4, 5: 1, 4: 1, 3: 1}
    assert used(packing.first_plan(counts, 20))[1] == 5
    plan, proven = packing.complete(packing.first_plan(counts, 20), 20)
    assert used(plan) == (Counter(counts), 4) and proven and used(packing.pack_histogram(counts, 20))[1] == 4


@pytest.mark.parametrize("seed", range(60))
def test_least_sequences_on_small_cases(seed):
    r = np.random.default_rng(seed)
    room = int(r.integers(12, 40))
    sizes = r.integers(max(1, room // 8), room * 3 // 4, 9).tolist()
    plan, proven = packing.complete(packing.first_plan(Counter(sizes), room), room)
    assert proven and used(plan) == (Counter(sizes), least(sizes, room)) and all(sum(f) <= room for f, _ in plan)


def test_a_stopped_search_places_every_piece_and_says_so():
    counts = {10: 2, 9: 1, 8: 1, 7: 1, 6: 4, 5: 1, 4: 1, 3: 1}
    plan, proven = packing.complete(packing.first_plan(counts, 20), 20, 1)
    assert used(plan) == (Counter(counts), 5) and not proven
