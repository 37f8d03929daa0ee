import random

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from lazyagg.llm.suffix_groups import suffix_array


def plain(x):
    return sorted(range(len(x)), key=lambda i: x[i:])


@settings(max_examples=300, deadline=None)
@given(st.lists(st.integers(0, 3), max_size=40))
def test_small_alphabets(x):
    assert suffix_array(np.array(x, np.int64)).tolist() == plain(x)


def test_runs_and_periods():
    for x in ([], [5], [1] * 50, [1, 2] * 30, [2, 1] * 30, [3, 1, 2, 3, 1, 2, 1] * 9):
        assert suffix_array(np.array(x, np.int64)).tolist() == plain(x)
    r = random.Random(1)
    for size, k in ((2000, 2), (2000, 26), (1500, 10**9)):
        x = [r.randint(0, k) for _ in range(size)]
        assert suffix_array(np.array(x, np.int64)).tolist() == plain(x)
