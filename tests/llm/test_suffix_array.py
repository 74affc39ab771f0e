"""Induced sorting against sorting all suffixes, in memory and with everything spilled."""

import random
import tempfile

import numpy as np
import pytest

from nestspark.llm.induced import Space, suffix_array


@pytest.mark.parametrize("budget", [64, 1 << 20])
def test_random_texts(budget):
    rng = random.Random(budget)
    for _ in range(300):
        n, s, cap = rng.randint(0, 60), rng.choice([1, 2, 3, 9]), rng.choice([3, 200])
        base = [rng.randrange(s) for _ in range(rng.randint(1, 60))]
        text = (base * 60)[:n]
        with tempfile.TemporaryDirectory() as folder:
            order, shared = suffix_array(np.array(text, np.uint16), Space(folder, budget), cap)
        want = sorted(range(n), key=lambda i: text[i:])
        assert list(order) == want
        for k in range(1, n):
            a, b = text[want[k - 1] :], text[want[k] :]
            same = next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
            assert shared[k] == min(cap, same)
