"""PartEnum signatures: sets that reach the similarity share one, whatever their sizes."""

import numpy as np
import pytest

from nestspark.llm import jaccard_join as op


def shared(a, b):
    sizes = np.array([len(a), len(b)])
    sig, owner = op.signatures(sizes, np.concatenate([np.sort(a), np.sort(b)]))
    return np.intersect1d(sig[owner == 0], sig[owner == 1])


@pytest.mark.parametrize("size", [1, 2, 3, 4, 5, 6, 7, 9, 11, 12, 14, 15, 17, 19, 22, 30, 44, 63, 64, 70, 100, 257, 800])
def test_similar_sets_share_one(size):
    rng = np.random.default_rng(size)
    for _ in range(60):
        base = np.unique(rng.integers(0, 1 << 63, size, np.uint64))
        # As different as the similarity allows: elements left out of one side, put into the other, or both.
        out = int(rng.integers(0, size // 5 + 1))
        a = base[out:]
        most = max(0, len(a) * 5 // 4 - size)
        b = np.concatenate([base, rng.integers(0, 1 << 63, int(rng.integers(0, most + 1)), np.uint64)])
        if 0 < len(a) < len(b) and 100 * len(np.intersect1d(a, b)) >= 80 * len(np.union1d(a, b)):
            assert len(shared(a, b))
        swap = size // 9
        c = np.concatenate([base[swap:], rng.integers(0, 1 << 63, swap, np.uint64)])
        if swap and 100 * len(np.intersect1d(base, c)) >= 80 * len(np.union1d(base, c)):
            assert len(shared(base, c))


@pytest.mark.parametrize("size", [20, 100, 400])
def test_unlike_sets_seldom_do(size):
    rng = np.random.default_rng(1)
    sets = [np.sort(rng.integers(0, 1 << 63, size, np.uint64)) for _ in range(50)]
    half = sets[0][: size // 2]
    sets += [np.sort(np.concatenate([half, rng.integers(0, 1 << 63, size - len(half), np.uint64)])) for _ in range(50)]
    sig, owner = op.signatures(np.full(100, size), np.concatenate(sets))
    _, n = np.unique(sig, return_counts=True)
    assert (n > 1).sum() < 0.05 * len(sig) * (2 if size == 20 else 1)
    assert len(sig) < 2.2 * size * 100


def test_all_pairs_of_small_sets():
    rng = np.random.default_rng(5)
    pool = rng.integers(0, 1 << 63, 14, np.uint64)
    sets = [np.sort(rng.choice(pool, int(rng.integers(1, 13)), replace=False)) for _ in range(250)]
    sig, owner = op.signatures(np.array([len(x) for x in sets]), np.concatenate(sets))
    of = [set(sig[owner == i].tolist()) for i in range(len(sets))]
    for i, x in enumerate(sets):
        for j in range(i):
            both = len(np.intersect1d(x, sets[j]))
            if not both == len(x) == len(sets[j]) and 100 * both >= 80 * (len(x) + len(sets[j]) - both):
                assert of[i] & of[j]
