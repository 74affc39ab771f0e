"""What Python workers hold while a group or a batch is worked on."""

import tracemalloc

import numpy as np
import pyarrow as pa

from nestspark.llm import jaccard_join, packed


def test_groups_drop_what_workers_hold():
    packed.held("model", lambda: bytes(1 << 20))
    table = pa.table({"a": list(range(5))})
    seen = packed.tidied_groups(lambda t: (dict(packed._held), t.num_rows), least=0)(table)
    assert seen == ({}, 5) and packed._held == {}


def test_values_are_made_in_slices():
    column = pa.array(["a", None, "bc", "", "d"])
    assert list(packed.values(column, 2)) == column.to_pylist() and list(packed.values(pa.array([], pa.string()))) == []
    texts = pa.array(["x" * 10_000] * 2_000)
    tracemalloc.start()
    try:
        assert sum(len(t) for t in packed.values(texts, 50)) == 20_000_000
        assert tracemalloc.get_traced_memory()[1] < 3 << 20
    finally:
        tracemalloc.stop()


def test_runs_copy_keys_of_repeated_signatures_alone():
    n = 200_000
    rng = np.random.default_rng(1)
    sig = np.unique(rng.integers(0, 1 << 63, n, dtype=np.int64).astype(np.uint64))
    n = len(sig)
    row = lambda s, key: {"sigs": packed.deltas(s), "sets": packed.planes(key), "owner": packed.planes(np.arange(len(s), dtype=np.uint32))}
    table = pa.Table.from_pylist([row(sig, np.arange(n)), row(sig[[5, 9]], np.array([n + 7, n + 8]))])
    tracemalloc.start()
    try:
        found = jaccard_join._runs(table)
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert found.num_rows == 2 and peak < 5 * 8 * n
