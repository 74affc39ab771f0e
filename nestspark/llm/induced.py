"""Suffix arrays with common-prefix lengths by induced sorting, held on disk beyond a memory budget.

A suffix is of type S if it is smaller than its successor, else L. Leftmost S suffixes (those
behind an L) are sorted by naming the strings between them and recursing on the names; all others
are *induced*: a suffix that is in order puts its predecessor into a priority queue under that
predecessor's symbol, and queues are emptied in symbol order, once upwards for L, once downwards
for S.

Here this is done in bulk. Runs of one symbol are single queue entries (symbol, run, rank of the
suffix behind the run), expanded when popped: within a bucket, L suffixes stand in order of (length
left in the run, rank behind it), S suffixes the same with long runs first. Buckets between which
no suffix induces another are popped together. A common prefix is carried along: that of two
induced suffixes is the run plus the minimum over what lies between the suffixes behind.

Queues spill to files of their own and large arrays are mapped files, in one folder that the
caller removes; what is in memory at once is a popped bucket range and the queues' budget.
"""

from __future__ import annotations

import os

import numpy as np


class Space:
    """Arrays in memory up to ``budget`` bytes each, else in files of ``folder``."""

    def __init__(self, folder: str, budget: int = 64 << 20):
        self.folder, self.budget, self.made = folder, budget, 0

    def name(self) -> str:
        self.made += 1
        return os.path.join(self.folder, f"a{self.made}")

    def full(self, n: int, value, kind) -> np.ndarray:
        if n * np.dtype(kind).itemsize <= self.budget:
            return np.full(n, value, kind)
        out = np.memmap(self.name(), kind, "w+", shape=(n,))
        out[:] = value
        return out


class DiskQueue:
    """A bulk priority queue of (slot, run, rank) rows; slots are popped in one direction.

    Rows wait in at most some hundred families of neighbouring slots, in memory up to the budget,
    then in one file a family.
    """

    FAMILIES = 256

    def __init__(self, space: Space, slots: int):
        self.space, self.waiting, self.held, self.files = space, {}, 0, {}
        self.wide = -(-slots // self.FAMILIES)

    def push(self, slots: np.ndarray, runs: np.ndarray, ranks: np.ndarray) -> None:
        if not len(slots):
            return
        rows = np.stack([slots, runs, ranks], axis=1).astype(np.int64)
        family = rows[:, 0] // self.wide
        order = np.argsort(family, kind="stable")
        rows, family = rows[order], family[order]
        cuts = np.flatnonzero(np.diff(family, prepend=-1))
        for a, b in zip(cuts.tolist(), [*cuts[1:].tolist(), len(rows)]):
            self.waiting.setdefault(int(family[a]), []).append(rows[a:b])
        self.held += rows.nbytes
        if self.held > self.space.budget:
            self._spill()

    def _spill(self) -> None:
        for family, parts in self.waiting.items():
            name = self.files.setdefault(family, self.space.name())
            with open(name, "ab") as f:
                for part in parts:
                    part.tofile(f)
        self.waiting, self.held = {}, 0

    def pop(self, slot: int) -> tuple[np.ndarray, np.ndarray]:
        """(runs, ranks) that wait under ``slot``."""
        family = slot // self.wide
        parts = self.waiting.pop(family, [])
        self.held -= sum(x.nbytes for x in parts)
        if family in self.files:
            name = self.files.pop(family)
            parts.insert(0, np.fromfile(name, np.int64).reshape(-1, 3))
            os.remove(name)
        if not parts:
            z = np.zeros(0, np.int64)
            return z, z
        rows = np.concatenate(parts) if len(parts) > 1 else parts[0]
        if self.wide == 1:
            return rows[:, 1], rows[:, 2]
        mine = rows[:, 0] == slot
        if not mine.all():
            rest = rows[~mine]
            self.waiting[family] = [rest]
            self.held += rest.nbytes
        return rows[mine, 1], rows[mine, 2]


def _ranges(starts: np.ndarray, lowest: np.ndarray) -> np.ndarray:
    """First symbols of ranges such that no symbol c has lowest[c] in its own range (lowest < c, or -1)."""
    out, first = [0], 0
    for c in np.flatnonzero(lowest >= 0).tolist():
        if lowest[c] >= first:
            out.append(c)
            first = c
    return np.array(out)


def _expand(runs, ranks, lengths):
    """One row for each suffix in the runs: (run, length left, rank behind the run)."""
    k = lengths[runs]
    if (k == 1).all():
        return runs, k, ranks
    at = np.repeat(np.arange(len(runs)), k)
    left = np.arange(len(at)) - np.repeat(np.cumsum(k) - k, k) + 1
    return runs[at], left, ranks[at]


def _least_between(lcp: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Minimum of lcp[low+1 : high+1] for each pair with low < high."""
    if not len(low):
        return np.zeros(0, lcp.dtype)
    base = int(low.min()) + 1
    part = lcp[base : int(high.max()) + 2]
    pairs = np.stack([low + 1 - base, high + 1 - base], axis=1).reshape(-1)
    return np.minimum.reduceat(part, pairs)[::2]


def suffix_array(text: np.ndarray, space: Space, cap: int = 0) -> tuple[np.ndarray, np.ndarray | None]:
    """(suffixes in order, common prefix with the one before, capped) of small non-negative symbols.

    The end of the text counts as smaller than any symbol. Without ``cap`` no prefixes are carried.
    """
    n = len(text)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int16) if cap else None
    sigma = int(text.max()) + 1
    starts = np.flatnonzero(np.diff(text.astype(np.int64), prepend=-1))
    value = text[starts].astype(np.int64)
    length = np.diff(np.append(starts, n))
    rising = np.append(value[1:] > value[:-1], False)
    symbols_l = np.bincount(value[~rising], length[~rising], sigma).astype(np.int64)
    symbols_s = np.bincount(value[rising], length[rising], sigma).astype(np.int64)
    seed = np.flatnonzero(rising[1:] & ~rising[:-1]) + 1  # runs that begin with a leftmost S suffix
    sorted_seed = seed[_sorted_seeds(text, starts, rising, seed, sigma, space)]

    # Upwards: L suffixes, with the seeds behind them in each bucket.
    symbols_seed = np.bincount(value[seed], minlength=sigma)
    scan_from = np.cumsum(symbols_l + symbols_seed) - symbols_l - symbols_seed
    final_from = np.cumsum(symbols_l + symbols_s) - symbols_l - symbols_s
    own = value[sorted_seed]
    seed_rank = scan_from[own] + symbols_l[own] + np.arange(len(own)) - (np.cumsum(symbols_seed) - symbols_seed)[own]
    kind = np.int64 if n > 1 << 30 else np.int32
    scan_n = int(symbols_l.sum() + len(seed))
    rank_of_run = space.full(len(starts), -1, kind)  # rank, in the final order, of the L suffix at a run's start
    final = space.full(n, -1, kind)
    lcp = space.full(n + 1, 0, np.int16) if cap else None
    scan_lcp = space.full(scan_n + 1, 0, np.int16) if cap else None
    last_left = np.zeros(sigma, np.int64)
    if cap and len(sorted_seed):
        first_of_bucket = np.append(True, own[1:] != own[:-1])
        s = _direct_prefixes(text, starts[sorted_seed], cap)
        s[first_of_bucket] = 0
        scan_lcp[seed_rank] = s
        first_seed = dict(zip(own[first_of_bucket].tolist(), np.flatnonzero(first_of_bucket).tolist()))
    follows = np.append(value[1:], -1)
    inner = np.flatnonzero(~rising[:-1] & ~rising[1:])
    lowest = np.full(sigma, -1, np.int64)
    np.maximum.at(lowest, value[inner], follows[inner])
    firsts = _ranges(starts, lowest)
    slot_of = np.repeat(np.arange(len(firsts)), np.diff(np.append(firsts, sigma)))
    queue = DiskQueue(space, len(firsts))
    queue.push(slot_of[value[-1:]], np.array([len(starts) - 1]), np.array([-1]))
    queue.push(slot_of[value[sorted_seed - 1]], sorted_seed - 1, seed_rank)
    for slot in range(len(firsts)):
        run, left, rank = _expand(*queue.pop(slot), length)
        if not len(run):
            continue
        c = value[run]
        order = np.argsort(rank, kind="stable") if left.max() == 1 and c[0] == c[-1] and (c == c[0]).all() else np.lexsort((rank, left, c))
        run, left, rank, c = run[order], left[order], rank[order], c[order]
        fresh = np.append(True, c[1:] != c[:-1])
        at = np.flatnonzero(fresh)
        nth = np.arange(len(c)) - np.repeat(at, np.diff(np.append(at, len(c))))
        own_rank = scan_from[c] + nth
        final[final_from[c] + nth] = starts[run] + length[run] - left
        if cap:
            p = np.minimum(left[1:], left[:-1])
            same = np.flatnonzero(~fresh[1:] & (left[1:] == left[:-1]))
            # The end of the text (rank -1) shares nothing with what follows.
            real = same[rank[same] >= 0]
            p[real] += _least_between(scan_lcp, rank[real], rank[real + 1])
            p = np.where(fresh, 0, np.append(0, np.minimum(p, cap))).astype(np.int16)
            scan_lcp[own_rank] = p
            lcp[final_from[c] + nth] = p
            ends = np.append(at[1:], len(c)) - 1
            last_left[c[ends]] = left[ends]
            for b, e in zip(c[at].tolist(), left[ends].tolist()):
                if b in first_seed if len(sorted_seed) else False:
                    i = first_seed[b]
                    scan_lcp[seed_rank[i]] = min(cap, e, int(length[sorted_seed[i]]))
        head = np.flatnonzero(left == length[run])
        rank_of_run[run[head]] = final_from[c[head]] + nth[head]
        head = head[run[head] > 0]
        before = run[head] - 1
        go = ~rising[before]
        queue.push(slot_of[value[before[go]]], before[go], own_rank[head[go]])

    # Downwards: S suffixes.
    top = sigma - 1
    inner = np.flatnonzero(rising[:-1] & rising[1:])
    lowest = np.full(sigma, -1, np.int64)
    np.maximum.at(lowest, top - value[inner], top - follows[inner])
    firsts = _ranges(starts, lowest)
    slot_of = np.repeat(np.arange(len(firsts)), np.diff(np.append(firsts, sigma)))[::-1]
    queue = DiskQueue(space, len(firsts))
    ready = np.flatnonzero(rising[:-1] & ~rising[1:])
    queue.push(slot_of[value[ready]], ready, rank_of_run[ready + 1])
    for slot in range(len(firsts)):
        run, left, rank = _expand(*queue.pop(slot), length)
        if not len(run):
            continue
        c = value[run]
        order = np.argsort(rank, kind="stable") if left.max() == 1 and (c == c[0]).all() else np.lexsort((rank, -left, c))
        run, left, rank, c = run[order], left[order], rank[order], c[order]
        fresh = np.append(True, c[1:] != c[:-1])
        at = np.flatnonzero(fresh)
        nth = np.arange(len(c)) - np.repeat(at, np.diff(np.append(at, len(c))))
        own_rank = final_from[c] + symbols_l[c] + nth
        final[own_rank] = starts[run] + length[run] - left
        if cap:
            p = np.minimum(left[1:], left[:-1])
            same = np.flatnonzero(~fresh[1:] & (left[1:] == left[:-1]))
            p[same] += _least_between(lcp, rank[same], rank[same + 1])
            p = np.where(fresh, 0, np.append(0, np.minimum(p, cap)))
            p[at] = np.minimum(np.minimum(last_left[c[at]], left[at]), cap)  # behind the bucket's L suffixes, if any
            lcp[own_rank] = p.astype(np.int16)
        head = np.flatnonzero((left == length[run]) & (run > 0))
        before = run[head] - 1
        go = rising[before]
        queue.push(slot_of[value[before[go]]], before[go], own_rank[head[go]])
    return final, lcp[:n] if cap else None


def _sorted_seeds(text, starts, rising, seed, sigma, space) -> np.ndarray:
    """Order of the leftmost S suffixes: names of the strings between them, then recursion."""
    m = len(seed)
    if m < 2:
        return np.arange(m)
    p = starts[seed].astype(np.int64)
    end = np.append(p[1:] + 1, len(text) + 1)  # the last string ends with the text
    bits = int(2 * sigma + 2).bit_length()
    wide = max(1, 62 // bits)
    runs = np.repeat(rising, np.diff(np.append(starts, len(text))))
    coded = np.append(text.astype(np.int64) * 2 + runs + 2, 1)
    group = np.zeros(m, np.int64)  # number of strings before those of the same group
    active, done = np.arange(m), 0
    while len(active):
        word = np.zeros(len(active), np.int64)
        at, stop = p[active] + done, end[active]
        for k in range(wide):
            word <<= bits
            inside = at + k < stop
            word[inside] |= coded[(at + k)[inside]]
        order = np.lexsort((word, group[active]))
        active, word = active[order], word[order]
        g = group[active]
        new = np.append(True, (g[1:] != g[:-1]) | (word[1:] != word[:-1]))
        base = np.append(True, g[1:] != g[:-1])
        i = np.arange(len(g))
        start_of_base = np.maximum.accumulate(np.where(base, i, 0))
        start_of_new = np.maximum.accumulate(np.where(new, i, 0))
        group[active] = g + start_of_new - start_of_base
        done += wide
        alone = new & np.append(new[1:], True)
        active = np.sort(active[~alone & (p[active] + done < end[active])])
    names, name = np.unique(group, return_inverse=True)
    if len(names) == m:
        return np.argsort(group)
    return suffix_array(name, space)[0]


def _direct_prefixes(text: np.ndarray, order: np.ndarray, cap: int) -> np.ndarray:
    """Common prefix, up to ``cap`` symbols, of each listed suffix with the one listed before."""
    out = np.zeros(len(order), np.int64)
    # Four symbols a step; what stands behind the end equals nothing, so no prefix runs over it.
    padded = np.append(text.astype(np.uint16) + np.uint16(1), np.zeros(cap + 8, np.uint16))
    four = np.ndarray((len(padded) - 4,), np.uint64, padded, strides=(2,))
    live = np.arange(1, len(order))
    a, b = order[:-1].astype(np.int64), order[1:].astype(np.int64)
    for k in range(0, cap, 4):
        diff = four[a + k] ^ four[b + k]
        on = diff == 0
        ends = np.flatnonzero(~on)
        low = diff[ends] & (~diff[ends] + np.uint64(1))
        out[live[ends]] = k + np.bitwise_count(low - np.uint64(1)) // 16
        live, a, b = live[on], a[on], b[on]
        if not len(live):
            break
    out[live] = cap
    return np.minimum(out, cap)
