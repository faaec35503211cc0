"""Suffix array of a byte shard by induced sorting, with disk-backed bucket queues.

Over bytes, the priority queue of external induced sorting (least character first, arrival order within a
character) is one first-in-first-out queue per character. A queue keeps arrays of suffix positions; beyond a
memory bound the largest ones move to temporary files and are read back when their character's turn comes.
A turn takes all suffixes of a queue at once: those they induce go to the queues of the characters before
them, and those of the same character form the next wave of the same turn. The text may be a memory map.

The leftmost-S suffixes are sorted by a first induction, named, and the shorter string of their names is
sorted in turn (by rank doubling, to the depth that ``depth`` asks for); a second induction gives all
suffixes. Order beyond ``depth`` characters is arbitrary.
"""

from __future__ import annotations

import tempfile

import numpy as np


class BucketQueues:
    """One queue of positions per character; arrays over ``memory`` bytes in all move to disk."""

    def __init__(self, n: int, memory: int):
        self.parts: list[list] = [[] for _ in range(n)]
        self.size = [0] * n
        self.held, self.memory = 0, memory

    def put(self, c: int, positions: np.ndarray) -> None:
        self.parts[c].append(positions)
        self.size[c] += positions.nbytes
        self.held += positions.nbytes
        while self.held > self.memory:
            big = max(range(len(self.size)), key=self.size.__getitem__)
            if not self.size[big]:
                break
            file = tempfile.TemporaryFile()
            dtype = self.parts[big][-1].dtype
            kept = [p for p in self.parts[big] if not isinstance(p, np.ndarray)]
            for p in self.parts[big]:
                if isinstance(p, np.ndarray):
                    p.tofile(file)
            file.flush()
            self.parts[big] = [*kept, (file, dtype)]
            self.held -= self.size[big]
            self.size[big] = 0

    def take(self, c: int) -> np.ndarray | None:
        """All of a queue, in order of arrival."""
        if not self.parts[c]:
            return None
        out = []
        for p in self.parts[c]:
            if isinstance(p, np.ndarray):
                out.append(p)
            else:
                p[0].seek(0)
                out.append(np.fromfile(p[0], p[1]))
                p[0].close()
        self.held -= self.size[c]
        self.parts[c], self.size[c] = [], 0
        return out[0] if len(out) == 1 else np.concatenate(out)


def s_types(text: np.ndarray) -> np.ndarray:
    """True where a suffix is smaller than the next one; the last one is of the other kind."""
    n = len(text)
    step = np.zeros(n, np.int8)
    step[:-1] = np.sign(text[1:].astype(np.int16) - text[:-1].astype(np.int16))
    step[-1] = -1
    last = np.where(step != 0, np.arange(n, dtype=np.int64), n)
    return step[np.minimum.accumulate(last[::-1])[::-1]] > 0


def _spread(queues: BucketQueues, chars: np.ndarray, positions: np.ndarray) -> None:
    order = np.argsort(chars, kind="stable")
    chars, positions = chars[order], positions[order]
    cut = np.flatnonzero(np.diff(chars.view(np.int8))) + 1
    for lo, hi in zip([0, *cut.tolist()], [*cut.tolist(), len(chars)]):
        queues.put(int(chars[lo]), positions[lo:hi])


def _induce(text: np.ndarray, small: np.ndarray, seeds: np.ndarray, memory: int) -> np.ndarray:
    """All suffixes in order, given the leftmost-S suffixes in order (or only ordered by character)."""
    n = len(text)
    by_char = BucketQueues(256, memory)
    if len(seeds):
        _spread(by_char, text[seeds], seeds)
    large, out_large, out_seed = BucketQueues(256, memory), [None] * 256, [None] * 256
    large.put(int(text[n - 1]), np.array([n - 1], np.int32))
    for c in range(256):
        done = []
        while (now := large.take(c)) is not None:
            done.append(now)
            before = now[now > 0] - 1
            before = before[~small[before]]
            if len(before):
                _spread(large, text[before], before)
        if done:
            out_large[c] = np.concatenate(done)
        if (first := by_char.take(c)) is not None:
            before = first[first > 0] - 1
            if len(before):
                _spread(large, text[before], before)
    rising, parts = BucketQueues(256, memory), []
    for c in range(255, -1, -1):
        done = []
        while (now := rising.take(c)) is not None:
            done.append(now)
            before = now[now > 0] - 1
            before = before[small[before]]
            if len(before):
                _spread(rising, text[before], before)
        parts += done
        if out_large[c] is not None:
            now = out_large[c][::-1]
            parts.append(now)
            before = now[now > 0] - 1
            before = before[small[before]]
            if len(before):
                _spread(rising, text[before], before)
    return np.concatenate(parts)[::-1]


def _names(text: np.ndarray, order: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Name (from 0) of each piece text[order:ends], equal for neighbours with equal bytes."""
    size = ends - order
    same = size[1:] == size[:-1]
    live = np.flatnonzero(same)
    k = 0
    while len(live):
        differ = text[order[live] + k] != text[order[live + 1] + k]
        same[live[differ]] = False
        live = live[~differ]
        k += 1
        live = live[size[live] > k]
    return np.concatenate(([0], np.cumsum(~same)))


def _rank_sort(ranks: np.ndarray, depth: int) -> np.ndarray:
    """Order of the suffixes of a string of names, right to ``depth`` names."""
    n, step = len(ranks), 1
    rank = ranks.astype(np.int64)
    order = np.argsort(rank, kind="stable")
    while True:
        sorted_rank = rank[order]
        new = np.concatenate(([True], sorted_rank[1:] != sorted_rank[:-1]))
        if step >= depth or new.all():
            return order
        tied = ~new
        tied[:-1] |= ~new[1:]
        at = order[tied]
        place = np.flatnonzero(tied)
        second = np.full(len(at), 0, np.int64)
        inside = at + step < n
        second[inside] = rank[at[inside] + step] + 1
        key = rank[at] * (n + 2) + second
        by = np.argsort(key, kind="stable")
        at, key = at[by], key[by]
        order[place] = at
        group = np.concatenate(([True], key[1:] != key[:-1]))
        head = np.maximum.accumulate(np.where(group, place, 0))
        # ranks are places in the order, so refined ranks stay consistent with the settled ones
        if step == 1:
            rank = np.empty(n, np.int64)
            rank[order] = np.maximum.accumulate(np.where(new, np.arange(n), 0))
        rank[at] = head
        step *= 2


def suffix_array(text: np.ndarray, depth: int, memory: int = 256 << 20) -> np.ndarray:
    """Suffixes of ``text`` (bytes) in order of their first ``depth`` characters at least."""
    n = len(text)
    if n < 2:
        return np.arange(n, dtype=np.int32)
    small = s_types(text)
    seeds = np.flatnonzero(small[1:] & ~small[:-1]).astype(np.int32) + np.int32(1)
    if len(seeds) > 1:
        everything = _induce(text, small, seeds, memory)
        is_seed = np.zeros(n, bool)
        is_seed[seeds] = True
        order = everything[is_seed[everything]]
        del everything
        after = np.empty(n, np.int32)
        after[seeds] = np.concatenate((seeds[1:] + 1, [n])).astype(np.int32)
        name = np.empty(n, np.int32)
        name[order] = _names(text, order.astype(np.int64), np.minimum(after[order], n).astype(np.int64))
        seeds = seeds[_rank_sort(name[seeds], depth // 2 + 1)]
    return _induce(text, small, seeds, memory)


def common_prefixes(text: np.ndarray, order: np.ndarray, most: int, block: int = 1 << 13) -> np.ndarray:
    """Length, ``most`` at most, of the common prefix of each suffix with the one before it. All must have ``most`` characters."""
    out = np.zeros(len(order), np.int32)
    window = np.lib.stride_tricks.sliding_window_view(text, most)
    edge = (order[1:], order[:-1])
    near = np.flatnonzero((text[edge[0] + (most - 1)] == text[edge[1] + (most - 1)]) & (text[edge[0]] == text[edge[1]]))
    for lo in range(0, len(near), block):
        i = near[lo : lo + block]
        differ = window[order[i + 1]] != window[order[i]]
        out[i + 1] = np.where(differ.any(1), differ.argmax(1), most)
    return out
