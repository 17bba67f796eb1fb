"""Walks advanced over arrays: the kernel of the broadcast and the block engine.

It makes the same draws as the relational steps, so its paths are the same.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..functions.draws import draws
from ..plans.planner import Policy


@dataclass
class Slots:
    """Slots sorted by (v, shard): neighbours nb[start[j]:start[j+1]] of slot j."""

    v: np.ndarray
    shard: np.ndarray
    start: np.ndarray
    nb: np.ndarray

    def __post_init__(self):
        self.first = np.searchsorted(self.v, np.unique(self.v)) if len(self.v) else np.zeros(0, np.int64)
        self.names = self.v[self.first] if len(self.v) else self.v
        self.many = np.diff(np.append(self.first, len(self.v)))

    def find(self, v: np.ndarray, shard: np.ndarray) -> np.ndarray:
        """Place of each slot, or -1."""
        if not len(self.names):
            return np.full(len(v), -1, np.int64)
        j = np.minimum(np.searchsorted(self.names, v), len(self.names) - 1)
        out = np.full(len(v), -1, np.int64)
        has = self.names[j] == v
        whole = has & (self.many[j] == 1)
        at = self.first[j]
        good = whole & (self.shard[at] == shard)
        out[good] = at[good]
        for k in np.flatnonzero(has & ~whole):  # hubs with several shards here
            lo, n = at[k], self.many[j[k]]
            p = lo + np.searchsorted(self.shard[lo : lo + n], shard[k])
            if p < lo + n and self.shard[p] == shard[k]:
                out[k] = p
        return out


@dataclass
class Hubs:
    """Hubs sorted by vertex."""

    v: np.ndarray
    d: np.ndarray
    shards: np.ndarray
    offset: np.ndarray

    def of(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(degree, shards, offset); degree 0 for plain vertices."""
        if not len(self.v):
            return np.zeros(len(v), np.int64), np.ones(len(v), np.int64), np.zeros(len(v), np.int64)
        j = np.minimum(np.searchsorted(self.v, v), len(self.v) - 1)
        hit = self.v[j] == v
        return np.where(hit, self.d[j], 0), np.where(hit, self.shards[j], 1), np.where(hit, self.offset[j], 0)


class Walks:
    """State of many walks: path[i, :size[i]] are the vertices so far."""

    def __init__(self, walk: np.ndarray, length: np.ndarray, width: int):
        n = len(walk)
        self.walk, self.length = walk, length
        self.path = np.full((n, max(1, width)), -1, dtype=np.int64)
        self.size = np.zeros(n, dtype=np.int64)
        self.attempt = np.zeros(n, dtype=np.int64)
        self.done = np.zeros(n, dtype=bool)
        self.early = np.zeros(n, dtype=bool)

    def put(self, rows: np.ndarray, vertex: np.ndarray) -> None:
        self.path[rows, self.size[rows]] = vertex
        self.size[rows] += 1
        self.attempt[rows] = 0
        self.done[rows] |= self.size[rows] >= self.length[rows]

    def current(self, rows: np.ndarray) -> np.ndarray:
        return self.path[rows, self.size[rows] - 1]

    def visited(self, rows: np.ndarray, vertex: np.ndarray) -> np.ndarray:
        return (self.path[rows] == vertex[:, None]).any(axis=1)


def addresses(w: Walks, rows: np.ndarray, hubs: Hubs, seed: int, backend: str):
    """(degree of the hub or 0, shard, place in it) of walks at their current vertices."""
    hd, hs, ho = hubs.of(w.current(rows))
    shard, local = np.zeros(len(rows), np.int64), np.zeros(len(rows), np.int64)
    h = np.flatnonzero(hd > 0)
    if len(h):
        index = draws(backend, seed, w.walk[rows[h]], w.size[rows[h]], w.attempt[rows[h]]) % hd[h]
        shard[h], local[h] = (index + ho[h]) % hs[h], index // hs[h]
    return hd, shard, local


#: List entries looked through at a time.
CELLS = 500_000


def _scan(w: Walks, slots: Slots, rows: np.ndarray, start: np.ndarray, size: np.ndarray, seed: int, backend: str) -> None:
    """Draws from the unvisited neighbours of each walk; without any the walk ends early."""
    if not len(rows):
        return
    owner = np.repeat(np.arange(len(rows)), size)
    cell = slots.nb[np.arange(len(owner)) - np.repeat(np.cumsum(size) - size, size) + np.repeat(start, size)]
    fresh = np.ones(len(cell), bool)
    for c in range(int(w.size[rows].max())):
        fresh &= w.path[rows, c][owner] != cell
    left = np.bincount(owner[fresh], minlength=len(rows))
    has = left > 0
    w.done[rows[~has]] = w.early[rows[~has]] = True
    k = rows[has]
    first = (np.cumsum(left) - left)[has]
    w.put(k, cell[fresh][first + draws(backend, seed, w.walk[k], w.size[k], np.zeros(len(k), np.int64)) % left[has]])


def advance(w: Walks, slots: Slots, hubs: Hubs, policy: Policy, seed: int, backend: str) -> None:
    """Moves every walk as long as its next slot is here; the others are left as they are."""
    rows = np.flatnonzero(~w.done)
    while len(rows):
        hd, shard, local = addresses(w, rows, hubs, seed, backend)
        slot = slots.find(w.current(rows), shard)
        here = slot >= 0
        rows, hd, local, slot = rows[here], hd[here], local[here], slot[here]
        if not len(rows):
            return
        lo, hi = slots.start[slot], slots.start[slot + 1]

        at_hub = hd > 0
        r = rows[at_hub]
        pick = slots.nb[lo[at_hub] + local[at_hub]]
        fresh = ~w.visited(r, pick) if policy.simple else np.ones(len(r), bool)
        w.attempt[r[~fresh]] += 1
        w.put(r[fresh], pick[fresh])

        r, a, d = rows[~at_hub], lo[~at_hub], (hi - lo)[~at_hub]
        seen = w.size[r] - 1 if policy.tight else w.size[r]
        bar = policy.max_draws * (d - seen)
        by_draw = (d > w.size[r]) & ((d <= bar) if policy.inclusive else (d < bar)) | (not policy.simple)
        todo = np.flatnonzero(by_draw)
        attempt = np.zeros(len(r), np.int64)
        while len(todo):
            k = r[todo]
            pick = slots.nb[a[todo] + draws(backend, seed, w.walk[k], w.size[k], attempt[todo]) % d[todo]]
            fresh = ~w.visited(k, pick) if policy.simple else np.ones(len(k), bool)
            w.put(k[fresh], pick[fresh])
            todo = todo[~fresh]
            attempt[todo] += 1
        todo = np.flatnonzero(~by_draw)
        cuts = np.searchsorted(np.cumsum(d[todo]), np.arange(CELLS, d[todo].sum() + CELLS, CELLS))
        for part in np.split(todo, np.unique(cuts[cuts < len(todo)])):
            _scan(w, slots, r[part], a[part], d[part], seed, backend)
        rows = rows[~w.done[rows]]
