"""A forest of BK-trees over 64-bit fingerprints, one tree per shard, as flat arrays.

A child hangs on its parent by their Hamming distance; no two children of a node share one. Trees are
built, and searched for all queries at once, level by level. A search at distance d from a node follows
only edges of d - radius to d + radius; the triangle inequality rules the others out.
"""

from __future__ import annotations

import numpy as np

_EDGES = 65  # distances 0 to 64
#: The most (query, node) pairs that a search holds at a level.
FRONTIER = 400_000


class Forest:
    def __init__(self, shard: np.ndarray, value: np.ndarray):
        """``shard`` is ascending; values are distinct within a shard. Points are named by position."""
        self.value = value
        n = len(value)
        first = np.concatenate(([True], shard[1:] != shard[:-1])) if n else np.zeros(0, bool)
        self.tree = np.cumsum(first) - 1
        self.root = np.flatnonzero(first)[self.tree] if n else np.zeros(0, np.int64)
        #: Per tree, the number of nodes on its fullest level: no query can be at more of them at once.
        self.width = np.ones(int(first.sum()), np.int64)
        point, at = np.flatnonzero(~first), self.root[~first]
        keys, kids = [], []
        while len(point):
            key = at * _EDGES + np.bitwise_count(value[point] ^ value[at])
            found, child, slot = np.unique(key, return_index=True, return_inverse=True)
            keys.append(found)
            kids.append(point[child])
            np.maximum(self.width, np.bincount(self.tree[point[child]], minlength=len(self.width)), out=self.width)
            below = np.ones(len(point), bool)
            below[child] = False
            point, at = point[below], point[child][slot][below]
        self.key = np.concatenate(keys) if keys else np.zeros(0, np.int64)
        self.kid = np.concatenate(kids) if kids else np.zeros(0, np.int64)
        order = np.argsort(self.key)
        self.key, self.kid = self.key[order], self.kid[order]

    def portions(self, query: np.ndarray):
        """The queries, in runs whose search stays within FRONTIER (one query at least)."""
        upto = np.cumsum(self.width[self.tree[query]])
        start = 0
        while start < len(query):
            stop = max(start + 1, int(np.searchsorted(upto, (upto[start - 1] if start else 0) + FRONTIER, side="right")))
            yield query[start:stop]
            start = stop

    def search(self, query: np.ndarray, radius: int):
        """Yield (query, point) arrays of all pairs within the radius in the query's own tree."""
        for q in self.portions(query):
            node = self.root[q]
            while len(q):
                d = np.bitwise_count(self.value[q] ^ self.value[node]).astype(np.int64)
                near = d <= radius
                yield q[near], node[near]
                low = np.searchsorted(self.key, node * _EDGES + np.maximum(d - radius, 0))
                high = np.searchsorted(self.key, node * _EDGES + np.minimum(d + radius, 64), side="right")
                n = high - low
                ends = np.cumsum(n)
                step = np.arange(int(ends[-1]) if len(ends) else 0) - np.repeat(ends - n, n) + np.repeat(low, n)
                q, node = np.repeat(q, n), self.kid[step]
