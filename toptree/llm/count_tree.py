"""An R-tree over count vectors, and its self-join by summed coordinate minima.

A set's tokens are hashed to groups; how many fall in each group is a point. Two sets share at
most the sum, over groups, of the smaller count; for two boxes, of the smaller upper corner.
A pair of nodes whose sum is below the overlap that the smallest sets in them need holds no
pair to report, and neither does one whose sizes are too far apart.
"""

from __future__ import annotations

import numpy as np

FANOUT = 16
#: Coordinates compared at once.
_CELLS_AT_ONCE = 1 << 21


class CountTree:
    """Bulk-loaded: points in order of size, then of their first coordinate within runs of size."""

    def __init__(self, points: np.ndarray, sizes: np.ndarray):
        order = np.argsort(sizes, kind="stable")
        run = FANOUT * FANOUT
        for s in range(0, len(order), run):
            part = order[s : s + run]
            order[s : s + run] = part[np.argsort(points[part, 0], kind="stable")]
        self.order = order
        # levels[0] are the points; each level holds (upper corner, smallest size, largest size)
        self.levels = [(points[order].astype(np.int32), sizes[order], sizes[order])]
        while len(self.levels[-1][0]) > FANOUT:
            top, least, most = self.levels[-1]
            at = np.arange(0, len(top), FANOUT)
            self.levels.append((np.maximum.reduceat(top, at), np.minimum.reduceat(least, at), np.maximum.reduceat(most, at)))

    def _fits(self, level: int, i: np.ndarray, j: np.ndarray, num: int, den: int) -> np.ndarray:
        top, least, most = self.levels[level]
        ok = (den * most[i] >= num * least[j]) & (den * most[j] >= num * least[i])
        at = np.flatnonzero(ok)
        step = max(1, _CELLS_AT_ONCE // top.shape[1])
        for s in range(0, len(at), step):
            part = at[s : s + step]
            shared = np.minimum(top[i[part]], top[j[part]]).sum(1, dtype=np.int64)
            ok[part] = (num + den) * shared >= num * (least[i[part]] + least[j[part]])
        return ok

    def _descend(self, level: int, i: np.ndarray, j: np.ndarray, num: int, den: int, same: np.ndarray | None):
        if level == 0 and same is not None:
            apart = same[self.order[i]] != same[self.order[j]]
            i, j = i[apart], j[apart]
        ok = self._fits(level, i, j, num, den)
        i, j = i[ok], j[ok]
        if level == 0:
            if len(i):
                yield self.order[i], self.order[j]
            return
        below = len(self.levels[level - 1][0])
        step = np.arange(FANOUT)
        for s in range(0, len(i), 256):
            a = (i[s : s + 256, None, None] * FANOUT + step[None, :, None] + np.zeros((1, 1, FANOUT), np.int64)).ravel()
            b = (j[s : s + 256, None, None] * FANOUT + step[None, None, :] + np.zeros((1, FANOUT, 1), np.int64)).ravel()
            keep = (a < b) if level == 1 else (a <= b)
            keep &= (a < below) & (b < below)
            yield from self._descend(level - 1, a[keep], b[keep], num, den, same)

    def join(self, num: int, den: int, same: np.ndarray | None = None):
        """(i, j) arrays of point pairs that may have Jaccard similarity num / den or more.

        Pairs with equal ``same`` are left out.
        """
        n = len(self.levels[-1][0])
        i, j = np.triu_indices(n, 1 if len(self.levels) == 1 else 0)
        yield from self._descend(len(self.levels) - 1, i, j, num, den, same)
