"""3-D R-trees over boxes in space and time: one record at a time with the R* rules, or packed by sort and tile."""

from __future__ import annotations

import math

import numpy as np


def _volumes(side: np.ndarray) -> np.ndarray:
    return side[..., 0] * side[..., 1] * side[..., 2]


class RStarTree:
    """R*-tree: least overlap growth above leaves, least volume growth elsewhere, one forced reinsertion a level, margin splits.

    Time is scaled to the spatial range before insertion, so no axis rules the margins.
    """

    def __init__(self, capacity: int = 73, least: float = 0.4, reinsert: float = 0.3):
        self.capacity, self.least, self.reinsert = capacity, max(2, int(capacity * least)), max(1, int(capacity * reinsert))
        self.lo, self.hi, self.ref, self.level, self.parent = [np.zeros((0, 3))], [np.zeros((0, 3))], [[]], [0], [None]
        self.root = 0

    def _new(self, level: int) -> int:
        for column, x in ((self.lo, np.zeros((0, 3))), (self.hi, np.zeros((0, 3))), (self.ref, []), (self.level, level), (self.parent, None)):
            column.append(x)
        return len(self.level) - 1

    def _mbr(self, n: int):
        return self.lo[n].min(0), self.hi[n].max(0)

    def _choose(self, lo, hi, level: int) -> int:
        n = self.root
        while self.level[n] > level:
            a, b = self.lo[n], self.hi[n]
            wide_lo, wide_hi = np.minimum(a, lo), np.maximum(b, hi)
            size = _volumes(b - a)
            grow = _volumes(wide_hi - wide_lo) - size
            if self.level[n] == 1 and len(a) > 1:
                pick = np.lexsort((size, grow))[:16]
                worse = self._overlaps(wide_lo[pick], wide_hi[pick], a, b, pick) - self._overlaps(a[pick], b[pick], a, b, pick)
                at = pick[np.lexsort((size[pick], grow[pick], worse))[0]]
            else:
                at = np.lexsort((size, grow))[0]
            n = self.ref[n][at]
        return n

    @staticmethod
    def _overlaps(lo, hi, a, b, own) -> np.ndarray:
        """Volume that each box lo..hi shares with all boxes a..b but its own."""
        side = np.minimum(b, hi[:, None]) - np.maximum(a, lo[:, None])
        v = _volumes(np.maximum(side, 0, out=side))
        return v.sum(1) - v[np.arange(len(own)), own]

    def insert(self, ref: int, lo, hi) -> None:
        self._insert(ref, np.asarray(lo, float), np.asarray(hi, float), 0, set())

    def _insert(self, ref, lo, hi, level, moved) -> None:
        n = self._choose(lo, hi, level)
        self.lo[n], self.hi[n] = np.vstack([self.lo[n], lo]), np.vstack([self.hi[n], hi])
        self.ref[n].append(ref)
        if level:
            self.parent[ref] = n
        self._grow(n)
        if len(self.ref[n]) > self.capacity:
            self._overflow(n, moved)

    def _grow(self, n: int) -> None:
        while (p := self.parent[n]) is not None:
            i = self.ref[p].index(n)
            self.lo[p][i], self.hi[p][i] = self._mbr(n)
            n = p

    def _overflow(self, n: int, moved: set) -> None:
        level = self.level[n]
        if n != self.root and level not in moved:
            moved.add(level)
            lo, hi = self._mbr(n)
            far = np.argsort(-(((self.lo[n] + self.hi[n]) - (lo + hi)) ** 2).sum(1), kind="stable")[: self.reinsert]
            out = [(self.ref[n][i], self.lo[n][i].copy(), self.hi[n][i].copy()) for i in far[::-1]]
            self._keep(n, np.setdiff1d(np.arange(len(self.ref[n])), far))
            self._grow(n)
            for ref, a, b in out:
                self._insert(ref, a, b, level, moved)
            return
        first, second = self._split(n)
        m = self._new(level)
        self.lo[m], self.hi[m], self.ref[m] = self.lo[n][second], self.hi[n][second], [self.ref[n][i] for i in second]
        self._keep(n, first)
        if level:
            for c in self.ref[m]:
                self.parent[c] = m
        if n == self.root:
            top = self._new(level + 1)
            self.root = top
            self.ref[top] = [n, m]
            pair = [self._mbr(n), self._mbr(m)]
            self.lo[top], self.hi[top] = np.array([x[0] for x in pair]), np.array([x[1] for x in pair])
            self.parent[n] = self.parent[m] = top
            return
        p = self.parent[n]
        self.parent[m] = p
        lo, hi = self._mbr(m)
        self.lo[p], self.hi[p] = np.vstack([self.lo[p], lo]), np.vstack([self.hi[p], hi])
        self.ref[p].append(m)
        self._grow(n)
        self._grow(m)
        if len(self.ref[p]) > self.capacity:
            self._overflow(p, moved)

    def _keep(self, n: int, rows) -> None:
        self.lo[n], self.hi[n], self.ref[n] = self.lo[n][rows], self.hi[n][rows], [self.ref[n][i] for i in rows]

    def _split(self, n: int):
        lo, hi = self.lo[n], self.hi[n]
        best = None
        for axis in range(3):
            margin, cuts = 0.0, []
            for order in (np.lexsort((hi[:, axis], lo[:, axis])), np.lexsort((lo[:, axis], hi[:, axis]))):
                a_lo, a_hi = np.minimum.accumulate(lo[order]), np.maximum.accumulate(hi[order])
                b_lo, b_hi = np.minimum.accumulate(lo[order][::-1])[::-1], np.maximum.accumulate(hi[order][::-1])[::-1]
                at = np.arange(self.least, len(order) - self.least + 1)
                one, two = (a_lo[at - 1], a_hi[at - 1]), (b_lo[at], b_hi[at])
                margin += (one[1] - one[0]).sum() + (two[1] - two[0]).sum()
                common = np.prod(np.clip(np.minimum(one[1], two[1]) - np.maximum(one[0], two[0]), 0, None), 1)
                size = np.prod(one[1] - one[0], 1) + np.prod(two[1] - two[0], 1)
                i = np.lexsort((size, common))[0]
                cuts.append((common[i], size[i], order, at[i]))
            if best is None or margin < best[0]:
                best = (margin, min(cuts, key=lambda c: c[:2]))
        _, (_, _, order, at) = best
        return order[:at], order[at:]

    def pages(self) -> list[tuple[int, int, list]]:
        """(node, level, [(ref, lo, hi)]) of nodes in the tree."""
        out, stack = [], [self.root]
        while stack:
            n = stack.pop()
            out.append((n, self.level[n], [(r, a.tolist(), b.tolist()) for r, a, b in zip(self.ref[n], self.lo[n], self.hi[n], strict=True)]))
            if self.level[n]:
                stack += self.ref[n]
        return out


def pack(refs: list[int], lo: np.ndarray, hi: np.ndarray, capacity: int = 73) -> tuple[int, list[tuple[int, int, list]]]:
    """A packed tree (root, pages): each level is sorted by centre and cut into tiles, axis by axis."""
    pages, next_id, level = [], 0, 0
    refs = list(refs)
    while True:
        n = len(refs)
        if n <= capacity and (level or n):
            pages.append((next_id, level, [(r, a.tolist(), b.tolist()) for r, a, b in zip(refs, lo, hi, strict=True)]))
            return next_id, pages
        if not n:
            return 0, [(0, 0, [])]
        count = math.ceil(n / capacity)
        slabs = math.ceil(count ** (1 / 3))
        centre = lo + hi
        order = np.argsort(centre[:, 2], kind="stable")
        groups = []
        for a in np.array_split(order, slabs):
            for b in np.array_split(a[np.argsort(centre[a, 0], kind="stable")], max(1, math.ceil(math.sqrt(math.ceil(len(a) / capacity))))):
                c = b[np.argsort(centre[b, 1], kind="stable")]
                groups += [c[i : i + capacity] for i in range(0, len(c), capacity)]
        up_refs, up_lo, up_hi = [], [], []
        for g in groups:
            pages.append((next_id, level, [(refs[i], lo[i].tolist(), hi[i].tolist()) for i in g]))
            up_refs.append(next_id)
            up_lo.append(lo[g].min(0))
            up_hi.append(hi[g].max(0))
            next_id += 1
        refs, lo, hi, level = up_refs, np.array(up_lo), np.array(up_hi), level + 1
