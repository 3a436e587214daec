"""A multi-version R-tree: all past states of a changing set of rectangles, as a graph of nodes with many roots.

Records carry insertion and deletion times; only live records change. An insert into a full node or a
delete that leaves a node with too few live records makes a version split: live records are copied to a
fresh node. The fresh node must hold between the two strong bounds; above, it is split by place (the
axis and cut of least margin, then overlap); below, a sibling's live records join it first. Roots follow
each other in time. Every shard of an archive has a tree of its own.
"""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(slots=True)
class Entry:
    ref: int
    rect: list  # x_lo, x_hi, y_lo, y_hi
    t_ins: int
    t_del: int | None = None


@dataclass(slots=True)
class Node:
    id: int
    level: int
    t_from: int
    t_to: int | None = None
    entries: list[Entry] = field(default_factory=list)
    parent: int | None = None

    def live(self) -> list[Entry]:
        return [e for e in self.entries if e.t_del is None]


def hull(rects) -> list:
    rects = list(rects)
    return [min(r[0] for r in rects), max(r[1] for r in rects), min(r[2] for r in rects), max(r[3] for r in rects)]


def _area(r) -> int:
    return (r[1] - r[0]) * (r[3] - r[2])


def _common(a, b) -> int:
    return max(0, min(a[1], b[1]) - max(a[0], b[0])) * max(0, min(a[3], b[3]) - max(a[2], b[2]))


def split_by_place(entries: list[Entry], least: int) -> tuple[list[Entry], list[Entry]]:
    """Two groups of at least `least` entries: the axis of least margin, then the cut of least overlap and area."""
    n = len(entries)
    least = max(1, min(least, n // 2))
    best = None
    for axis in (0, 2):
        orders = [sorted(entries, key=lambda e, a=axis: (e.rect[a], e.rect[a + 1], e.ref)), sorted(entries, key=lambda e, a=axis: (e.rect[a + 1], e.rect[a], e.ref))]
        margin, cuts = 0, []
        for order in orders:
            low = [order[0].rect]
            for e in order[1:]:
                low.append(hull((low[-1], e.rect)))
            high = [order[-1].rect]
            for e in order[-2::-1]:
                high.append(hull((high[-1], e.rect)))
            high.reverse()
            for at in range(least, n - least + 1):
                a, b = low[at - 1], high[at]
                margin += a[1] - a[0] + a[3] - a[2] + b[1] - b[0] + b[3] - b[2]
                cuts.append((_common(a, b), _area(a) + _area(b), len(cuts), order, at))
        if best is None or margin < best[0]:
            best = (margin, min(cuts, key=lambda c: c[:3]))
    _, (_, _, _, order, at) = best
    return order[:at], order[at:]


class MvTree:
    def __init__(self, capacity: int = 73, p_v: float = 0.22, p_svu: float = 0.4, p_svo: float = 0.8):
        self.capacity, self.weak, self.strong_low, self.strong_high = capacity, capacity * p_v, capacity * p_svu, capacity * p_svo
        self.nodes: dict[int, Node] = {}
        self.roots: list[list] = []  # [t_from, t_to, node]
        self.leaf_of: dict[int, int] = {}
        self.stats = {"version_splits": 0, "key_splits": 0, "merges": 0, "copies": 0}

    def _new(self, level: int, t: int, entries: list[Entry]) -> Node:
        node = Node(len(self.nodes), level, t, None, entries)
        self.nodes[node.id] = node
        for e in entries:
            if level:
                self.nodes[e.ref].parent = node.id
            else:
                self.leaf_of[e.ref] = node.id
        return node

    def _root(self) -> Node | None:
        return self.nodes[self.roots[-1][2]] if self.roots and self.roots[-1][1] is None else None

    def _set_root(self, t: int, node: Node | None) -> None:
        if self.roots and self.roots[-1][1] is None:
            if self.roots[-1][0] == t:
                self.roots.pop()
            else:
                self.roots[-1][1] = t
        if node is not None:
            node.parent = None
            self.roots.append([t, None, node.id])

    def insert(self, t: int, ref: int, rect: list) -> None:
        root = self._root()
        if root is None:
            self._set_root(t, self._new(0, t, [Entry(ref, list(rect), t)]))
            return
        node = root
        while node.level:
            best = min(node.live(), key=lambda e: (_area(hull((e.rect, rect))) - _area(e.rect), _area(e.rect), e.ref))
            best.rect = hull((best.rect, rect))
            node = self.nodes[best.ref]
        self._add(node, t, [Entry(ref, list(rect), t)])

    def delete(self, t: int, ref: int) -> None:
        node = self.nodes[self.leaf_of.pop(ref)]
        entry = next(e for e in node.entries if e.ref == ref and e.t_del is None)
        self._close(node, entry, t)
        self._check_live(node, t)

    def _close(self, node: Node, entry: Entry, t: int) -> None:
        if entry.t_ins == t:
            node.entries.remove(entry)
        else:
            entry.t_del = t

    def _check_live(self, node: Node, t: int) -> None:
        live = node.live()
        if node.parent is None:
            if not live:
                node.t_to = t
                self._set_root(t, None)
            elif node.level and len(live) == 1:
                child = self.nodes[live[0].ref]
                node.t_to = t
                self._set_root(t, child)
        elif len(live) < self.weak:
            self._restructure(node, t, [])

    def _add(self, node: Node, t: int, fresh: list[Entry]) -> None:
        if len(node.entries) + len(fresh) > self.capacity:
            self._restructure(node, t, fresh)
            return
        node.entries += fresh
        for e in fresh:
            if node.level:
                self.nodes[e.ref].parent = node.id
            else:
                self.leaf_of[e.ref] = node.id

    def _kill(self, node: Node, t: int) -> list[Entry]:
        """The node ends at t; copies of its live records."""
        live = node.live()
        node.t_to = t
        self.stats["version_splits"] += 1
        self.stats["copies"] += len(live)
        return [Entry(e.ref, list(e.rect), t) for e in live]

    def _restructure(self, node: Node, t: int, fresh: list[Entry]) -> None:
        parent = self.nodes[node.parent] if node.parent is not None else None
        pool = self._kill(node, t) + fresh
        gone = [node.id]
        if parent is not None and len(pool) < self.strong_low:
            box = hull(e.rect for e in pool) if pool else None
            others = [e for e in parent.live() if e.ref != node.id]
            if others:
                mate = min(others, key=lambda e: (_area(hull((e.rect, box))) - _area(e.rect) if box else _area(e.rect), e.ref))
                sibling = self.nodes[mate.ref]
                pool += self._kill(sibling, t)
                gone.append(sibling.id)
                self.stats["merges"] += 1
        if len(pool) > self.strong_high:
            self.stats["key_splits"] += 1
            groups = split_by_place(pool, int(-(-self.strong_low // 1)))
        else:
            groups = (pool,) if pool else ()
        made = [self._new(node.level, t, list(g)) for g in groups]
        entries = [Entry(n.id, hull(e.rect for e in n.entries), t) for n in made]
        if parent is None:
            if len(made) > 1:
                self._set_root(t, self._new(node.level + 1, t, entries))
            else:
                self._set_root(t, made[0] if made else None)
            return
        for e in [e for e in parent.entries if e.ref in gone and e.t_del is None]:
            self._close(parent, e, t)
        self._add(parent, t, entries)
        if parent.t_to is None:
            self._check_live(parent, t)

    def apply(self, updates) -> "MvTree":
        """(t, op, ref, rect) in time order, deletes (0) first."""
        for t, op, ref, rect in updates:
            if op:
                self.insert(t, ref, rect)
            else:
                self.delete(t, ref)
        return self

    def search(self, q1: int, q2: int, area: list) -> tuple[set[int], list[int]]:
        """(references of records that meet the query, nodes read in order)."""
        found, read, seen = set(), [], set()
        stack = [r[2] for r in self.roots if r[0] <= q2 and (r[1] is None or r[1] > q1)][::-1]
        while stack:
            i = stack.pop()
            if i in seen:
                continue
            seen.add(i)
            read.append(i)
            node = self.nodes[i]
            for e in node.entries:
                if e.t_ins <= q2 and (e.t_del is None or e.t_del > q1) and e.rect[0] <= area[1] and e.rect[1] >= area[0] and e.rect[2] <= area[3] and e.rect[3] >= area[2]:
                    if node.level:
                        stack.append(e.ref)
                    else:
                        found.add(e.ref)
        return found, read
