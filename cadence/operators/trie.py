"""The window as an exact in-memory prefix tree: one stream key in a worker, tests, tiny windows.

Positions are kept only where transactions end. They are absolute, so sliding moves `base` and drops
what lies before it; nothing is renumbered.
"""

from __future__ import annotations

import sys
from collections.abc import Iterable
from math import comb


class Node:
    __slots__ = ("item", "up", "down", "tids")

    def __init__(self, item, up):
        self.item, self.up, self.down, self.tids = item, up, {}, None


def max_gap(tids: list[int], base: int, end: int) -> int:
    """Largest distance between neighbours, the window's start and end among them. tids are sorted."""
    best, before = 0, base
    for t in tids:
        if t - before > best:
            best = t - before
        before = t
    return max(best, end - before)


def grow(rows: list[tuple[tuple, list[int]]], suffix: tuple, lam: int, base: int, end: int, max_len: int | None, room: list[int] | None = None):
    """(pattern, tids) of every regular pattern that ends in `suffix`, from (path, tids) rows that hold it.

    Bottom-up: the last item is mined and cut off, so its positions fall to the path above; what is
    irregular with the suffix only is cut off. Rows of one path meet again before every step down."""
    if max_len is not None and len(suffix) >= max_len:
        return
    per: dict = {}
    for path, tids in rows:
        for item in path:
            per.setdefault(item, []).append(tids)
    good = {}
    for item, lists in per.items():
        tids = sorted(t for part in lists for t in part)
        if max_gap(tids, base, end) <= lam:
            good[item] = tids
    if not good:
        return
    table: dict[tuple, list[int]] = {}
    for path, tids in rows:
        kept = tuple(i for i in path if i in good)
        if kept:
            table.setdefault(kept, []).extend(tids)
    for item in sorted(good, reverse=True):
        pattern = (item, *suffix)
        if room is not None:
            room[0] -= 1
            if room[0] < 0:
                from ..model import TooManyPatterns

                raise TooManyPatterns("more patterns than max_patterns; raise it, the threshold or lower max_len")
        yield pattern, good[item]
        below: list[tuple[tuple, list[int]]] = []
        for path in [p for p in table if p[-1] == item]:
            tids = table.pop(path)
            if len(path) > 1:
                below.append((path[:-1], tids))
                table.setdefault(path[:-1], []).extend(tids)
        if below:
            yield from grow(below, pattern, lam, base, end, max_len, room)


def count_grown(rows: list[tuple[tuple, list[int]]], length: int, lam: int, base: int, end: int, counts: dict[int, int]) -> None:
    """Adds to counts, by length, the regular patterns that `grow` would yield behind a suffix of so many items.

    If all items that are left are regular together, so is every choice of them, and the choices are counted instead of walked."""
    per: dict = {}
    for path, tids in rows:
        for item in path:
            per.setdefault(item, []).append(tids)
    good = sorted(i for i, lists in per.items() if max_gap(sorted(t for part in lists for t in part), base, end) <= lam)
    if not good:
        return
    table: dict[tuple, list[int]] = {}
    keep = set(good)
    for path, tids in rows:
        kept = tuple(i for i in path if i in keep)
        if kept:
            table.setdefault(kept, []).extend(tids)
    while good:
        if max_gap(sorted(table.get(tuple(good), ())), base, end) <= lam:
            for j in range(1, len(good) + 1):
                counts[length + j] = counts.get(length + j, 0) + comb(len(good), j)
            return
        item = good.pop()
        counts[length + 1] = counts.get(length + 1, 0) + 1
        below = []
        for path in [p for p in table if p[-1] == item]:
            tids = table.pop(path)
            if len(path) > 1:
                below.append((path[:-1], tids))
                table.setdefault(path[:-1], []).extend(tids)
        if below:
            count_grown(below, length + 1, lam, base, end, counts)


class WindowPathTree:
    """insert, expire, refresh and mine; mining leaves the tree as it was."""

    def __init__(self, base: int = 0):
        self.root, self.base, self.last, self.ends = Node(None, None), base, base, {}

    def insert(self, tid: int, items: Iterable) -> Node | None:
        """One transaction, items in canonical order; an empty one only takes its position."""
        if tid <= self.last:
            raise ValueError(f"position {tid} is not after {self.last}")
        self.last, node = tid, self.root
        for item in items:
            node = node.down.get(item) or node.down.setdefault(item, Node(item, node))
        if node is self.root:
            return None
        if node.tids is None:
            node.tids = []
            self.ends[id(node)] = node
        node.tids.append(tid)
        return node

    def expire(self, base: int) -> int:
        """Positions up to base leave: only end nodes are visited, and what is left without children or positions goes, up to the first that has either."""
        gone = 0
        for key, node in list(self.ends.items()):
            kept = [t for t in node.tids if t > base]
            gone += len(node.tids) - len(kept)
            if kept:
                node.tids = kept
                continue
            node.tids = None
            del self.ends[key]
            while node.up is not None and node.tids is None and not node.down:
                del node.up.down[node.item]
                node = node.up
        self.base = base
        return gone

    def path(self, node: Node) -> tuple:
        out = []
        while node.up is not None:
            out.append(node.item)
            node = node.up
        return tuple(reversed(out))

    def rows(self) -> list[tuple[tuple, list[int]]]:
        return [(self.path(n), list(n.tids)) for n in self.ends.values()]

    def refresh(self, n: int) -> dict:
        """item -> (regularity, positions): each end node's path is walked once for all its positions."""
        per: dict = {}
        for node in self.ends.values():
            up = node
            while up.up is not None:
                per.setdefault(up.item, []).extend(node.tids)
                up = up.up
        return {i: (max_gap(sorted(t), self.base, self.base + n), len(t)) for i, t in per.items()}

    def mine(self, n: int, lam: int, max_len: int | None = None) -> dict[tuple, int]:
        """pattern -> regularity of the window base < tid <= base + n."""
        end = self.base + n
        return {p: max_gap(sorted(t), self.base, end) for p, t in grow(self._sorted_rows(), (), lam, self.base, end, max_len)}

    def _sorted_rows(self):
        return [(tuple(sorted(p)), t) for p, t in self.rows()]

    def nodes(self) -> int:
        stack, n = [self.root], 0
        while stack:
            down = stack.pop().down.values()
            n += len(down)
            stack.extend(down)
        return n

    def restore(self) -> dict[int, tuple]:
        return {t: self.path(n) for n in self.ends.values() for t in n.tids}

    def memory(self) -> int:
        """Bytes of nodes, child maps and position lists, measured."""
        stack, total = [self.root], 0
        while stack:
            node = stack.pop()
            total += sys.getsizeof(node) + sys.getsizeof(node.down) + (sys.getsizeof(node.tids) + 32 * len(node.tids) if node.tids else 0)
            stack.extend(node.down.values())
        return total
