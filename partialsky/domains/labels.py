"""Labels of a partial order: ordinals that keep precedence and intervals that keep exactness.

The ordinal is a place in a linear extension.  A spanning forest gives every
node its postorder number and the interval of numbers below it; intervals then
travel up along all edges, and each node keeps the merged union.  A value is
preferred to another one iff the other's postorder number lies in its label.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from functools import cached_property

import numpy as np

from partialsky.domains.order import PoDomain, mix, topological

Interval = tuple[int, int]


def linear_extension(domain: PoDomain, strategy: str = "stable", seed: int = 0) -> list[int]:
    """Ordinals 1..n by node.  stable: smallest node first; depth: by longest path from a root; random: by a seed."""
    if strategy == "stable":
        order = topological(domain.n, domain.children)
    elif strategy == "depth":
        depth = [0] * domain.n
        for v in topological(domain.n, domain.children):
            for c in domain.children[v]:
                depth[c] = max(depth[c], depth[v] + 1)
        order = sorted(range(domain.n), key=lambda v: (depth[v], v))
    elif strategy == "random":
        name = sorted(range(domain.n), key=lambda v: mix(seed << 32 | v))
        place = {v: i for i, v in enumerate(name)}
        order = [name[i] for i in topological(domain.n, [[place[c] for c in domain.children[v]] for v in name])]
    else:
        raise ValueError(f"unknown strategy {strategy!r}")
    out = [0] * domain.n
    for i, v in enumerate(order, 1):
        out[v] = i
    return out


def spanning_forest(domain: PoDomain, ordinals: Sequence[int], strategy: str = "first", seed: int = 0) -> list[int | None]:
    """The parent of each node.  first: earliest in the order; deepest: latest; widest: most children; random: by a seed."""
    choose = {
        "first": lambda v: lambda p: ordinals[p],
        "deepest": lambda v: lambda p: -ordinals[p],
        "widest": lambda v: lambda p: (-len(domain.children[p]), ordinals[p]),
        "random": lambda v: lambda p: mix(seed << 40 | v << 20 | p),
    }[strategy]
    return [min(ps, key=choose(v)) if ps else None for v, ps in enumerate(domain.parents)]


def tree_labels(forest: Sequence[int | None], ordinals: Sequence[int]) -> list[Interval]:
    """[smallest postorder number below, own number] of each node; one count runs over all trees."""
    below: dict[int | None, list[int]] = {}
    for v in sorted(range(len(forest)), key=lambda v: ordinals[v]):
        below.setdefault(forest[v], []).append(v)
    out: list[Interval] = [(0, 0)] * len(forest)
    count = 0
    for root in below.get(None, []):
        stack = [(root, iter(below.get(root, ())), count + 1)]
        while stack:
            v, rest, low = stack[-1]
            c = next(rest, None)
            if c is not None:
                stack.append((c, iter(below.get(c, ())), count + 1))
                continue
            count += 1
            out[v] = (low, count)
            stack.pop()
    return out


def merge_intervals(intervals: Iterable[Interval]) -> list[Interval]:
    """Overlapping, nested and adjacent intervals of integers become one."""
    out: list[Interval] = []
    for lo, hi in sorted(intervals):
        if out and lo <= out[-1][1] + 1:
            out[-1] = (out[-1][0], max(out[-1][1], hi))
        else:
            out.append((lo, hi))
    return out


def propagate_labels(domain: PoDomain, tree: Sequence[Interval], ordinals: Sequence[int]) -> list[list[Interval]]:
    """Each node's label: the union of its tree interval and its successors' labels, in one pass from the last ordinal."""
    out: list[list[Interval]] = [[] for _ in range(domain.n)]
    for v in sorted(range(domain.n), key=lambda v: -ordinals[v]):
        out[v] = merge_intervals([tree[v], *(i for c in domain.children[v] for i in out[c])])
    return out


def prefers(x: Sequence[Interval], y: Sequence[Interval]) -> bool:
    """Containment form: every interval of y lies in one of x, and they differ."""
    return list(x) != list(y) and all(any(a <= lo and hi <= b for a, b in x) for lo, hi in y)


def reaches(x: Sequence[Interval], post_y: int) -> bool:
    """Stab form: the number of y lies in a label of x (true for y itself)."""
    return any(a <= post_y <= b for a, b in x)


@dataclass(frozen=True, eq=False)
class LabelTable:
    """Labels by node: ordinal, tree interval (its end is the postorder number), merged intervals, crossings.

    crossings is the largest number of non-tree edges on a path from a root.
    """

    domain: PoDomain
    ordinals: list[int]
    forest: list[int | None]
    tree: list[Interval]
    intervals: list[list[Interval]]
    crossings: list[int]

    @staticmethod
    def build(domain: PoDomain, extension: str = "stable", forest: str | Sequence[tuple] = "first", seed: int = 0) -> LabelTable:
        """forest: a strategy, or the tree's edges (better, worse) by value."""
        ordinals = linear_extension(domain, extension, seed)
        if isinstance(forest, str):
            parent = spanning_forest(domain, ordinals, forest, seed)
        else:
            parent = [None] * domain.n
            for a, b in forest:
                a, b = domain.node_of[a], domain.node_of[b]
                if parent[b] is not None or a not in domain.parents[b]:
                    raise ValueError("not a forest of the order's edges")
                parent[b] = a
        tree = tree_labels(parent, ordinals)
        crossings = [0] * domain.n
        for v in sorted(range(domain.n), key=lambda v: ordinals[v]):
            for c in domain.children[v]:
                crossings[c] = max(crossings[c], crossings[v] + (parent[c] != v))
        return LabelTable(domain, ordinals, parent, tree, propagate_labels(domain, tree, ordinals), crossings)

    @property
    def n(self) -> int:
        return self.domain.n

    @cached_property
    def by_ordinal(self) -> np.ndarray:
        """The node of each ordinal; place 0 is empty."""
        out = np.full(self.n + 1, -1, np.int64)
        out[np.array(self.ordinals, np.int64)] = np.arange(self.n)
        return out

    @cached_property
    def reach(self) -> np.ndarray:
        """reach[x, y] by ordinals: x is y or preferred to it, from the intervals over postorder numbers."""
        by_post = np.zeros((self.n + 1, self.n + 2), dtype=bool)
        post = np.zeros(self.n + 1, np.int64)
        for v in range(self.n):
            post[self.ordinals[v]] = self.tree[v][1]
            for lo, hi in self.intervals[v]:
                by_post[self.ordinals[v], lo : hi + 1] = True
        return by_post[:, post]

    @cached_property
    def tree_reach(self) -> np.ndarray:
        """The same along tree paths only."""
        lo, hi = np.zeros(self.n + 1, np.int64), np.zeros(self.n + 1, np.int64)
        for v in range(self.n):
            lo[self.ordinals[v]], hi[self.ordinals[v]] = self.tree[v]
        return (lo[:, None] <= lo[None, :]) & (hi[None, :] <= hi[:, None])

    def missed_pairs(self) -> list[tuple]:
        """Preferences that tree intervals do not show, by value names."""
        extra = self.reach & ~self.tree_reach
        names = self.domain.name_of
        return sorted((names[self.by_ordinal[a]], names[self.by_ordinal[b]]) for a, b in np.argwhere(extra[1:, 1:]) + 1)

    def label_count(self) -> int:
        return sum(map(len, self.intervals))


class RangeLabels:
    """The merged label of every range of ordinals.

    full: all ranges in a table, quadratic space; dyadic: the inner nodes of a
    binary tree over the ordinals, a range is pieced together from a logarithmic
    number of them; scan: collected anew for each range.
    """

    def __init__(self, labels: LabelTable, mode: str = "dyadic"):
        self.labels, self.mode = labels, mode
        self.size = 1 << max(0, (labels.n - 1).bit_length())
        single = [[] for _ in range(self.size)]
        for v in range(labels.n):
            single[labels.ordinals[v] - 1] = labels.intervals[v]
        self.single, self.table, self.nodes = single, {}, {}
        if mode == "full":
            for a in range(labels.n):
                run: list[Interval] = []
                for b in range(a, labels.n):
                    run = merge_intervals(run + single[b])
                    self.table[a, b] = run
        elif mode == "dyadic":
            level = {(0, k): single[k] for k in range(self.size)}
            height = 0
            while (1 << height) < self.size:
                height += 1
                level |= {(height, k): merge_intervals(level[height - 1, 2 * k] + level[height - 1, 2 * k + 1]) for k in range(self.size >> height)}
            self.nodes = {key: run for key, run in level.items() if key[0]}
        elif mode != "scan":
            raise ValueError(f"unknown mode {mode!r}")

    def pieces(self, first: int, last: int) -> list[tuple[int, int]]:
        """The dyadic ranges (height, index) that make up first..last (ordinals), from left to right."""
        out, a, b = [], int(first) - 1, int(last)
        while a < b:
            height = (a & -a).bit_length() - 1 if a else self.size.bit_length() - 1
            while a + (1 << height) > b:
                height -= 1
            out.append((height, a >> height))
            a += 1 << height
        return out

    def __call__(self, first: int, last: int) -> list[Interval]:
        if self.mode == "full":
            return self.table[first - 1, last - 1]
        if self.mode == "scan":
            return merge_intervals(i for k in range(first - 1, last) for i in self.single[k])
        return merge_intervals(i for h, k in self.pieces(first, last) for i in (self.nodes[h, k] if h else self.single[k]))

    @property
    def stored(self) -> int:
        """Ranges held beyond the single values."""
        return len(self.table) if self.mode == "full" else len(self.nodes)


class LabelReach:
    """reach[x, y] by ordinals from the labels themselves, for domains whose square is too large for a matrix.

    A stab is a binary search among a value's sorted, disjoint intervals.  The
    ordinal after the last stands for null, which every value beats.
    """

    def __init__(self, labels: LabelTable):
        n = labels.n
        self.n, self.post = n, np.zeros(n + 2, np.int64)
        keys, his = [], []
        self.top = np.zeros(n + 2, dtype=bool)
        for o in range(1, n + 1):
            v = int(labels.by_ordinal[o])
            self.post[o] = labels.tree[v][1]
            self.top[o] = labels.intervals[v] == [(1, n)]
            keys += [o * (n + 2) + lo for lo, _ in labels.intervals[v]]
            his += [o * (n + 2) + hi for _, hi in labels.intervals[v]]
        self.keys, self.his = np.array(keys, np.int64), np.array(his, np.int64)

    def __getitem__(self, pair) -> np.ndarray:
        x, y = np.broadcast_arrays(np.asarray(pair[0], np.int64), np.asarray(pair[1], np.int64))
        probe = x * (self.n + 2) + self.post[y]
        at = np.searchsorted(self.keys, probe, side="right") - 1
        inside = (at >= 0) & (self.his[np.maximum(at, 0)] >= probe) & (y >= 1) & (y <= self.n)
        return inside & (x >= 1) & (x <= self.n) | ((y == self.n + 1) & (x >= 1))
