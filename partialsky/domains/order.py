"""Partially ordered value domains.

A domain is a set of values with a directed acyclic graph; a value is preferred
to every value it has a path to.  Values that the graph does not relate are
incomparable.  Values declared equivalent share one node.
"""

from __future__ import annotations

from collections.abc import Hashable, Iterable, Sequence
from dataclasses import dataclass, field
from functools import cached_property
from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MAX_NODES = 1 << 17  # a domain lives on the driver and is broadcast


@dataclass(frozen=True, eq=False)
class PoDomain:
    """Nodes 0..n-1 with the edges of the transitive reduction; ``node_of`` names the node of each value."""

    values: tuple[Hashable, ...]
    node_of: dict[Hashable, int]
    edges: tuple[tuple[int, int], ...]
    n: int
    name_of: tuple[Hashable, ...] = field(default=())

    @staticmethod
    def from_edges(values: Iterable[Hashable], edges: Iterable[tuple[Hashable, Hashable]], equivalences: Iterable[Iterable[Hashable]] = ()) -> PoDomain:
        """Checks that the graph has no cycle and drops edges that longer paths imply."""
        values, edges = tuple(dict.fromkeys(values)), list(edges)
        known = set(values)
        leader = {v: v for v in values}

        def find(v):
            while leader[v] != v:
                v = leader[v]
            return v

        for group in equivalences:
            group = list(group)
            for v in group:
                if v not in known:
                    raise ValueError(f"unknown value {v!r}")
                leader[find(v)] = find(group[0])
        names = tuple(dict.fromkeys(find(v) for v in values))
        if len(names) > MAX_NODES:
            raise ValueError(f"{len(names)} values; a domain has at most {MAX_NODES}")
        number = {v: i for i, v in enumerate(names)}
        pairs = set()
        for better, worse in edges:
            if better not in known or worse not in known:
                raise ValueError(f"edge between unknown values: {better!r}, {worse!r}")
            a, b = number[find(better)], number[find(worse)]
            if a == b:
                raise ValueError(f"{better!r} and {worse!r} are equivalent or equal, so neither is better")
            pairs.add((a, b))
        return PoDomain(values, {v: number[find(v)] for v in values}, _reduced(len(names), pairs), len(names), names)

    @staticmethod
    def from_frame(values: DataFrame, edges: DataFrame) -> PoDomain:
        """From tables values(value) and edges(better, worse); read up to MAX_NODES values."""
        got = [r[0] for r in values.select("value").distinct().orderBy("value").limit(MAX_NODES + 1).collect()]
        if len(got) > MAX_NODES:
            raise ValueError(f"more than {MAX_NODES} values")
        pairs = edges.select("better", "worse").distinct().limit(MAX_NODES * 64 + 1).collect()
        if len(pairs) > MAX_NODES * 64:
            raise ValueError(f"more than {MAX_NODES * 64} edges")
        return PoDomain.from_edges(got, [(r.better, r.worse) for r in pairs])

    @cached_property
    def children(self) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in range(self.n)]
        for a, b in self.edges:
            out[a].append(b)
        return out

    @cached_property
    def parents(self) -> list[list[int]]:
        out: list[list[int]] = [[] for _ in range(self.n)]
        for a, b in self.edges:
            out[b].append(a)
        return out

    def closure(self) -> list[set[int]]:
        """All nodes that each node is preferred to, by walking the graph."""
        out: list[set[int]] = [set() for _ in range(self.n)]
        for v in reversed(topological(self.n, self.children)):
            for c in self.children[v]:
                out[v] |= {c} | out[c]
        return out

    def key(self) -> tuple:
        """Equal for equal orders over equal values."""
        return frozenset(self.node_of.items()) if self.n != len(self.values) else frozenset(self.values), frozenset((self.name_of[a], self.name_of[b]) for a, b in self.edges)


def topological(n: int, children: Sequence[Sequence[int]]) -> list[int]:
    """Nodes, each before its children; of those that are free the first one."""
    import heapq

    waiting = [0] * n
    for c in children:
        for v in c:
            waiting[v] += 1
    free = [v for v in range(n) if not waiting[v]]
    heapq.heapify(free)
    out = []
    while free:
        v = heapq.heappop(free)
        out.append(v)
        for c in children[v]:
            waiting[c] -= 1
            if not waiting[c]:
                heapq.heappush(free, c)
    if len(out) < n:
        raise ValueError("the preferences form a cycle")
    return out


def _reduced(n: int, pairs: set[tuple[int, int]]) -> tuple[tuple[int, int], ...]:
    """The edges that no longer path implies, with reach kept as bit sets."""
    children: list[list[int]] = [[] for _ in range(n)]
    for a, b in sorted(pairs):
        children[a].append(b)
    order = topological(n, children)
    rank = {v: i for i, v in enumerate(order)}
    reach, kept = [0] * n, []
    for v in reversed(order):
        seen = 0
        for c in sorted(children[v], key=rank.__getitem__):  # a nearer child first: what it reaches needs no edge
            if not seen >> c & 1:
                kept.append((v, c))
                seen |= 1 << c | reach[c]
        reach[v] = seen
    return tuple(sorted(kept))


def closure_frame(edges: DataFrame, rounds: int = 64) -> DataFrame:
    """(better, worse) for every pair with a path, for graphs too large for the driver: paths double in each round.

    Lineage is cut by a written table after each round.
    """
    from partialsky.storage import written

    paths = written(edges.select("better", "worse").distinct(), "paths")
    known = paths.count()
    for _ in range(rounds):
        longer = paths.alias("x").join(paths.alias("y"), F.col("x.worse") == F.col("y.better")).select("x.better", "y.worse")
        paths = written(paths.union(longer).distinct(), "paths")
        now = paths.count()
        if now == known:
            return paths
        known = now
    raise ValueError("no fixed point: paths longer than 2**rounds")


def extension_frame(edges: DataFrame, rounds: int = 100_000) -> DataFrame:
    """(value, level, ordinal) for graphs too large for the driver: the longest path from a root, and places in a linear extension.

    One join for each level moves what the last one reached; ordinals number the values by level and name, range by
    range, from counts of the ranges.  A cycle never settles and is an error after ``rounds`` levels.
    """
    from partialsky.storage import written

    edges = written(edges.select("better", "worse").distinct(), "edges")
    values = edges.select(F.col("better").alias("value")).union(edges.select("worse")).distinct()
    moved = edges.select(F.col("better").alias("value")).distinct().join(edges.select(F.col("worse").alias("value")).distinct(), "value", "left_anti")
    found, level = values.select("value", F.lit(0).cast("long").alias("level")), 0
    limit = min(rounds, values.count())
    while True:
        moved = written(moved.join(edges, F.col("value") == F.col("better")).select(F.col("worse").alias("value")).distinct(), "level")
        if not moved.limit(1).count():
            break
        level += 1
        if level > limit:
            raise ValueError("the preferences form a cycle")
        found = written(found.unionByName(moved.select("value", F.lit(level).cast("long").alias("level"))).groupBy("value").agg(F.max("level").alias("level")), "levels")
    if found.where("level = 0").join(edges, F.col("value") == F.col("worse"), "left_semi").limit(1).count():
        raise ValueError("the preferences form a cycle")  # one that no root leads to
    ranged = written(found.repartitionByRange("level", "value").sortWithinPartitions("level", "value").withColumn("_part", F.spark_partition_id()).withColumn("_at", F.monotonically_increasing_id() - F.shiftleft(F.spark_partition_id().cast("long"), 33) + 1), "ordinals")
    sizes = sorted(ranged.groupBy("_part").count().collect())  # a row for each partition
    before, total = [], 0
    for part, n in sizes:
        before.append((part, total))
        total += n
    offsets = ranged.sparkSession.createDataFrame(before, "_part int, _before long")
    return ranged.join(F.broadcast(offsets), "_part").select("value", "level", (F.col("_at") + F.col("_before")).alias("ordinal"))


@dataclass(frozen=True)
class DomainStats:
    nodes: int
    edges: int
    height: int
    density: float | None
    roots: int
    tree_share: float


def domain_stats(domain: PoDomain, base_h: int | None = None) -> DomainStats:
    """Size, longest path, share of a lattice of ``base_h`` objects that is there, and share of edges a forest can hold."""
    longest = [0] * domain.n
    for v in topological(domain.n, domain.children):
        for c in domain.children[v]:
            longest[c] = max(longest[c], longest[v] + 1)
    roots = sum(not p for p in domain.parents)
    edges = len(domain.edges)
    return DomainStats(domain.n, edges, max(longest, default=0), None if base_h is None else domain.n / 2**base_h, roots, (domain.n - roots) / edges if edges else 1.0)


def mix(x: int) -> int:
    """A fixed scrambling of 64 bits."""
    x = (x + 0x9E3779B97F4A7C15) & (2**64 - 1)
    x = ((x ^ x >> 30) * 0xBF58476D1CE4E5B9) & (2**64 - 1)
    x = ((x ^ x >> 27) * 0x94D049BB133111EB) & (2**64 - 1)
    return x ^ x >> 31


def retained(h: int, density: float = 1.0, seed: int = 0) -> list[int]:
    """Subsets of h objects as bit masks, each kept with probability ``density``; at least one stays."""
    kept = [s for s in range(1 << h) if density >= 1 or mix(seed << 32 | s) < density * 2**64]
    return kept or [0]


def subset_lattice(h: int, density: float = 1.0, seed: int = 0, prefer: str = "superset") -> PoDomain:
    """Containment of sets.  A set that is left out takes its edges with it, so sets related through it only are no longer comparable."""
    kept = retained(h, density, seed)
    there, edges = set(kept), []
    for s in kept:
        for i in range(h):
            if not s >> i & 1 and s | 1 << i in there:
                edges.append((s | 1 << i, s) if prefer == "superset" else (s, s | 1 << i))
    return PoDomain.from_edges(kept, edges)


def hierarchy_domain(rows: DataFrame, child: str, parent: str, prefer: str = "ancestor") -> PoDomain:
    """From parent pointers; an ancestor is preferred to its descendants, or the other way round."""
    pairs = [(r[0], r[1]) for r in rows.select(child, parent).distinct().limit(MAX_NODES * 64 + 1).collect()]
    if len(pairs) > MAX_NODES * 64:
        raise ValueError(f"more than {MAX_NODES * 64} pairs")
    values = dict.fromkeys([p for _, p in pairs if p is not None] + [c for c, _ in pairs])
    return PoDomain.from_edges(values, [(p, c) if prefer == "ancestor" else (c, p) for c, p in pairs if p is not None])


def containment(values: Sequence[Hashable], contains, prefer: str = "superset") -> PoDomain:
    """From a test whether one value properly contains another."""
    return PoDomain.from_edges(values, [(a, b) if prefer == "superset" else (b, a) for a in values for b in values if a != b and contains(a, b)])


def set_domain(rows: DataFrame, col: str, prefer: str = "superset", complete: bool = False) -> PoDomain:
    """The distinct sets of an array column, by containment; with ``complete`` all subsets of their union are values."""
    sets = [tuple(sorted(r[0])) for r in rows.where(F.col(col).isNotNull()).select(F.array_sort(F.array_distinct(col)).alias("s")).distinct().limit(MAX_NODES + 1).collect()]
    if complete:
        objects = sorted({x for s in sets for x in s})
        sets = [c for n in range(len(objects) + 1) for c in combinations(objects, n)]
    return containment(sorted(set(sets), key=lambda s: (len(s), s)), lambda a, b: set(a) > set(b), prefer)


def interval_domain(rows: DataFrame, lo: str, hi: str, prefer: str = "superset") -> PoDomain:
    """The distinct intervals of two columns, as pairs, by containment."""
    found = sorted((r[0], r[1]) for r in rows.where(F.col(lo).isNotNull() & F.col(hi).isNotNull()).select(lo, hi).distinct().limit(MAX_NODES + 1).collect())
    return containment(found, lambda a, b: a[0] <= b[0] and b[1] <= a[1], prefer)


def preference_domain(pairs: Iterable[tuple[Hashable, Hashable]] = (), chains: Iterable[Sequence[Hashable]] = (), values: Iterable[Hashable] = ()) -> PoDomain:
    """From stated preferences (better, worse) and chains best first; further values are incomparable to all."""
    edges = [*pairs, *((a, b) for c in chains for a, b in zip(c, c[1:]))]
    return PoDomain.from_edges([*values, *(v for e in edges for v in e)], edges)


def random_domain(n: int, share: float, seed: int) -> PoDomain:
    """A random graph over 0..n-1 for tests and benches."""
    rng = np.random.default_rng(seed)
    order = rng.permutation(n)
    return PoDomain.from_edges(range(n), [(int(order[i]), int(order[j])) for i in range(n) for j in range(i + 1, n) if rng.random() < share])
