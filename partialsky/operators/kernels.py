"""Arrow kernels: encoded batches in, surviving batches out, with counters as extra rows on demand."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from partialsky.dominance import Block, Counters, DominanceIndex, Order
from partialsky.spec import SkylineSpec

HELD, HELD_BYTES = 50_000, 128 << 20  # candidates, and bytes of them, that a local kernel keeps before it hands them on
KNOWN, NEW = 100_000, 250_000  # rows handed on that a local kernel keeps the working columns of; rows, at most, that it compares with them at once


def block_of(batch: pa.RecordBatch, m: int, k: int) -> Block:
    n = batch.num_rows
    column = lambda c: batch[c].to_numpy(zero_copy_only=False)
    t = np.stack([column(f"_t{j}") for j in range(m)], axis=1) if m else np.zeros((n, 0))
    o = np.stack([column(f"_o{j}") for j in range(k)], axis=1).astype(np.int64) if k else np.zeros((n, 0), np.int64)
    return Block(t, o, column("_score"), np.arange(n))


def gathered(df: DataFrame, spec: SkylineSpec) -> Block:
    """The working columns of a frame whose size the caller has checked."""
    table = df.select(*(f"_t{j}" for j in range(spec.m)), *(f"_o{j}" for j in range(spec.k)), "_score").toArrow()
    batches = [block_of(b, spec.m, spec.k) for b in table.to_batches() if b.num_rows]
    out = Block.concat(batches) if batches else Block.empty(spec.m, spec.k)
    return Block(out.t, out.o, out.score, np.arange(len(out)))


def filtered(df: DataFrame, spec: SkylineSpec, given: Block, tree_only: bool = False) -> DataFrame:
    """The rows that no row of ``given`` dominates; ``given`` is broadcast.

    Rows are compared HELD at once, or HELD_BYTES, so that a large ``given`` is gone through seldom.
    """
    sent, reach, m, k = df.sparkSession.sparkContext.broadcast(given), spec.tree_reach if tree_only else spec.reach, spec.m, spec.k

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order, held, rows, size = Order(reach), [], 0, 0

        def left() -> Iterator[pa.RecordBatch]:
            blocks = [block_of(b, m, k) for b in held]
            keep = ~order.dominated(Block.concat(blocks), sent.value)
            for b, mine in zip(held, np.split(keep, np.cumsum([b.num_rows for b in held])[:-1])):
                yield b.filter(pa.array(mine))

        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            rows, size = rows + b.num_rows, size + b.nbytes
            if rows > HELD or size > HELD_BYTES:
                yield from left()
                held, rows, size = [], 0, 0
        if held:
            yield from left()

    return df.mapInArrow(over, df.schema)


Local = Callable[[Block, Order], np.ndarray]


def by_sorting(rows: Block, order: Order) -> np.ndarray:
    return order.skyline(rows).at


def local_skylines(df: DataFrame, spec: SkylineSpec, given: Block | None = None, tree_only: bool = False, kernel: Local = by_sorting, memory_index: bool = False) -> DataFrame:
    """The skyline of each partition, or a superset of it, less what ``given`` dominates.

    Rows wait with their payload until HELD of them, or HELD_BYTES, are there;
    then only the skyline of what waits is kept.  If that alone is more than
    half of it, it is handed on, so memory is bounded, and the result is then a
    superset of the partition's skyline: callers end with the exact filter.
    Rows that come later meet those found before, also those that were handed
    on (working columns of KNOWN of them at most, of least score), so the kernel
    is asked about what these leave; the more are known, the more rows meet them
    at once.  ``memory_index`` asks an index over virtual points instead of
    comparing with all of ``given``.
    """
    sent = df.sparkSession.sparkContext.broadcast(given) if given is not None and len(given) else None
    reach, m, k = spec.tree_reach if tree_only else spec.reach, spec.m, spec.k

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        order = Order(reach)
        new, held = _Held(), _Held()
        index, first, passed = None, Block.empty(m, k), Block.empty(m, k)
        if sent is not None and not memory_index:
            first = sent.value
        elif sent is not None:
            index = DominanceIndex(spec)
            for t, o in zip(sent.value.t, sent.value.o):
                index.insert(t, o)
        known = first  # what later rows meet

        def met() -> None:
            """New rows that nothing found so far beats join those that wait."""
            b = new.taken()
            if index is not None:
                b = b.filter(pa.array(~index.dominated(block_of(b, m, k))))
            if b.num_rows and len(known):
                b = b.filter(pa.array(~order.dominated(block_of(b, m, k), known)))
            held.add(b)

        def reduced() -> pa.RecordBatch:
            b = held.taken()
            return b.take(pa.array(np.sort(kernel(block_of(b, m, k), order))))

        for b in batches:
            new.add(b)
            if new.rows <= max(HELD, min(NEW, 4 * len(known))) and new.size <= HELD_BYTES // 2:
                continue
            met()
            if held.full():
                b = reduced()
                found = block_of(b, m, k)
                held.add(b)
                if held.full(2):
                    held.taken()
                    yield b
                    passed = Block.concat((passed, found))
                    passed = passed.take(np.argsort(passed.score, kind="stable")[:KNOWN])
                    found = found.take(slice(0, 0))
                known = Block.concat((first, passed, found)).sorted()
        if new.rows:
            met()
        if held.rows:
            yield reduced()

    return df.mapInArrow(over, df.schema)


class _Held:
    """Batches that wait."""

    def __init__(self):
        self.batches, self.rows, self.size = [], 0, 0

    def add(self, b: pa.RecordBatch) -> None:
        if b.num_rows:
            self.batches.append(b)
            self.rows, self.size = self.rows + b.num_rows, self.size + b.nbytes

    def full(self, share: int = 1) -> bool:
        return self.rows > HELD // share or self.size > HELD_BYTES // share

    def taken(self) -> pa.RecordBatch:
        out = pa.Table.from_batches(self.batches).combine_chunks().to_batches(max_chunksize=1 << 30)[0]
        self.batches, self.rows, self.size = [], 0, 0
        return out


COUNTS = T.StructType([T.StructField(n, T.LongType()) for n in ("stage", "partition", "checks", "accesses", "peak", "emitted")])


def counted(df: DataFrame, spec: SkylineSpec, kernel: Callable[[Block, Order], np.ndarray], tree_only: bool = False) -> DataFrame:
    """A row of counters for each partition that a kernel works on.  They are rows, not accumulators, so a repeated task counts once."""
    reach, m, k = spec.tree_reach if tree_only else spec.reach, spec.m, spec.k

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [block_of(b, m, k) for b in batches if b.num_rows]
        counters = Counters()
        if parts:
            rows = Block.concat(parts)
            kernel(Block(rows.t, rows.o, rows.score, np.arange(len(rows))), order := Order(reach))
            counters = order.counters
        context = TaskContext.get()
        yield pa.RecordBatch.from_arrays([pa.array([x]) for x in (context.stageId(), context.partitionId(), *counters.row())], names=COUNTS.names)

    return df.mapInArrow(over, COUNTS)
