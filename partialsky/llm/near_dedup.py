"""MinHash near-duplicates by an LSH forest.

A text becomes the set of its distinct word shingles.  Texts of equal sets are
one class.  Each class is put into ``TREES`` sorted orders, one for each tree
of ``DEPTH`` min-hash labels; its candidates are the rows next to it that share
a prefix of two labels at least.  The nearest rows share the longest prefix, so
the depth at which texts are compared adapts to how crowded each region is.
A first pass takes the likeliest candidates only: of the rows up to ``AHEAD``
places away, each keeps in each tree the ``BEST`` whose sketches agree most, if
they agree enough; they are confirmed on the full sets and merged.  A second
pass leaves out none: wherever rows that share two labels in a tree are not all
of one component yet, each is compared in sketch with every other of them,
however many they are, and every pair of two components whose sketches agree
enough is confirmed on the full sets, in the first tree where it shares two
labels.  A region beyond ``CHUNK`` rows is dealt in blocks of two chunks, so that
no task holds more; what leaves a task are the rows that have such pairs, and
then the links that join components, never all pairs.

A link needs 100 * |A and B| >= threshold * |A or B|.  Groups are the connected
components of the confirmed links.  Confirmation runs in rounds: of the
candidates that still join two components, first the most promising ones of
every text, then all.  So a group of n copies costs about n comparisons, and
no candidate that could join two groups is left out.  Rows that share two labels
but stay apart cost a sketch comparison for each pair.

Null or empty text: an empty set, linked with nothing.  Rows of one id count as
one document.  A row without id takes the group of its class and is kept only
if that has no id.  An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partialsky.llm import textkernel as tk
from partialsky.llm.components import connected_components
from partialsky.llm.support import narrow, small, split_join, table, written

TREES, DEPTH = 16, 4
AHEAD, BEST = 32, 4
#: Candidates of a text that a round confirms.
ROUNDS = (8, None)
#: In the second pass, regions up to LOOSE rows are compared many at once, larger ones in tiles, those beyond CHUNK rows in blocks of two chunks.
LOOSE, CHUNK = 64, 2048
#: Links and regions the driver takes at most.
FEW = 20_000
#: Of TREES * DEPTH sketch bytes, as many must agree: 4.1 standard deviations below what a similarity of 0.8 gives.
AGREE = 38
_U = np.uint64
_XOR, _MUL = tk.seeds(TREES * DEPTH, 11), tk.seeds(TREES * DEPTH, 12) | _U(1)


def shingle_sets(s: tk.Slice, words: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes and their texts, grouped by text.  A text of fewer words is one shingle."""
    starts, ends, text = s.words()
    hashes = s.hashes(starts, ends)
    run, at = tk.windows(hashes, text, words)
    text_of = text[at]
    if words > 1:
        count = np.bincount(text, minlength=s.n)
        short = np.flatnonzero((count > 0) & (count < words))
        if len(short):
            first = np.concatenate(([0], np.cumsum(count)))[short]
            whole = np.zeros(len(short), _U)
            for k in range(words - 1):
                more = k < count[short]
                whole[more] = tk.mix64(whole[more] * _U(3) + hashes[first[more] + k] + _U(k + 1))
            run, text_of = np.concatenate((run, whole)), np.concatenate((text_of, short))
    keep = tk.distinct(tk.keyed(run, text_of))
    run, text_of = run[keep], text_of[keep]
    order = np.argsort(text_of, kind="stable")
    return run[order], text_of[order]


def signed(batches: Iterator[pa.Array], words: int) -> Iterator[pa.Array]:
    for texts in batches:
        n = len(texts)
        size, low, high = np.zeros(n, np.int64), np.zeros(n, _U), np.zeros(n, _U)
        labels = np.zeros((n, TREES * DEPTH), np.uint32)
        for s in tk.slices(texts, lower=True):
            run, text = shingle_sets(s, words)
            if not len(run):
                continue
            first = np.flatnonzero(np.concatenate(([True], text[1:] != text[:-1])))
            row = text[first] + s.row
            size[row] = np.diff(np.append(first, len(text)))
            low[row] = np.add.reduceat(tk.mix64(run), first)
            high[row] = np.bitwise_xor.reduceat(tk.mix64(run * _U(5) + _U(1)), first)
            for j in range(TREES * DEPTH):
                labels[row, j] = np.minimum.reduceat(((run ^ _XOR[j]) * _MUL[j]) >> _U(32), first)
        wide = TREES * DEPTH * 4
        packed = pa.FixedSizeBinaryArray.from_buffers(pa.binary(wide), n, [None, pa.py_buffer(labels.tobytes())]).cast(pa.binary())
        yield pa.StructArray.from_arrays([pa.array(size), pa.array(low.view(np.int64)), pa.array(high.view(np.int64)), packed], names=["size", "low", "high", "labels"])


def signature(text: Column, words: int) -> Column:
    def over(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        yield from signed(batches, words)
        tk.released()

    return F.arrow_udf(over, "struct<size: long, low: long, high: long, labels: binary>")(text)


def full_sets(batches: Iterator[pa.Array], words: int) -> Iterator[pa.Array]:
    for texts in batches:
        counts, values = [np.zeros(0, np.int64)], [np.zeros(0, _U)]
        for s in tk.slices(texts, lower=True):
            run, text = shingle_sets(s, words)
            counts.append(np.bincount(text, minlength=s.n))
            values.append(run)
        offsets = np.concatenate(([0], np.cumsum(np.concatenate(counts)))).astype(np.int32)
        yield pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(values).view(np.int64)))


def shingles(text: Column, words: int) -> Column:
    """The full set of a text as hashes."""

    def over(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        yield from full_sets(batches, words)
        tk.released()

    return F.arrow_udf(over, "array<long>")(text)


_ROW = "tree int, upper long, lower long, node long, size long, sketch binary"


def _labels(b: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """The labels of a batch's classes, and the first two of each tree as one number."""
    labels = np.frombuffer(b"".join(b["labels"].to_pylist()), np.uint32).reshape(b.num_rows, TREES * DEPTH)
    wide = labels.reshape(b.num_rows, TREES, DEPTH).astype(_U)
    return labels, ((wide[:, :, 0] << _U(32)) | wide[:, :, 1]).view(np.int64)


def _binary(marks: np.ndarray) -> pa.Array:
    return pa.FixedSizeBinaryArray.from_buffers(pa.binary(marks.shape[1]), len(marks), [None, pa.py_buffer(np.ascontiguousarray(marks).tobytes())]).cast(pa.binary())


def planted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A row for each class and tree: labels packed into two numbers, and one byte of every label as sketch."""
    for b in batches:
        if not b.num_rows:
            continue
        labels, upper = _labels(b)
        wide = labels.reshape(b.num_rows, TREES, DEPTH).astype(_U)
        lower = ((wide[:, :, 2] << _U(32)) | wide[:, :, 3]).view(np.int64)
        sketch = _binary((labels & 255).astype(np.uint8))
        for t in range(TREES):
            yield pa.RecordBatch.from_arrays([pa.array(np.full(b.num_rows, t, np.int32)), pa.array(upper[:, t].copy()), pa.array(lower[:, t].copy()), b["node"], b["size"], sketch], names=["tree", "upper", "lower", "node", "size", "sketch"])


def regions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(tree, upper, node, component): the region of each class in each tree, in short rows."""
    for b in batches:
        if b.num_rows:
            _, upper = _labels(b)
            for t in range(TREES):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(b.num_rows, t, np.int32)), pa.array(upper[:, t].copy()), b["node"], b["component"]], names=["tree", "upper", "node", "component"])


_MET = "tree int, upper long, node long, size long, component long, sketch binary, _k long"


def marked_regions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For classes and one tree each: its region there, the sketch, and four bytes for the region in every tree."""
    for b in batches:
        if b.num_rows:
            labels, upper = _labels(b)
            marks = np.hstack(((labels & 255).astype(np.uint8), tk.mix64(upper.view(_U)).astype(np.uint32).view(np.uint8)))
            tree = b["tree"].to_numpy()
            yield pa.RecordBatch.from_arrays([b["tree"], pa.array(upper[np.arange(b.num_rows), tree]), b["node"], b["size"], b["component"], _binary(marks), b["_k"]], names=[x.split()[0] for x in _MET.split(", ")])


def nearest(i: np.ndarray, j: np.ndarray, agree: np.ndarray) -> np.ndarray:
    """Marks the pairs that are among the BEST of either end."""
    pair, end = np.tile(np.arange(len(i)), 2), np.concatenate((i, j))
    order = np.lexsort((tk.mix64(pair.astype(_U)), -np.tile(agree, 2), end))
    first = np.concatenate(([True], end[order][1:] != end[order][:-1])) if len(order) else np.zeros(0, dtype=bool)
    at = np.arange(len(order))
    place = at - np.maximum.accumulate(np.where(first, at, 0)) if len(order) else at
    out = np.zeros(len(i), dtype=bool)
    out[pair[order[place < BEST]]] = True
    return out


def neighbours(batches: Iterator[pa.RecordBatch], threshold: int) -> Iterator[pa.RecordBatch]:
    """Pairs of rows near each other in a sorted partition that share two labels, fit in size and agree best in sketch."""
    held: dict[str, np.ndarray] | None = None
    for b in batches:
        if not b.num_rows:
            continue
        now = {k: b[k].to_numpy(zero_copy_only=False) for k in ("tree", "upper", "node", "size")}
        now["sketch"] = np.frombuffer(b"".join(b["sketch"].to_pylist()), np.uint8).reshape(b.num_rows, TREES * DEPTH)
        rows = now if held is None else {k: np.concatenate((held[k], v)) for k, v in now.items()}
        old = 0 if held is None else len(held["tree"])
        n = len(rows["tree"])
        found = []
        for step in range(1, AHEAD + 1):
            i = np.arange(max(0, old - step), max(0, n - step))
            i = i[rows["upper"][i] == rows["upper"][i + step]]
            j = i + step
            small, large = np.minimum(rows["size"][i], rows["size"][j]), np.maximum(rows["size"][i], rows["size"][j])
            near = (rows["tree"][i] == rows["tree"][j]) & (rows["node"][i] != rows["node"][j]) & (100 * small >= threshold * large)
            i, j = i[near], j[near]
            agree = (rows["sketch"][i] == rows["sketch"][j]).sum(axis=1)
            enough = agree >= AGREE
            found.append((i[enough], j[enough], agree[enough]))
        i, j, agree = (np.concatenate(x) for x in zip(*found))
        keep = nearest(i, j, agree)
        u, v, agree = rows["node"][i[keep]], rows["node"][j[keep]], agree[keep]
        held = {k: v_[-AHEAD:].copy() for k, v_ in rows.items()}
        if len(u):
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)), pa.array(np.maximum(u, v)), pa.array(agree.astype(np.int32))], names=["a", "b", "agree"])


def candidates(reps: DataFrame, threshold: int) -> DataFrame:
    """The likeliest pairs (a, b, agree) of classes that stand near each other in some tree; reps has node, size and labels.

    The trees are cut into ranges of even size, whatever the copies, since rows that tie are ordered by a hash.
    """
    n = max(1, int(reps.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    tie = F.xxhash64("node", "tree")
    rows = reps.select("node", "size", "labels").mapInArrow(planted, _ROW)
    ranged = rows.repartitionByRange(n, "tree", "upper", "lower", tie).sortWithinPartitions("tree", "upper", "lower", tie)
    near = ranged.mapInArrow(lambda batches: neighbours(batches, threshold), "a long, b long, agree int")
    return near.groupBy("a", "b").agg(F.max("agree").alias("agree"))


_BLOCK = ("tree", "upper", "one", "other")
_HELD = "tree int, upper long, one long, other long, part long, node long, size long, component long, sketch binary"


def apart(rows: dict[str, np.ndarray], i: np.ndarray, j: np.ndarray, threshold: int) -> np.ndarray:
    """Marks the pairs of two components that this block compares and whose sizes allow a link."""
    small, large = np.minimum(rows["size"][i], rows["size"][j]), np.maximum(rows["size"][i], rows["size"][j])
    here = (rows["one"][i] == rows["other"][i]) | (rows["part"][i] != rows["part"][j])
    return here & (rows["component"][i] != rows["component"][j]) & (100 * small >= threshold * large)


def tiled(rows: dict[str, np.ndarray], threshold: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Agreeing pairs of one large block, tile by tile; rows of one component are not compared."""
    order = np.argsort(rows["component"], kind="stable")
    component, columns = rows["component"][order], rows["sketch"][order].T.copy()
    for lo in range(0, len(order), LOOSE):
        begin = int(np.searchsorted(component, component[lo], "right"))
        if begin == len(order):
            break
        agree = np.zeros((len(component[lo : lo + LOOSE]), len(order) - begin), np.uint8)
        for c in columns:
            agree += (c[lo : lo + LOOSE, None] == c[None, begin:]).view(np.uint8)
        x, y = np.nonzero(agree >= AGREE)
        i, j = order[x + lo], order[y + begin]
        keep = (component[x + lo] < component[y + begin]) & apart(rows, i, j, threshold)
        yield i[keep], j[keep]


def agreeing(rows: dict[str, np.ndarray], first: np.ndarray, threshold: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs of two components in each block that fit in size, agree in sketch and share no region in an earlier tree."""

    def met(i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        new = np.argmax(rows["regions"][i] == rows["regions"][j], axis=1) == rows["tree"][i]
        return i[new], j[new]

    n = len(rows["tree"])
    sizes = np.diff(np.append(first, n))
    block = np.repeat(np.arange(len(first)), sizes)
    i = np.flatnonzero(np.repeat(sizes, sizes) <= LOOSE)
    for step in range(1, LOOSE):
        i = i[i < n - step]
        i = i[block[i] == block[i + step]]
        if not len(i):
            break
        a = i[apart(rows, i, i + step, threshold)]
        a = a[(rows["sketch"][a] == rows["sketch"][a + step]).sum(axis=1) >= AGREE]
        yield met(a, a + step)
    for lo, size in zip(first[sizes > LOOSE], sizes[sizes > LOOSE]):
        for i, j in tiled({k: v[lo : lo + size] for k, v in rows.items()}, threshold):
            yield met(i + lo, j + lo)


def linked(pairs: Iterator[tuple[np.ndarray, np.ndarray]], rows: dict[str, np.ndarray], items: np.ndarray, threshold: int) -> list[tuple[int, int]]:
    """Components joined by pairs whose full sets are similar enough; pairs that links found so far connect are passed over."""
    now, at = rows["component"].copy(), np.concatenate(([0], np.cumsum(rows["n"])))
    values, items = np.unique(items, return_inverse=True)
    mark, out = np.zeros(len(values), np.int32), []
    for i, j in pairs:
        order = np.argsort(i, kind="stable")
        i, j = i[order], j[order]
        for part in np.split(np.arange(len(i)), np.flatnonzero(np.diff(i)) + 1) if len(i) else []:
            a = i[part[0]]
            own = items[at[a] : at[a + 1]]
            mark[own] = 1
            for lo in range(0, len(part), 256):
                b = j[part[lo : lo + 256]]
                b = b[now[b] != now[a]]
                if not len(b):
                    continue
                n = rows["n"][b]
                starts = np.concatenate(([0], np.cumsum(n)[:-1]))
                shared = np.add.reduceat(mark[items[np.repeat(at[b] - starts, n) + np.arange(n.sum())]], starts)
                for c in b[100 * shared >= threshold * (len(own) + n - shared)]:
                    if now[c] != now[a]:
                        out.append((int(rows["component"][a]), int(rows["component"][c])))
                        now[now == now[c]] = now[a]
            mark[own] = 0
    return out


def blocks(batches: Iterator[pa.RecordBatch], full: bool) -> Iterator[tuple[dict[str, np.ndarray], np.ndarray, np.ndarray]]:
    """Whole blocks of a sorted partition: columns, where blocks begin, and with ``full`` the items of all rows."""
    held, held_items = None, np.zeros(0, np.int64)
    for b in batches:
        if not b.num_rows:
            continue
        now = {k: b[k].to_numpy(zero_copy_only=False) for k in (*_BLOCK, "part", "node", "size", "component")}
        marks = np.frombuffer(b"".join(b["sketch"].to_pylist()), np.uint8).reshape(b.num_rows, TREES * (DEPTH + 4))
        now |= {"sketch": marks[:, : TREES * DEPTH], "regions": marks[:, TREES * DEPTH :].copy().view(np.uint32)}
        now["n"] = b["items"].value_lengths().to_numpy(zero_copy_only=False).astype(np.int64) if full else np.zeros(b.num_rows, np.int64)
        items = np.concatenate((held_items, b["items"].flatten().to_numpy(zero_copy_only=False))) if full else held_items
        rows = now if held is None else {k: np.concatenate((held[k], v)) for k, v in now.items()}
        new = np.zeros(len(rows["tree"]), dtype=bool)
        new[0] = True
        for k in _BLOCK:
            new[1:] |= rows[k][1:] != rows[k][:-1]
        first = np.flatnonzero(new)
        end = int(rows["n"][: first[-1]].sum())
        if len(first) > 1:
            yield {k: v[: first[-1]] for k, v in rows.items()}, first[:-1], items[:end]
        held, held_items = {k: v[first[-1] :].copy() for k, v in rows.items()}, items[end:].copy()
    if held is not None:
        yield held, np.zeros(1, np.int64), held_items


def meeting(batches: Iterator[pa.RecordBatch], threshold: int) -> Iterator[pa.RecordBatch]:
    """The rows that have an agreeing pair in their block."""
    names = [x.split()[0] for x in _HELD.split(", ")]
    for rows, first, _ in blocks(batches, False):
        has = np.zeros(len(rows["tree"]), dtype=bool)
        for i, j in agreeing(rows, first, threshold):
            has[i] = has[j] = True
        if has.any():
            marks = pa.array([x.tobytes() for x in np.hstack((rows["sketch"][has], rows["regions"][has].view(np.uint8)))], pa.binary())
            yield pa.RecordBatch.from_arrays([marks if k == "sketch" else pa.array(rows[k][has]) for k in names], names=names)
    tk.released()


def links(batches: Iterator[pa.RecordBatch], threshold: int) -> Iterator[pa.RecordBatch]:
    """(a, b): components that a block joins, no more than its components."""
    for rows, first, items in blocks(batches, True):
        out = linked(agreeing(rows, first, threshold), rows, items, threshold)
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*out)], names=["a", "b"])
    tk.released()


def crossing(reps: DataFrame, found: DataFrame, threshold: int, broadcast_rows: int) -> DataFrame:
    """The rows, in blocks, of classes that share two labels in some tree with a class of another component and agree with it in sketch.

    found has (node, component) of the classes that are in some group.
    """
    n = max(1, int(reps.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    known = reps.join(small(found, broadcast_rows), "node", "left").select("node", "size", "labels", F.coalesce("component", "node").alias("component"))
    at = known.select("labels", "node", "component").mapInArrow(regions, "tree int, upper long, node long, component long")
    counts = at.groupBy("tree", "upper").agg(F.min("component").alias("_least"), F.max("component").alias("_most"), F.count(F.lit(1)).alias("_n"))
    mixed = narrow(counts.where("_least < _most").select("tree", "upper", F.ceil(F.col("_n") / CHUNK).cast("long").alias("_k")), "mixed")
    # only short rows are dealt by region; sketches are made for those that stand in a mixed one
    hits = narrow(at.join(small(mixed, FEW), ["tree", "upper"]).select("node", "tree", "_k"), "hits")
    rows = known.join(small(hits, broadcast_rows), "node").select("labels", "node", "size", "component", "tree", "_k").mapInArrow(marked_regions, _MET)
    rows = rows.withColumn("part", F.pmod(F.xxhash64("node"), F.col("_k")))
    rows = rows.withColumn("_mate", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_k") - 1)))
    rows = rows.select("tree", "upper", F.least("part", "_mate").alias("one"), F.greatest("part", "_mate").alias("other"), "part", "node", "size", "component", "sketch")
    return rows.repartition(n, *_BLOCK).sortWithinPartitions(*_BLOCK).mapInArrow(lambda batches: meeting(batches, threshold), _HELD)


def rooted(pairs: list) -> list[tuple[int, int]]:
    """Every end of a few pairs with the smallest it is connected to."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while parent.setdefault(x, x) != x:
            parent[x] = x = parent[parent[x]]
        return x

    for a, b in pairs:
        x, y = sorted((root(a), root(b)))
        parent[y] = x
    return [(x, root(x)) for x in list(parent)]


def merged_across(groups: DataFrame, met: DataFrame, sets: DataFrame, threshold: int) -> DataFrame:
    """groups, merged by what the rows of met confirm on their full sets."""
    n = max(1, int(met.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    rows = met.join(sets, "node").select(*[x.split()[0] for x in _HELD.split(", ")], "items")
    joined = narrow(rows.repartition(n, *_BLOCK).sortWithinPartitions(*_BLOCK).mapInArrow(lambda batches: links(batches, threshold), "a long, b long").distinct(), "links")
    few = joined.limit(FEW + 1).collect()
    if len(few) <= FEW:
        merged = met.sparkSession.createDataFrame(rooted(few), "component long, _to long")
    else:
        merged = connected_components(joined).withColumnRenamed("component", "_to").withColumnRenamed("node", "component")
    return narrow(groups.join(merged, "component", "left").select("node", F.coalesce("_to", "component").alias("component")), "found")


def ends(pairs: DataFrame) -> DataFrame:
    """The distinct nodes of pairs."""
    return pairs.select(F.col("a").alias("node")).distinct().union(pairs.select(F.col("b").alias("node")).distinct()).distinct()


def confirmed(pairs: DataFrame, sets: DataFrame, threshold: int, broadcast_rows: int) -> DataFrame:
    """The pairs (a, b, ...) whose full sets are similar enough."""
    asked = ends(pairs)
    sets = sets.join(small(asked, broadcast_rows), "node", "left_semi")
    both = pairs.join(sets.select(F.col("node").alias("b"), F.col("items").alias("_y")), "b").join(sets.select(F.col("node").alias("a"), F.col("items").alias("_x")), "a")
    shared = F.size(F.array_intersect("_x", "_y"))
    return both.where(100 * shared >= threshold * (F.size("_x") + F.size("_y") - shared)).drop("_x", "_y")


def single(nodes: DataFrame) -> DataFrame:
    """Every node as a component of its own."""
    return nodes.select("node", F.col("node").alias("component"))


def groups_of(pairs: DataFrame, nodes: DataFrame, sets: DataFrame, threshold: int, broadcast_rows: int) -> DataFrame:
    """(node, component) for all nodes, from the candidates that the full sets confirm."""
    found = alone = single(nodes)
    rest = pairs
    of = lambda end: found.select(F.col("node").alias(end), F.col("component").alias(f"_{end}"))
    # a text is the larger end of few candidates (at most 2 * TREES * AHEAD), so this window is small
    order = Window.partitionBy("b").orderBy(F.desc("agree"), F.xxhash64("a", "b"), "a")
    for most in ROUNDS:
        if found is not alone:
            rest = rest.join(of("a"), "a").join(of("b"), "b").where("_a <> _b")
        else:
            rest = rest.withColumns({"_a": F.col("a"), "_b": F.col("b")})
        still = narrow(rest.withColumn("place", F.row_number().over(order)), "rest")
        picked = still if most is None else still.where(F.col("place") <= most)
        merged = connected_components(confirmed(picked.select("a", "b", "_a", "_b"), sets, threshold, broadcast_rows).select(F.col("_a").alias("a"), F.col("_b").alias("b")))
        merged = merged.withColumnRenamed("component", "_to").withColumnRenamed("node", "component")
        found = narrow(found.join(merged, "component", "left").select("node", F.coalesce("_to", "component").alias("component")), "found")
        rest = still.where(F.col("place") > (most or 0)).select("a", "b", "agree")
        if most is None or not rest.limit(1).count():
            break
    return found


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text: str = "text", words: int = 5, threshold: int = 80, broadcast_rows: int = 2_000_000) -> DataFrame:
    """(id, n_shingles, component_id, kept) for every row; links are ``words``-word shingle sets at ``threshold`` per cent."""
    ids = df.select(F.col(id_col).cast("long").alias("_id"), F.col(text).alias("_text"))
    marked = written(ids.select("_id", signature(F.col("_text"), words).alias("s")).select("_id", "s.*"), "signatures")
    named = marked.where("size > 0 AND _id IS NOT NULL")
    classes = marked.where("size > 0").groupBy("low", "high").agg(F.min("_id").alias("node"), F.count(F.lit(1)).alias("_n"))
    reps = named.join(classes.select(F.col("node").alias("_id"), "low", "high"), ["_id", "low", "high"]).withColumnRenamed("_id", "node")
    reps = written(reps.select("node", "size", "labels"), "classes")

    pairs = narrow(candidates(reps, threshold), "candidates")
    nodes = narrow(ends(pairs), "nodes")
    repeats = _repeats(marked)

    def sets_of(nodes: DataFrame) -> DataFrame:
        sets = ids.join(small(nodes.withColumnRenamed("node", "_id"), broadcast_rows), "_id", "left_semi").select(F.col("_id").alias("node"), shingles(F.col("_text"), words).alias("items"))
        return written(sets.dropDuplicates(["node"]) if repeats else sets, "sets")

    sets = sets_of(nodes)
    groups = groups_of(pairs, nodes, sets, threshold, broadcast_rows)
    met = narrow(crossing(reps, groups, threshold, broadcast_rows), "met")
    more = narrow(met.select("node").distinct().join(nodes, "node", "left_anti"), "nodes")
    groups = merged_across(groups.unionByName(single(more)), met, sets.unionByName(sets_of(more)), threshold)

    # a class of very many copies gets its group by broadcast, all others by a shuffle; rows without shingles need none
    by_class = classes.join(groups, "node", "left").select("low", "high", F.coalesce("component", "node").alias("_component"), "_n")
    rows = marked.select("_id", "size", "low", "high")
    out = split_join(rows.where("size > 0"), by_class, ["low", "high"], marked.count())
    out = out.unionByName(rows.where("size = 0").withColumn("_component", F.col("_id")))
    component = F.col("_component")
    return out.select(F.col("_id").alias(id_col), F.col("size").alias("n_shingles"), component.alias("component_id"), F.col("_id").eqNullSafe(component).alias("kept"))


def _repeats(marked: DataFrame) -> bool:
    """Whether some id occurs twice."""
    return bool(marked.where("_id IS NOT NULL").groupBy("_id").count().where("count > 1").limit(1).count())


def deduplicated(docs: DataFrame, id_col: str = "doc_id", text: str = "text", broadcast_rows: int = 2_000_000, **how) -> DataFrame:
    """One document of each group, that of the smallest id; columns as they came, whatever their names.

    Rows without id get one from their text, beyond 2**62, so that copies of them are one document.  Of rows of one id, that of the least text stays.
    """
    made = F.lit(1 << 62) + F.pmod(F.xxhash64(F.coalesce(F.col(text), F.lit(""))), F.lit(1 << 61))
    held = docs.select(F.struct("*").alias("_row"), F.coalesce(F.col(id_col).cast("long"), made).alias("_key"))
    found = written(near_duplicates(held.select("_key", F.col(f"_row.{text}").alias("_text")), "_key", "_text", **how).select("_key", "kept"), "verdicts")
    gone = found.where("NOT kept").select("_key").distinct()
    left = held.join(small(gone, broadcast_rows), "_key", "left_anti")
    if found.groupBy("_key").count().where("count > 1").limit(1).count():
        first = Window.partitionBy("_key").orderBy(f"_row.{text}")
        left = left.withColumn("_place", F.row_number().over(first)).where("_place = 1")
    return left.select("_row.*")


def op10_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), words=2, threshold=80)
