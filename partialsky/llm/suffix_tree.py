"""Scoring texts with a probabilistic suffix tree.

The symbols are words: each word that occurs often enough is a symbol of its
own, any other word stands for the class of its last two bytes (of its last
byte where that pair is rarer), and a text closes with an end symbol.  Contexts
are the strings of up to ``depth`` symbols before a symbol, within the text.
The tree grows level by level, and a node is named by its place among those of
its level: a context is counted if it occurs often enough, and is retained if
its next-symbol counts diverge from its longest proper suffix by more than
``GAIN`` nats and one nat for each different next symbol.  A retained context
discounts its counts and gives what is left over to its suffix.  Each symbol is
scored in the longest retained suffix of what precedes it.

Often enough is MASS * tokens ** (2/3) times for words and contexts, and NEXT *
tokens ** (2/3) for next symbols with a count of their own.  So the model grows
with the corpus, as the cube root of its tokens: there are at most tokens **
(1/3) / MASS words and contexts of each length, and tokens ** (1/3) / NEXT
counts.  That bounds what is sent to the executors: 16 bytes a count, a level.

A word inside its class has its discounted count; the mass left over is that of
a word of this class that training lacks.  So the model is a distribution over
the training words and, for each class, one unknown word.

The corpus is counted as words, every distinct word of every training text,
and as contexts, one pass for each level.  Words with at least ``COMMON`` of
all tokens are looked up in a broadcast table of at most 1 / COMMON rows; the
counts of all others come from a join, in which no key is hot for that reason.
(Words that are symbols are in that table too, whatever their share.)

Null text is empty: one end token.  A row without id counts as id ''.  Rows
are scored one by one, repeated or not; rows are told apart by their place in
the input, which must not change when a task is repeated (a table scan).
Without training rows the model is uniform and the base score is 0.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.llm import textkernel as tk
from partialsky.llm.support import table, written

DEPTH, MASS, NEXT, GAIN, DISCOUNT, COMMON = 3, 0.02, 2e-4, 20.0, 0.7, 1e-5
_U = np.uint64


def least(total: int, factor: float) -> float:
    """How often something must occur among so many tokens."""
    return factor * max(total, 1) ** (2 / 3)


class Tally:
    """Sums counts by key in bounded memory; hands out what it holds when that grows too large."""

    def __init__(self, limit: int = 400_000):
        self.limit, self.keys, self.counts, self.words, self.held = limit, [], [], [], 0

    def add(self, keys: np.ndarray, counts: np.ndarray, words: pa.Array | None = None) -> None:
        self.keys.append(keys)
        self.counts.append(counts)
        if words is not None:
            self.words.append(words)
        self.held += len(keys)

    def merged(self) -> None:
        keys, counts = np.concatenate(self.keys), np.concatenate(self.counts)
        order = np.argsort(keys)
        ranked = keys[order]
        first = np.flatnonzero(np.concatenate(([True], ranked[1:] != ranked[:-1]))) if len(ranked) else np.zeros(0, np.int64)
        self.keys, self.counts = [ranked[first]], [np.add.reduceat(counts[order], first) if len(first) else counts]
        if self.words:
            self.words = [pa.concat_arrays(self.words).take(pa.array(order[first]))]
        self.held = len(self.keys[0])

    def full(self) -> bool:
        if self.held > self.limit:
            self.merged()
        return self.held > self.limit // 2

    def taken(self) -> tuple[np.ndarray, np.ndarray, pa.Array | None]:
        self.merged()
        out = self.keys[0], self.counts[0], self.words[0] if self.words else None
        self.keys, self.counts, self.words, self.held = [], [], [], 0
        return out


def _ranked(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct hashes: the position of one of each, their counts, and for every hash its place among them."""
    order = np.argsort(hashes)
    ranked = hashes[order]
    new = np.ones(len(ranked), dtype=bool)
    new[1:] = ranked[1:] != ranked[:-1]
    place = np.empty(len(ranked), np.int64)
    place[order] = np.cumsum(new) - 1
    at = np.flatnonzero(new)
    return order[new], np.diff(np.append(at, len(ranked))), place


def count_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(hash, word, n) for the words of one partition; the end of a text is the word of no bytes, hash 0."""
    tally, texts = Tally(), 0

    def out() -> pa.RecordBatch:
        keys, counts, words = tally.taken()
        return pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), words.cast(pa.string()), pa.array(counts)], names=["hash", "word", "n"])

    for b in batches:
        texts += b.num_rows
        for s in tk.slices(b["text"], lower=True):
            starts, ends, _ = s.words()
            hashes = s.hashes(starts, ends)
            one, counts, _ = _ranked(hashes)
            order = np.argsort(one)
            one, counts = one[order], counts[order]
            if len(one):
                tally.add(hashes[one], counts, s.spans(starts[one], ends[one]).cast(pa.large_string()))
            if tally.held > tally.limit and tally.full():
                yield out()
    if texts:
        tally.add(np.zeros(1, _U), np.array([texts]), pa.array([""], pa.large_string()))
        yield out()


@dataclass
class Alphabet:
    """Symbols: 0 is the end of a text, 1 its start, then classes by last byte and by last two bytes, then common words."""

    hashes: np.ndarray  # of the words that are symbols, ascending
    symbols: np.ndarray  # theirs
    class_of: np.ndarray  # by the last two bytes (65,536), the first of them 0 if there is one byte only
    given: np.ndarray  # by symbol: how many last bytes a class fixes, 0 for a word
    tokens: np.ndarray  # by symbol: training tokens
    kinds: np.ndarray  # by symbol: different training words of a class

    @property
    def size(self) -> int:
        return len(self.given)

    def of(self, s: tk.Slice, starts: np.ndarray, ends: np.ndarray, hashes: np.ndarray) -> np.ndarray:
        """The symbols of words."""
        last = s.data[ends - 1].astype(np.int64)
        before = np.where(ends - starts > 1, s.data[np.maximum(ends - 2, 0)], 0).astype(np.int64)
        out = self.class_of[before << 8 | last]
        if len(self.hashes):
            at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
            out = np.where(self.hashes[at] == hashes, self.symbols[at], out)
        return out


def alphabet(hashes: np.ndarray, counts: np.ndarray, pairs: np.ndarray, pair_tokens: np.ndarray, pair_kinds: np.ndarray, texts: int, total: int) -> Alphabet:
    """hashes and counts: words that are symbols; pairs: last two bytes of all others, with their tokens and kinds."""
    large = pairs[(pair_tokens >= least(total, MASS)) & (pairs > 255)]
    large.sort()
    n = 258 + len(large)
    class_of = (np.arange(65536) & 255) + 2
    class_of[large] = 258 + np.arange(len(large))
    tokens, kinds = np.zeros(n + len(hashes), np.int64), np.zeros(n + len(hashes), np.int64)
    np.add.at(tokens, class_of[pairs], pair_tokens)
    np.add.at(kinds, class_of[pairs], pair_kinds)
    order = np.argsort(hashes)
    tokens[n:] = counts[order]
    tokens[0] = texts
    given = np.concatenate((np.zeros(2, np.int64), np.ones(256, np.int64), np.full(len(large), 2), np.zeros(len(hashes), np.int64)))
    return Alphabet(hashes[order], n + np.arange(len(hashes)), class_of, given, tokens, kinds)


def sequences(s: tk.Slice, symbols: np.ndarray, text: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The symbols of a slice's texts, each text after ``depth`` starts and before its end; texts of the symbols; which of them count."""
    n = np.bincount(text, minlength=s.n)
    first = np.concatenate(([0], np.cumsum(n + depth + 1)))
    stream = np.ones(first[-1], np.int64)
    stream[np.arange(len(symbols)) + text * (depth + 1) + depth] = symbols
    stream[first[1:] - 1] = 0
    owner = np.repeat(np.arange(s.n), n + depth + 1)
    real = np.arange(len(stream)) - first[owner] >= depth
    return stream, owner, real


def found(ranked: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The place of each key among ranked ones, and whether it is there."""
    if not len(ranked):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), dtype=bool)
    place = np.minimum(np.searchsorted(ranked, keys), len(ranked) - 1)
    return place, ranked[place] == keys


def count_level(batches: Iterator[pa.RecordBatch], known: Alphabet, nodes: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    """(key, n): how often a symbol follows each node of the last level; a key is node * size + symbol."""
    tally = Tally(1_000_000)

    def out() -> pa.RecordBatch:
        keys, counts, _ = tally.taken()
        return pa.RecordBatch.from_arrays([pa.array(keys.astype(np.int64)), pa.array(counts)], names=["key", "n"])

    for b in batches:
        for s in tk.slices(b["text"], lower=True):
            starts, ends, text = s.words()
            stream, _, real = sequences(s, known.of(s, starts, ends, s.hashes(starts, ends)), text, len(nodes))
            at = np.flatnonzero(real)
            node = np.zeros(len(at), np.int64)
            for k, level in enumerate(nodes, 1):
                place, there = found(level, node * known.size + stream[at - k])
                at, node = at[there], place[there]
            keys, counts = np.unique(node * known.size + stream[at], return_counts=True)
            tally.add(keys.astype(_U), counts)
            if tally.held > tally.limit and tally.full():
                yield out()
    if tally.held:
        yield out()


@dataclass
class Level:
    """Nodes of one length: each is (node of its longest proper suffix) * size + its oldest symbol, ascending.

    kept: which are retained; left: what each gives to its suffix, 1 if it is not retained; keys (node * size + next
    symbol) and shares: the discounted shares of retained ones.
    """

    nodes: np.ndarray
    kept: np.ndarray
    left: np.ndarray
    keys: np.ndarray
    shares: np.ndarray


@dataclass
class Tree:
    size: int
    root: np.ndarray
    levels: list[Level]

    def _next(self, p: np.ndarray, level: Level, node: np.ndarray, symbol: np.ndarray) -> np.ndarray:
        """Probabilities after nodes of a level, from those after their suffixes."""
        cell, there = found(level.keys, node * self.size + symbol)
        own = np.where(there, level.shares[cell], 0.0) if len(level.keys) else 0.0
        return own + level.left[node] * p

    def log10p(self, stream: np.ndarray, at: np.ndarray) -> np.ndarray:
        """log10 probability of each symbol in the longest retained suffix of what precedes it."""
        p = self.root[stream[at]]
        here, node = np.arange(len(at)), np.zeros(len(at), np.int64)
        for d, level in enumerate(self.levels, 1):
            place, there = found(level.nodes, node * self.size + stream[at[here] - d])
            here, node = here[there], place[there]
            p[here] = self._next(p[here], level, node, stream[at[here]])
        return np.log10(p)

    def after(self, node: np.ndarray, symbol: np.ndarray, depth: int) -> np.ndarray:
        """Probability of symbols after nodes of a depth."""
        if not depth:
            return self.root[symbol]
        level = self.levels[depth - 1]
        return self._next(self.after(level.nodes[node] // self.size, symbol, depth - 1), level, node, symbol)

    def longer(self, keys: np.ndarray) -> np.ndarray:
        """The nodes of the next level that are nodes of the last level, each with a symbol after it."""
        node, newest = keys // self.size, keys % self.size
        symbols = []  # the node's, newest first
        for level in reversed(self.levels):
            symbols.append(level.nodes[node] % self.size)
            node = level.nodes[node] // self.size
        path = [newest, *reversed(symbols)]
        at = np.zeros(len(keys), np.int64)
        for level, symbol in zip(self.levels, path):
            at, there = found(level.nodes, at * self.size + symbol)
            assert there.all()  # a string's suffixes are at least as frequent
        return at * self.size + path[-1]


def grow(tree: Tree, nodes: np.ndarray, keys: np.ndarray, counts: np.ndarray, contexts: np.ndarray, mass: np.ndarray, kinds: np.ndarray) -> None:
    """Adds a level from the masses of its nodes (``contexts``), their numbers of next symbols and their larger counts.

    The divergence takes next symbols without a count of their own as one.  A
    retained context whose suffix was not retained falls back to the next
    shorter one.
    """
    n, depth = len(nodes), len(tree.levels)
    masses, different = np.zeros(n, np.int64), np.zeros(n, np.int64)
    masses[contexts], different[contexts] = mass, kinds
    order = np.argsort(keys)
    keys, counts = keys[order], counts[order]
    node, symbol = keys // tree.size, keys % tree.size
    suffix = tree.after(nodes[node] // tree.size, symbol, depth)
    gain = np.bincount(node, weights=counts * np.log(counts / masses[node] / suffix), minlength=n).astype(float)
    rest = masses - np.bincount(node, weights=counts, minlength=n)
    spare = np.maximum(1 - np.bincount(node, weights=suffix, minlength=n), 1e-300)
    some = rest > 0
    gain[some] += rest[some] * np.log(rest[some] / masses[some] / spare[some])
    chosen = gain > GAIN + different
    kept = chosen[node]
    shares = (counts - DISCOUNT) / masses[node]
    left = 1 - np.bincount(node[kept], weights=shares[kept], minlength=n)
    tree.levels.append(Level(nodes, chosen, left, keys[kept], shares[kept]))


@dataclass
class Corpus:
    """What scoring needs: the trees, token totals and the common words' counts by hash."""

    letters: Alphabet
    tree: Tree
    tokens: int
    distinct: int
    hashes: np.ndarray
    counts: np.ndarray


SCORED = "row long, doc_id long, held_out boolean, n_tokens long, score double, base double, known long, hash long, k long, class int"


def score_rows(batches: Iterator[pa.RecordBatch], known: Corpus) -> Iterator[pa.RecordBatch]:
    """A row for each text (k null) with all that is known of it, and a row for each other word of it (k times, in a class)."""
    letters = known.letters
    row = TaskContext.get().partitionId() << 33
    texts_known = int(letters.tokens[0])
    for b in batches:
        for s in tk.slices(b["text"], lower=True):
            ids, held = b["doc_id"].slice(s.row, s.n), b["held_out"].slice(s.row, s.n)
            starts, ends, text = s.words()
            hashes = s.hashes(starts, ends)
            stream, owner, real = sequences(s, letters.of(s, starts, ends, hashes), text, max(1, len(known.tree.levels)))
            at = np.flatnonzero(real)
            score = np.bincount(owner[at], weights=known.tree.log10p(stream, at), minlength=s.n)
            one, _, place = _ranked(hashes)
            symbol = letters.of(s, starts[one], ends[one], hashes[one])
            given = letters.given[symbol]
            count = np.zeros(len(one), np.int64)
            common = np.zeros(len(one), dtype=bool)
            if len(known.hashes):
                cell = np.minimum(np.searchsorted(known.hashes, hashes[one]), len(known.hashes) - 1)
                common = known.hashes[cell] == hashes[one]
                count[common] = known.counts[cell[common]]
            inside = np.zeros(len(one))
            both = common & (given > 0)
            inside[both] = np.log10((count[both] - DISCOUNT) / letters.tokens[symbol[both]])
            score += np.bincount(text, weights=inside[place], minlength=s.n)
            base = np.bincount(text, weights=np.log10(count + 1.0)[place], minlength=s.n) + np.log10(texts_known + 1.0)
            sure = np.bincount(text, weights=common[place], minlength=s.n).astype(np.int64) + (texts_known > 0)
            n = np.bincount(text, minlength=s.n) + 1
            empty = lambda kind: pa.nulls(s.n, kind)
            own = row + np.arange(s.n)
            spread = tk.mix64(own.astype(_U)).view(np.int64)  # a key of its own, so that these rows are dealt evenly
            yield pa.RecordBatch.from_arrays([pa.array(own), ids, held, pa.array(n), pa.array(score), pa.array(base), pa.array(sure), pa.array(spread), empty(pa.int64()), empty(pa.int32())], names=_SCORED)
            other = np.flatnonzero(~common[place])
            pair, k, _ = _ranked(tk.keyed(hashes[other], text[other]))
            pair = other[pair]
            m, which = len(pair), place[pair]
            null = lambda kind: pa.nulls(m, kind)
            yield pa.RecordBatch.from_arrays([pa.array(row + text[pair]), null(pa.int64()), null(pa.bool_()), null(pa.int64()), null(pa.float64()), null(pa.float64()), null(pa.int64()), pa.array(hashes[pair].view(np.int64)), pa.array(k), pa.array(symbol[which].astype(np.int32))], names=_SCORED)
            row += s.n


_SCORED = [x.split()[0] for x in SCORED.split(", ")]


def word_counts(texts: DataFrame) -> DataFrame:
    """(hash, word, n) over a frame with a column text, the end of a text included."""
    return texts.select("text").mapInArrow(count_words, "hash long, word string, n long").groupBy("hash", "word").agg(F.sum("n").alias("n"))


def fit_tree(texts: DataFrame, letters: Alphabet, total: int, depth: int = DEPTH) -> Tree:
    """The word tree of a frame with a column text, a pass for each level."""
    spark = texts.sparkSession
    sent = spark.sparkContext.broadcast(letters)
    root = letters.tokens + 0.5
    root[1] = 0  # no text goes on with a start
    tree = Tree(letters.size, root / root.sum(), [])
    often = least(total, MASS)
    nodes = np.flatnonzero(letters.tokens >= often)
    start = 1  # a context of nothing but starts is as frequent as texts are
    for _ in range(depth):
        nodes = np.unique(np.append(nodes, start))
        nodes = nodes[nodes > 0]  # nothing follows an end
        path = [*(level.nodes for level in tree.levels), nodes]
        counted = written(texts.select("text").mapInArrow(lambda batches, path=path: count_level(batches, sent.value, path), "key long, n long").groupBy("key").agg(F.sum("n").alias("n")), "level")
        large = counted.where(F.col("n") >= least(total, NEXT)).toArrow()  # at most total ** (1/3) / NEXT rows
        context = F.expr(f"key div {letters.size}").alias("context")
        sums = counted.groupBy(context).agg(F.sum("n").alias("mass"), F.count(F.lit(1)).alias("kinds")).toArrow()  # a row for each node
        keys, counts = large["key"].to_numpy(), large["n"].to_numpy()
        grow(tree, nodes, keys, counts, *(sums[c].to_numpy() for c in ("context", "mass", "kinds")))
        again = keys[(counts >= often) & (keys % letters.size > 0)]
        start = int(np.searchsorted(nodes, start)) * letters.size + 1
        nodes = tree.longer(again)
    sent.unpersist()
    return tree


def score(df: DataFrame, held_out: Column, id_col: str = "doc_id", text: str = "text", depth: int = DEPTH) -> DataFrame:
    """Scores every row with a model of the rows that are not held out."""
    spark = df.sparkSession
    rows = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text"), F.coalesce(held_out, F.lit(False)).alias("held_out"))
    training = rows.where(~F.col("held_out"))
    vocabulary = written(word_counts(training), "vocabulary")
    totals = vocabulary.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.count(F.lit(1)).alias("v"), F.coalesce(F.max(F.when(F.col("hash") == 0, F.col("n"))), F.lit(0)).alias("texts")).first()
    words = vocabulary.where("word <> ''")
    often = least(totals.n, MASS)
    common = words.where(F.col("n") >= min(often, COMMON * totals.n)).select("hash", "n").toArrow()
    hashes, counts = common["hash"].to_numpy().view(_U), common["n"].to_numpy()
    own = counts >= often
    other = words.where(F.col("n") < often)
    code = F.encode("word", "utf-8")
    last = F.conv(F.hex(F.substring(code, -2, 2)), 16, 10).cast("int")
    pairs = other.groupBy(last.alias("pair")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("kinds")).toArrow()  # at most 65,536 rows
    letters = alphabet(hashes[own], counts[own], pairs["pair"].to_numpy().astype(np.int64), pairs["n"].to_numpy(), pairs["kinds"].to_numpy(), totals.texts, totals.n)
    order = np.argsort(hashes)
    known = Corpus(letters, fit_tree(training, letters, totals.n, depth), totals.n, totals.v, hashes[order], counts[order])

    sent = spark.sparkContext.broadcast(known)
    marked = rows.mapInArrow(lambda batches: score_rows(batches, sent.value), SCORED)
    by_hash = vocabulary.groupBy("hash").agg(F.sum("n").alias("c"))
    classes = [(int(i), float(letters.tokens[i]), float(DISCOUNT * letters.kinds[i])) for i in np.flatnonzero(letters.given)]
    mass = spark.createDataFrame(classes, "class int, mass double, spare double")
    c = F.coalesce("c", F.lit(0))
    inside = F.when(F.col("mass") > 0, F.log10(F.when(c > 0, c - F.lit(DISCOUNT)).otherwise(F.col("spare")) / F.col("mass"))).otherwise(F.lit(0.0))
    joined = marked.join(by_hash, "hash", "left").join(F.broadcast(mass), "class", "left")
    per_token = float(np.log10(totals.n + totals.v + 1.0))
    return joined.groupBy("row").agg(
        F.max("doc_id").alias("doc_id"), F.max("held_out").alias("held_out"), F.max("n_tokens").alias("n_tokens"),
        (F.sum(F.coalesce("known", F.lit(0))) + F.sum(F.when(c > 0, F.col("k")).otherwise(F.lit(0)))).alias("n_known"), F.lit(totals.n).cast("long").alias("train_tokens"),
        (F.max("base") + F.sum(F.coalesce(F.col("k") * F.log10(c + 1.0), F.lit(0.0))) - F.max("n_tokens") * F.lit(per_token)).alias("base_score"),
        (F.max("score") + F.sum(F.coalesce(F.col("k") * inside, F.lit(0.0)))).alias("score"),
    ).drop("row")


def op6_suffix_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    held_out = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 7 == 2
    return score(table(spark, sf_dir, "documents"), held_out)
