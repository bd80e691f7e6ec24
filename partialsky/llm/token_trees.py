"""Edit-aware token counts.

A text is cut into leaves of whole pre-tokens: cuts stand after a letter or
digit and before anything else, be it a blank, a line end or a mark, where
every pre-token ends whatever surrounds it, so that the text's tokens are those
of its leaves; code and scripts without blanks have such places too.  (No cut
stands before a bar, which the end-of-text marker holds after a letter.)  A run
of letters, of digits, of blanks or of marks is one pre-token and so one leaf,
however long.  A segment tree sums
characters and tokens over the leaves.  An edit finds the leaves it touches by
the sums, joins them with a neighbour where the cut beside the edit no longer
holds, encodes that region alone, and updates the sums above it.

Trees are kept as a column of leaves (characters, tokens) beside the text, so
they can be stored and edited later.

Null text is empty and has no leaves.  Null edits are none; a null replacement
is empty; positions beyond the text count as its end, and an end before its
start as the start.  Edits of a document apply in their order, each to the text
that the one before it left.  Repeated rows are edited one by one.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.llm.support import table
from partialsky.llm.tokens import Encoder

LEAF = 1024
_CUT = regex.compile(r"(?<=[\p{L}\p{N}])[^\p{L}\p{N}|]")


def cut(text: str) -> list[str]:
    """Leaves of about LEAF characters."""
    out, at = [], 0
    while len(text) - at > LEAF and (m := _CUT.search(text, at + LEAF)):
        out.append(text[at : m.start()])
        at = m.start()
    if at < len(text):
        out.append(text[at:])
    return out


def holds(left: str, right: str) -> bool:
    """Whether a cut between two texts is one."""
    return _CUT.match(left[-1:] + right[:1], 1) is not None


class Tree:
    """Segment tree over leaves; a leaf may be empty."""

    def __init__(self, leaves: list[str], tokens: list[int], encoder: Encoder):
        self.encoder, self.encoded = encoder, 0
        self.build(leaves, tokens)

    def build(self, leaves: list[str], tokens: list[int]) -> None:
        self.texts = list(leaves)
        self.width = 1 << max(0, len(leaves) - 1).bit_length()
        pad = [0] * (self.width - len(leaves))
        self.chars = [0] * self.width + [len(x) for x in leaves] + pad
        self.tokens = [0] * self.width + list(tokens) + pad
        for i in range(self.width - 1, 0, -1):
            self.chars[i] = self.chars[2 * i] + self.chars[2 * i + 1]
            self.tokens[i] = self.tokens[2 * i] + self.tokens[2 * i + 1]

    def set(self, leaf: int, text: str, tokens: int) -> None:
        self.texts[leaf] = text
        i = self.width + leaf
        self.chars[i], self.tokens[i] = len(text), tokens
        while i > 1:
            i >>= 1
            self.chars[i] = self.chars[2 * i] + self.chars[2 * i + 1]
            self.tokens[i] = self.tokens[2 * i] + self.tokens[2 * i + 1]

    def find(self, position: int) -> tuple[int, int]:
        """The leaf that holds a position, and the position inside it; the last filled leaf for the end of the text."""
        i = 1
        while i < self.width:
            i *= 2
            if position >= self.chars[i] and (position > self.chars[i] or self.chars[i + 1]):
                position -= self.chars[i]
                i += 1
        return i - self.width, position

    def edit(self, start: int, end: int, replacement: str) -> None:
        total = self.chars[1]
        start = min(max(start, 0), total)
        end = min(max(end, start), total)
        if not self.texts:
            self.build([""], [0])
        first, inside = self.find(start)
        last, beyond = self.find(end)
        last = max(first, last)
        head, tail = self.texts[first][:inside], self.texts[last][beyond:] if self.chars[1] else ""
        text = head + replacement + tail
        while (near := self.filled(first, -1)) is not None and not holds(self.texts[near], text):
            first, text = near, self.texts[near] + text
        while (near := self.filled(last, 1)) is not None and not holds(text, self.texts[near]):
            last, text = near, text + self.texts[near]
        self.encoded += len(text)
        for leaf in range(first + 1, last + 1):
            self.set(leaf, "", 0)
        if len(text) > 4 * LEAF and len(parts := cut(text)) > 1:
            kept = [(t, self.tokens[self.width + i]) for i, t in enumerate(self.texts)]
            new = kept[:first] + [(p, self.encoder.count(p)) for p in parts] + kept[last + 1 :]
            self.build([t for t, _ in new if t], [n for t, n in new if t])
        else:
            self.set(first, text, self.encoder.count(text))

    def filled(self, leaf: int, step: int) -> int | None:
        """The next leaf with text on one side."""
        leaf += step
        while 0 <= leaf < len(self.texts):
            if self.texts[leaf]:
                return leaf
            leaf += step
        return None

    def leaves(self) -> list[dict]:
        return [{"chars": len(t), "tokens": self.tokens[self.width + i]} for i, t in enumerate(self.texts) if t]


_LEAVES = pa.list_(pa.struct([("chars", pa.int64()), ("tokens", pa.int64())]))
_EDITED = pa.struct([("n_tokens", pa.int64()), ("n_chars", pa.int64()), ("encoded_chars", pa.int64()), ("leaves", _LEAVES)])
LEAVES = "array<struct<chars: long, tokens: long>>"


def trees(text: Column, vocabulary: str | None = None) -> Column:
    """The leaves of a text with their characters and tokens."""

    def over(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        encoder = Encoder(vocabulary)
        for texts in batches:
            yield pa.array([[{"chars": len(x), "tokens": encoder.count(x)} for x in cut(t or "")] for t in texts.to_pylist()], _LEAVES)

    return F.arrow_udf(over, LEAVES)(text)


def edited_row(text: str | None, leaves: list[dict] | None, edits: list[dict] | None, encoder: Encoder) -> tuple[str, dict]:
    """The edited text and its counts, from its leaves before."""
    parts, at = [], 0
    for leaf in leaves or ():
        parts.append((text or "")[at : at + leaf["chars"]])
        at += leaf["chars"]
    tree = Tree(parts, [leaf["tokens"] for leaf in leaves or ()], encoder)
    for e in edits or ():
        tree.edit(e["start"] or 0, e["end"] or 0, e["text"] or "")
    return "".join(tree.texts), {"n_tokens": tree.tokens[1], "n_chars": tree.chars[1], "encoded_chars": tree.encoded, "leaves": tree.leaves()}


def edited(text: Column, leaves: Column, edits: Column, vocabulary: str | None = None) -> Column:
    """struct<n_tokens, n_chars, encoded_chars, leaves> after edits: array<struct<start: int, end: int, text: string>>."""

    def over(batches: Iterator[tuple[pa.Array, pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        encoder = Encoder(vocabulary)
        for columns in batches:
            yield pa.array([edited_row(*row, encoder)[1] for row in zip(*(c.to_pylist() for c in columns))], _EDITED)

    return F.arrow_udf(over, f"struct<n_tokens: long, n_chars: long, encoded_chars: long, leaves: {LEAVES}>")(text, leaves, edits)


def sample_edits(text: Column) -> Column:
    """Three edits of every text at places that follow from it: a replacement, an insertion, a deletion."""
    n = F.length(F.coalesce(text, F.lit("")))
    h = F.crc32(F.coalesce(text, F.lit("")).cast("binary"))
    at = lambda k: F.pmod(h * F.lit(k), F.greatest(n, F.lit(1)).cast("long")).cast("int")
    one = lambda start, length, new: F.struct(start.alias("start"), (start + length).alias("end"), F.lit(new).alias("text"))
    return F.array(one(at(1), 9, " as edited,"), one(at(7), 0, "\n\nA new paragraph of 10 words stands here, briefly. "), one(at(31), 40, ""))


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held = docs.withColumn("leaves", trees(F.col("text"))).withColumn("edits", sample_edits(F.col("text")))
    before = F.aggregate("leaves", F.lit(0).cast("long"), lambda s, x: s + x["tokens"])
    out = held.select("doc_id", before.alias("n_tokens"), edited(F.col("text"), F.col("leaves"), F.col("edits")).alias("e"))
    return out.select("doc_id", "n_tokens", F.col("e.n_tokens").alias("edited_tokens"), F.col("e.n_chars").alias("edited_chars"), F.col("e.encoded_chars").alias("encoded_chars"), F.size("e.leaves").alias("n_leaves"))
