"""Lexical retrieval packing.

Each partition of the input is read in shards of about ``SHARD`` bytes of
text, ``SHARD_ROWS`` documents at most.  A shard has an inverted index with BM25 impacts.  A document seeds a
window; its best-scoring unused neighbours in the shard fill the window one
after the other, the last one is cut where the window ends, and what is left
of it seeds the next window.  Where no neighbour is left, the next unused
document goes on as a seed.  So windows are full, whatever the lengths.  The
window that is open when a shard ends goes on with the next shard, and the
last one of a partition is cut into sequences whose lengths are powers of two,
which need no padding.

A seed asks with all its words that another document of the shard has; one
without such words asks nobody.  Its ``NEAREST`` best neighbours are taken
first, and more of them only when these do not fill the window.  Words of more
than an ``OFTEN``-th of the documents are rows of a matrix, all others have
postings.  There is no shuffle: shards follow the partitions, so a hot source or
a large group of copies changes nothing, and a lost task is redone from its own
input.

Null or empty text: its closing id alone.  Repeated rows and rows without id
are packed one by one.  Ties in score go to the earlier document.  An empty
table gives no piece.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from partialsky.llm import textkernel as tk
from partialsky.llm.support import table
from partialsky.llm.tokens import Encoder

WINDOW, SHARD, SHARD_ROWS, NEAREST, OFTEN, K1, B = 2048, 8 << 20, 16_384, 16, 8, 1.2, 0.75
CLOSE = 1  # the id that closes a document


class Bm25:
    """Inverted index of one shard, with impacts in place of term frequencies."""

    def __init__(self, texts: pa.Array):
        self.n = len(texts)
        length = np.zeros(self.n, np.int64)
        parts = [(np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, np.int32))]
        for s in tk.slices(texts, lower=True):
            starts, ends, text = s.words()
            key = s.hashes(starts, ends)
            length[s.row : s.row + s.n] = np.bincount(text, minlength=s.n)
            pair = tk.keyed(key, text)
            order = np.argsort(pair)
            pair = pair[order]
            at = np.flatnonzero(np.concatenate((np.ones(min(1, len(pair)), dtype=bool), pair[1:] != pair[:-1])))
            parts.append((key[order[at]], (text[order[at]] + s.row).astype(np.int32), np.diff(np.append(at, len(pair))).astype(np.int32)))
        key, doc, tf = (np.concatenate(x) for x in zip(*parts))
        del parts
        order = np.argsort(key)  # no score depends on the order of a word's documents
        key, self.doc, tf = key[order], doc[order], tf[order]
        del order, doc
        first = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.zeros(0, np.int64)
        self.first = np.append(first, len(key))
        df = np.diff(self.first)
        term = np.repeat(np.arange(len(df)), df)
        idf = np.log1p((self.n - df + 0.5) / (df + 0.5))
        self.impact = (idf[term] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * length[self.doc] / max(1.0, length.mean() if self.n else 1.0)))).astype(np.float32)
        shared = np.flatnonzero(df[term] > 1)  # a word of one document finds nobody
        order = shared[np.argsort(self.doc[shared].astype(np.uint16 if self.n <= 1 << 16 else np.int32), kind="stable")]  # by document, then word
        self.term_of, self.weight_of = term[order].astype(np.int32), self.impact[order]
        self.by_doc = np.concatenate(([0], np.cumsum(np.bincount(self.doc[order], minlength=self.n))))
        self.asked = np.zeros(len(df), dtype=bool)
        # words of many documents stand in rows of a matrix, the others in postings; both lose used documents now and then
        often = np.flatnonzero(df * OFTEN > max(self.n, 2 * OFTEN))
        self.row_of = np.full(len(df), -1, np.int64)
        self.row_of[often] = np.arange(len(often))
        dense = self.row_of[term] >= 0
        self.often = np.zeros((len(often), self.n), np.float32)
        self.often[self.row_of[term[dense]], self.doc[dense]] = self.impact[dense]
        rare = np.flatnonzero(~dense & (df[term] > 1))
        self._postings(term[rare], self.doc[rare], self.impact[rare], len(df))
        self.live = np.arange(self.n)

    def _postings(self, term: np.ndarray, doc: np.ndarray, impact: np.ndarray, n: int) -> None:
        """The postings that ``estimated`` reads, small so that caches hold them."""
        self.doc, self.impact = doc.astype(np.uint16 if self.n <= 1 << 16 else np.int32), impact.astype(np.float32)
        self.first = np.concatenate(([0], np.cumsum(np.bincount(term, minlength=n))))

    def compact(self, unused: np.ndarray) -> None:
        """Takes used documents out of what ``ranked`` reads."""
        keep = unused[self.live]
        place = np.cumsum(keep) - 1
        self.often, self.live = self.often[:, keep], self.live[keep]
        term = np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))
        held = np.flatnonzero(keep[self.doc])
        self._postings(term[held], place[self.doc[held]], self.impact[held], len(self.first) - 1)

    def estimated(self, d: int) -> np.ndarray:
        """Scores of the live documents for all words of one, up to rounding."""
        asked = self.term_of[self.by_doc[d] : self.by_doc[d + 1]]
        row = self.row_of[asked]
        rare = asked[row < 0]
        lo, size = self.first[rare], self.first[rare + 1] - self.first[rare]
        at = np.repeat(lo - np.concatenate(([0], np.cumsum(size)[:-1])), size) + np.arange(size.sum()) if len(rare) else lo
        return self.often[row[row >= 0]].sum(axis=0) + np.bincount(self.doc[at], weights=self.impact[at], minlength=len(self.live))

    def scores(self, d: int, docs: np.ndarray | None = None) -> np.ndarray:
        """BM25 scores of documents, of all without ``docs``, for all words of one."""
        docs = np.arange(self.n) if docs is None else docs
        asked = self.term_of[self.by_doc[d] : self.by_doc[d + 1]]
        self.asked[asked] = True
        lo, size = self.by_doc[docs], self.by_doc[docs + 1] - self.by_doc[docs]
        at = np.repeat(lo - np.concatenate(([0], np.cumsum(size)[:-1])), size) + np.arange(size.sum()) if len(docs) else lo
        out = np.bincount(np.repeat(np.arange(len(docs)), size), weights=self.weight_of[at] * self.asked[self.term_of[at]], minlength=len(docs))
        self.asked[asked] = False
        return out

    def ranked(self, d: int, unused: np.ndarray, k: int | None = None) -> list[int]:
        """Unused documents that share a word, best first; the best ``k``, or all of them."""
        if self.by_doc[d] == self.by_doc[d + 1]:
            return []
        mine = np.flatnonzero(unused[self.live])
        if 4 * len(mine) < 3 * len(self.live):
            self.compact(unused)
            mine = np.arange(len(self.live))
        own = self.estimated(d)[mine]
        least = np.partition(own, -k)[-k] if k is not None and len(own) > k else 0.0
        docs = self.live[mine[own >= least - (1e-4 * least + 1e-4)]]  # with room for rounding
        s = self.scores(d, docs)
        order = np.argsort(-s, kind="stable")
        return docs[order[s[order] > 0]][:k].tolist()


class Packer:
    """Cuts a stream of documents into windows and hands out pieces of whole windows."""

    def __init__(self, task: int):
        self.next_id, self.filled, self.open = task << 33, 0, []
        self.done: list[tuple] = []

    def add(self, doc_id, ids: np.ndarray) -> None:
        at = 0
        while at < len(ids):
            n = min(len(ids) - at, WINDOW - self.filled)
            self.open.append((doc_id, at, ids[at : at + n], len(ids)))
            self.filled += n
            at += n
            if self.filled == WINDOW:
                self._close(self.open)
                self.open, self.filled = [], 0

    def _close(self, pieces: list[tuple]) -> None:
        offset = 0
        for doc_id, start, ids, total in pieces:
            self.done.append((doc_id, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), total, self.next_id, offset))
            offset += len(ids)
        self.next_id += 1

    def finish(self) -> None:
        """The open window becomes sequences of powers of two."""
        rest, self.open = self.open, []
        for bit in range(WINDOW.bit_length() - 1, -1, -1):
            room = 1 << bit if self.filled >> bit & 1 else 0
            part = []
            while room:
                doc_id, start, ids, total = rest.pop(0)
                n = min(room, len(ids))
                part.append((doc_id, start, ids[:n], total))
                if n < len(ids):
                    rest.insert(0, (doc_id, start + n, ids[n:], total))
                room -= n
            if part:
                self._close(part)
        self.filled = 0

    def taken(self) -> list[tuple]:
        out, self.done = self.done, []
        return out


def pack_shard(packer: Packer, ids: list, texts: pa.Array, encoder: Encoder) -> None:
    """Packs the documents of one shard in the order in which they retrieve each other."""
    index = Bm25(texts)
    unused = np.ones(index.n, dtype=bool)
    following, near, seed = 0, [], None
    plain = texts.to_pylist()
    for _ in range(index.n):
        d = None
        if not near and seed is not None:  # the nearest did not fill the window
            near, seed = index.ranked(seed, unused)[::-1], None
        if near:
            d = near.pop()
        seeds = d is None  # no neighbour is left: the next document goes on, and its neighbours after it
        if seeds:
            while not unused[following]:
                following += 1
            d = following
        unused[d] = False
        window = packer.next_id
        packer.add(ids[d], np.append(encoder.ids(plain[d] or ""), np.uint32(CLOSE)))
        if packer.filled == 0:
            near, seed = [], None
        elif seeds or packer.next_id != window:  # also what is left of a cut document opens a window
            near = index.ranked(d, unused, NEAREST)[::-1]
            seed = d if len(near) == NEAREST else None


SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
_NAMES = [x.split()[0] for x in SCHEMA.split(", ")]


def pack_partition(batches: Iterator[pa.RecordBatch], vocabulary: str | None) -> Iterator[pa.RecordBatch]:
    encoder, packer = Encoder(vocabulary), Packer(TaskContext.get().partitionId())
    ids, texts, size = [], [], 0

    def out() -> pa.RecordBatch:
        columns = list(zip(*packer.taken())) or [()] * len(_NAMES)
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=_NAMES)

    def shard() -> None:
        pack_shard(packer, ids, pa.concat_arrays(texts), encoder)
        ids.clear()
        texts.clear()

    for b in batches:
        _, offsets = tk.text_bytes(b["text"])
        lo = 0
        while lo < b.num_rows:
            hi = min(b.num_rows, lo + SHARD_ROWS - len(ids), max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + SHARD - size))))
            ids += b["doc_id"].slice(lo, hi - lo).to_pylist()
            texts.append(b["text"].slice(lo, hi - lo))
            size += int(offsets[hi] - offsets[lo])
            lo = hi
            if size >= SHARD or len(ids) >= SHARD_ROWS:
                shard()
                size = 0
                yield out()
    if texts:
        shard()
    packer.finish()
    yield out()
    tk.released()


def pack(df: DataFrame, vocabulary: str | None = None, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """The pieces of all documents; vocabulary is the path of a rank file on the executors."""
    rows = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(lambda batches: pack_partition(batches, vocabulary), SCHEMA)


def op7_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
