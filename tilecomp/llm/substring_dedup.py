"""Substring dedup with difference-cover anchors.

A difference cover D modulo a period v holds, for every shift, two residues that
far apart. If two texts share a run of ``window`` words, some offset below v is
at cover positions in both, so the run of window - v + 1 words from there, the
anchor, is hashed in both. Hence:

1. anchors at cover positions (6 of 31 positions) are grouped by hash; those of
   one document only go;
2. around each shared anchor, every window of full length that contains it is
   hashed (96 bits): the match extends exactly if those are shared as well;
3. a window also starting in a document with a smaller id covers words to remove.

Documents travel in blocks of about a megabyte of text, written once. A block
sends each hash once, with its least document, and is sent back the hashes that
matter to it; what lies within a block is settled there. So a passage that a
third of all documents share is one row a block, and pairs are never made. Whole
texts that repeat a smaller document are settled by their identity alone.

Defined results: null and empty texts have no words; rows without an id neither
lose words nor cause it; repeated rows are one document and get a row each;
texts that share an id are told apart, and none of them causes a loss in
another; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilecomp.llm._tables import written
from tilecomp.llm._text import Piece, Words, mix, pieces, rolling

WINDOW, PERIOD = 50, 31
#: Entries of a table that may be broadcast.
BROADCAST_ENTRIES = 1_000_000
BLOCK = "block long, docs array<long>, ends array<long>, seqs array<long>, twins array<long>, counts array<long>, body binary"


@cache
def difference_cover(period: int) -> tuple[int, ...]:
    """A small set of residues with every difference modulo ``period`` (depth-first over growing sizes)."""

    def search(have: tuple[int, ...], seen: frozenset[int], size: int) -> tuple[int, ...] | None:
        if len(seen) == period:
            return have
        left = size - len(have)
        if left == 0 or len(seen) + left * (2 * len(have) + left - 1) < period:
            return None
        for x in range(have[-1] + 1, period):
            if found := search((*have, x), seen | {(x - y) % period for y in have} | {(y - x) % period for y in have}, size):
                return found
        return None

    if period <= 64:
        size = 1
        while True:
            if found := search((0,), frozenset({0}), size):
                return found
            size += 1
    root = int(np.ceil(np.sqrt(period)))
    return tuple(sorted({*range(root), *range(0, period, root)}))


def _sequences(w: Words, h: np.ndarray) -> np.ndarray:
    """A hash of each text's whole word sequence."""
    return mix(rolling(h, w.offs[:-1], w.offs[1:], "word") ^ np.uint64(0x5BD1E995)).view(np.int64)


def blocks(docs: DataFrame) -> DataFrame:
    """Rows of consecutive documents: ids, where texts end, two hashes of each word sequence, words, and the compressed texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shrink, serial = zstandard.ZstdCompressor(level=1).compress, TaskContext.get().partitionId() << 32
        for batch in batches:
            for p in pieces(batch.column(1)):
                w = p.words()
                h = p.hashes(w)
                held = [batch.column(0).slice(p.row, p.n), *(pa.array(x.astype(np.int64)) for x in (p.offs[1:], _sequences(w, h), _sequences(w, mix(h)), w.counts))]
                yield pa.RecordBatch.from_arrays([pa.array([serial]), *(pa.ListArray.from_arrays([0, p.n], x) for x in held), pa.array([shrink(p.buf.tobytes())], pa.binary())], ["block", "docs", "ends", "seqs", "twins", "counts", "body"])
                serial += 1

    return docs.select("doc_id", "text").mapInArrow(run, BLOCK)


def repeated(held: DataFrame, window: int) -> DataFrame:
    """(block, gone): the texts of a block that equal a text of a smaller document."""
    rows = held.select("block", F.posexplode(F.arrays_zip("docs", "seqs", "twins", "counts")).alias("i", "x")).select("block", "i", "x.*").where(f"docs is not null and counts >= {int(window)}")
    keys = ["seqs", "twins", "counts"]
    least = rows.groupBy(*keys).agg(F.min("docs").alias("least"), F.max("docs").alias("most")).where("least < most").drop("most")
    return written(rows.join(least, keys).where("docs > least").groupBy("block").agg(F.collect_list("i").alias("gone")), "sub-repeated")


class _Block:
    """A row of ``blocks`` with its words; ``alive`` are the texts that may hold shared windows."""

    def __init__(self, batch: pa.RecordBatch, r: int, window: int):
        col = lambda c: batch.column(batch.schema.get_field_index(c))[r]
        self.id, docs = col("block").as_py(), col("docs").values
        buf = np.frombuffer(zstandard.ZstdDecompressor().decompress(col("body").as_py()), np.uint8)
        self.ids, self.docs = docs, docs.fill_null(0).to_numpy()
        self.piece = Piece(0, buf, np.append(0, col("ends").values.to_numpy()), np.zeros(len(docs), bool))
        self.words = self.piece.words()
        self.hashes = self.piece.hashes(self.words)
        self.row = self.words.row()
        self.gone = np.zeros(len(docs), bool)
        if (gone := col("gone").values) is not None:
            self.gone[gone.to_numpy()] = True
        self.alive = ~self.gone & (self.words.counts >= window) & np.asarray(docs.is_valid())

    def anchors(self, window: int, period: int) -> tuple[np.ndarray, np.ndarray]:
        """Word indexes and hashes of the anchors at cover positions."""
        size, cover = window - period + 1, np.zeros(period, bool)
        cover[list(difference_cover(period))] = True
        pos = np.arange(len(self.row)) - self.words.offs[self.row]
        at = np.flatnonzero(cover[pos % period] & (pos + size <= self.words.counts[self.row]) & self.alive[self.row])
        return at, rolling(self.hashes, at, at + size, "word").view(np.int64)

    def windows(self, near: np.ndarray, window: int, period: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """The windows that hold an anchor of ``near``, ordered by hash and document: start, hash, second hash, document."""
        at, h = self.anchors(window, period)
        at = at[np.isin(h, near)]
        seen = np.zeros(len(self.row) + period + 1, np.int64)
        seen[at + 1] = 1
        seen = np.cumsum(seen)
        s = np.arange(len(self.row))
        s = s[(s + window <= self.words.offs[self.row + 1]) & (seen[s + period] > seen[s])]
        h1 = rolling(self.hashes, s, s + window, "word").view(np.int64)
        h2 = (rolling(mix(self.hashes), s, s + window, "word") >> np.uint64(32)).astype(np.uint32).view(np.int32)
        doc = self.docs[self.row[s]]
        order = np.lexsort((doc, h2, h1))
        return s[order], h1[order], h2[order], doc[order]


def _leaders(h1: np.ndarray, h2: np.ndarray) -> np.ndarray:
    """Where a run of equal hashes begins."""
    return np.append(True, (h1[1:] != h1[:-1]) | (h2[1:] != h2[:-1]))[: len(h1)]


def _longs(batch: pa.RecordBatch, column: str, r: int) -> np.ndarray:
    values = batch.column(batch.schema.get_field_index(column))[r].values
    return np.zeros(0, np.int64) if values is None else values.to_numpy()


def _anchors(window: int, period: int):
    """(hash, block, many): each hash of a block once, and whether several of its texts have it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                b = _Block(batch, r, window)
                at, h = b.anchors(window, period)
                order = np.argsort(h, kind="stable")
                h, row = h[order], b.row[at][order]
                first = np.flatnonzero(_leaders(h, h))
                many = np.maximum.reduceat(row, first) > np.minimum.reduceat(row, first) if len(h) else np.zeros(0, bool)
                yield pa.RecordBatch.from_arrays([pa.array(h[first]), pa.array(np.full(len(first), b.id)), pa.array(many)], ["hash", "block", "many"])

    return run


def _windows(window: int, period: int):
    """(hash, twin, doc, block): each window near a shared anchor once a block, with its least document there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                b = _Block(batch, r, window)
                _, h1, h2, doc = b.windows(_longs(batch, "near", r), window, period)
                first = np.flatnonzero(_leaders(h1, h2))
                yield pa.RecordBatch.from_arrays([pa.array(h1[first]), pa.array(h2[first]), pa.array(doc[first]), pa.array(np.full(len(first), b.id))], ["hash", "twin", "doc", "block"])

    return run


def _kept(window: int, period: int, with_text: bool):
    names = ["doc_id", "n_words", "n_removed", "kept_sha256"] + ["text"] * with_text

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in range(batch.num_rows):
                b = _Block(batch, r, window)
                w, n = b.words, b.piece.n
                at, h1, h2, doc = b.windows(_longs(batch, "near", r), window, period)
                first = _leaders(h1, h2)
                least = doc[np.maximum.accumulate(np.where(first, np.arange(len(doc)), 0))] if len(doc) else doc
                at = at[(doc > least) | np.isin(h1, _longs(batch, "hits", r))]
                cover = np.zeros(len(b.row) + window + 1, np.int64)
                cover[at] += 1
                cover[at + window] -= 1
                lost = (np.cumsum(cover)[: len(b.row)] > 0) | b.gone[b.row]
                removed = np.diff(np.append(0, np.cumsum(lost))[w.offs])
                texts = []
                for i in range(n):
                    words = b.piece.text(i).split()
                    if removed[i]:
                        words = [x for x, g in zip(words, lost[w.offs[i] : w.offs[i + 1]].tolist(), strict=True) if not g]
                    texts.append(b" ".join(words))
                cols = [b.ids, pa.array(w.counts.astype(np.int64)), pa.array(removed.astype(np.int64)), pa.array([hashlib.sha256(t).hexdigest() for t in texts])]
                yield pa.RecordBatch.from_arrays(cols + [pa.array(texts, pa.binary()).cast(pa.string())] * with_text, names)

    return run


def substring_dedup(docs: DataFrame, window: int = WINDOW, period: int = PERIOD, with_text: bool = False) -> DataFrame:
    """One row per document: doc_id, n_words, n_removed and a digest of the kept words; with_text adds them."""
    if not 0 < period < window:
        raise ValueError("the period must be below the window")
    held = written(blocks(docs), "sub-blocks")
    gone = repeated(held, window)
    few = (gone.agg(F.sum(F.size("gone"))).first()[0] or 0) <= BROADCAST_ENTRIES
    held = held.join(F.broadcast(gone) if few else gone.hint("merge"), "block", "left")

    anchors = held.mapInArrow(_anchors(window, period), "hash long, block long, many boolean")
    by = Window.partitionBy("hash")
    shared = anchors.select("hash", "block", "many", F.min("block").over(by).alias("lo"), F.max("block").over(by).alias("hi")).where("many or lo < hi")
    near = written(shared.groupBy("block").agg(F.collect_list("hash").alias("near")), "sub-near")

    found = held.join(near.hint("merge"), "block").mapInArrow(_windows(window, period), "hash long, twin int, doc long, block long")
    least = F.min("doc").over(Window.partitionBy("hash", "twin"))
    hits = found.select("hash", "block", "doc", least.alias("least")).where("doc > least").groupBy("block").agg(F.collect_list("hash").alias("hits"))
    hits = written(near.join(hits, "block", "left"), "sub-hits")

    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", text string" * with_text
    return held.join(hits.hint("merge"), "block", "left").mapInArrow(_kept(window, period, with_text), schema)
