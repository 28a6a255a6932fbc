"""Mixture-controlled packing by deficit round robin over source queues.

1. Each text becomes token ids once; chunks of ids are stored with their offset
   in their source's queue (within the task that made them).
2. The queues are cut into shards at exact shares: shard p of P takes from every
   source the tokens from floor(T p / P) to floor(T (p + 1) / P). The fraction
   that the floor leaves is the deficit that a source carries from the shards
   before, so that shards are independent and still follow one another.
3. In a shard, each window credits every source with its share of the window;
   the source with the largest credit is served until the window is full. What
   it got too much or too little is carried to the next window. Texts are cut
   only where a window ends.
4. A shard's last, partial window is cut into sequences whose lengths are powers
   of two, which need no padding.

Defined results: null and empty texts have the end id only; repeated rows are
packed as often as they occur; null source is a queue of its own; an empty table
gives an empty result; extra columns are ignored; very long texts travel in
chunks, so that no shard holds more than its own tokens and a chunk's rest.
"""

from __future__ import annotations

import heapq
import os
import zlib
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilecomp.llm._tables import small, written
from tilecomp.llm._text import pieces

WINDOW = 4096
SHARD_WINDOWS = 128
CHUNK = 1 << 15
END_ID = 2
VOCABULARY = "word_bpe_49k.json"
CACHE_WORDS = 400_000
PREFIX_ROWS = 1 << 17
STRIDE = 1 << 20


def vocabulary_path(name: str = VOCABULARY) -> str:
    from tilecomp import _tokenizer_assets

    return _tokenizer_assets.path(name)


class WordEncoder:
    """Token ids of texts by a tokenizer that never joins across white space.

    Ids of a word don't depend on its neighbours, so each word is encoded once
    and remembered, up to a bound. Words are encoded in bulk, joined by a special
    token whose id marks their ends again. ASCII letters are lowered first where
    the tokenizer would do so anyway.
    """

    def __init__(self, path: str, end_id: int = END_ID, bound: int = CACHE_WORDS):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tool, self.bound, self.end_id = Tokenizer.from_file(path), bound, end_id
        special = self.tool.get_added_tokens_decoder()
        self.mark_id, self.mark = min((k, t.content) for k, t in special.items())
        self.specials = [t.content.encode() for t in special.values()]
        normal = self.tool.normalizer
        self.lowers = normal is not None and normal.normalize_str("AZ") == "az"
        self.dtype = np.uint16 if self.tool.get_vocab_size() <= 1 << 16 else np.uint32
        self.tails = {c: self._plain(chr(c)) for c in b".,"}
        # A word and its full stop or comma are composed only if the vocabulary splits there.
        parts = self.tool.pre_tokenizer.pre_tokenize_str if self.tool.pre_tokenizer else lambda x: [(x, None)]
        self.single_tails = all(len(t) == 1 and [x for x, _ in parts(f"ab{chr(c)}")][-1] == chr(c) for c, t in self.tails.items())
        self.flat, self.used = np.array([self.end_id] * 1024, self.dtype), 1
        self.start, self.length = np.zeros(1024, np.int64), np.ones(1024, np.int64)
        self._index([])

    def _plain(self, text: str) -> list[int]:
        return self.tool.encode(text, add_special_tokens=False).ids

    def _index(self, known: list[tuple[bytes, int]]) -> None:
        """The words by number, from 1; asking for a new one notes that it must be learnt."""
        self.pending: list[bytes] = []
        self.pending_at: list[int] = []
        self.composed: list[tuple[int, int, int]] = []
        words, at, composed, tails = self.pending, self.pending_at, self.composed, self.tails if self.single_tails else {}

        class Index(dict):
            def __missing__(self, word: bytes) -> int:
                self[word] = k = len(self) + 1
                if word[-1] in tails and word[-2:-1].islower():
                    composed.append((k, self[word[:-1]], word[-1]))
                else:
                    words.append(word)
                    at.append(k)
                return k

        self.index = Index(known)

    def _forget(self) -> None:
        """Keeps the half of the words that was met first, which holds the frequent ones."""
        n = self.bound // 2
        self._index(list(islice(self.index.items(), n)))
        keep = np.arange(n + 1)
        self.flat, stop = self._gather(keep)
        self.used = len(self.flat)
        self.length[: n + 1] = np.diff(np.append(0, stop))
        self.start[: n + 1] = stop - self.length[: n + 1]

    def _gather(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        lens = self.length[at]
        stop = np.cumsum(lens)
        return self.flat[np.repeat(self.start[at] - (stop - lens), lens) + np.arange(stop[-1] if len(stop) else 0)], stop

    def _append(self, ids: np.ndarray) -> int:
        """Adds ids to the store; where they begin."""
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, self.flat])
        self.flat[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        return self.used - len(ids)

    def _learn(self) -> None:
        while len(self.index) + 1 > len(self.start):
            self.start, self.length = np.concatenate([self.start, self.start]), np.concatenate([self.length, self.length])
        for i in range(0, len(self.pending), 2000):
            words, at = self.pending[i : i + 2000], np.array(self.pending_at[i : i + 2000])
            joined = self.mark.join([w.decode() for w in words])
            ids = np.array(self.tool.encode_batch_fast([joined], add_special_tokens=False)[0].ids, np.int64)
            ends = np.flatnonzero(ids == self.mark_id)
            if len(ends) != len(words) - 1:  # a word holds the mark itself
                for k, w in zip(at, words, strict=True):
                    own = np.array(self._plain(w.decode()), np.int64)
                    self.start[k], self.length[k] = self._append(own), len(own)
                continue
            first = np.append(0, ends + 1)
            self.start[at], self.length[at] = self._append(ids) + first, np.append(ends, len(ids)) - first
        if self.composed:
            at, stem, tail = np.array(self.composed).T
            ids, stop = self._gather(stem)
            last = np.zeros(256, np.int64)
            for c, t in self.tails.items():
                last[c] = t[0]
            ids = np.insert(ids, stop, last[tail])
            lens = self.length[stem] + 1
            self.start[at], self.length[at] = self._append(ids) + np.cumsum(lens) - lens, lens
        self.pending.clear()
        self.pending_at.clear()
        self.composed.clear()

    def encode(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """All ids, each text's followed by the end id; and where each text's ids begin."""
        if len(self.index) > self.bound:
            self._forget()
        parts = []
        for t in texts:
            if self.lowers:
                low = t.lower()
                t = low if b"<|" not in low or not any(x in low for x in self.specials) else t
            words = t.split()
            parts += [np.fromiter(map(self.index.__getitem__, words), np.int64, len(words)), np.zeros(1, np.int64)]
        self._learn()
        ids, stop = self._gather(np.concatenate(parts) if parts else np.zeros(0, np.int64))
        last = np.cumsum([len(p) for p in parts])[1::2] - 1
        return ids, np.append(0, stop[last]).astype(np.int64)


_ENCODERS: dict[tuple[str, int], WordEncoder] = {}


def encoder(path: str, end_id: int) -> WordEncoder:
    """One for each Python worker: its memory serves all the worker's tasks."""
    if (path, end_id) not in _ENCODERS:
        _ENCODERS[path, end_id] = WordEncoder(path, end_id)
    return _ENCODERS[path, end_id]


TOKENS = "doc_id long, source string, task int, at long, start long, n int, doc_tokens long, ids binary"


def token_chunks(docs: DataFrame, vocabulary: str | None = None, end_id: int = END_ID) -> DataFrame:
    """Chunks of ids, compressed, with ``at``: tokens of the same source and task before them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, task, before = encoder(vocabulary or vocabulary_path(), end_id), TaskContext.get().partitionId(), {}
        pack = zstandard.ZstdCompressor(level=1).compress
        for batch in batches:
            for p in pieces(batch.column(2)):
                ids, starts = enc.encode([p.text(i) for i in range(p.n)])
                rows = []
                for doc, source, a, b in zip(batch.column(0).slice(p.row, p.n).to_pylist(), batch.column(1).slice(p.row, p.n).to_pylist(), starts[:-1].tolist(), starts[1:].tolist(), strict=True):
                    for s in range(a, b, CHUNK):
                        n, at = min(CHUNK, b - s), before.get(source, 0)
                        rows.append((doc, source, task, at, s - a, n, b - a, pack(ids[s : s + n].tobytes())))
                        before[source] = at + n
                cols = list(zip(*rows, strict=True))
                kinds = [pa.int64(), pa.string(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["doc_id", "source", "task", "at", "start", "n", "doc_tokens", "ids"])

    return docs.select("doc_id", F.col("source").cast("string").alias("source"), "text").mapInArrow(run, TOKENS)


def fill(queues: dict, shares: dict, credit: dict, window: int = WINDOW) -> Iterator[tuple[int, int, object, int, int]]:
    """Windows by deficit round robin.

    ``queues``: by source, items of (tag, length). Yields (sequence, offset, tag,
    start in the item, length). The last window ends in powers of two.
    """
    order = {s: i for i, s in enumerate(sorted(queues, key=lambda s: (s is None, s or "")))}
    left = {s: sum(n for _, n in q) for s, q in queues.items()}
    total, heads, sequence = sum(left.values()), {s: [0, 0] for s in queues}, 0
    while total:
        room = window if total >= window else 1 << (total.bit_length() - 1)
        size, offset = room, 0
        for s in queues:
            credit[s] += shares[s] * size
        heap = [(-credit[s], order[s], s) for s in queues if left[s]]
        heapq.heapify(heap)
        while room:
            _, rank, s = heapq.heappop(heap)
            i, done = heads[s]
            tag, n = queues[s][i]
            take = min(n - done, room)
            yield sequence, offset, tag, done, take
            heads[s] = [i + 1, 0] if done + take == n else [i, done + take]
            credit[s] -= take
            left[s] -= take
            room -= take
            offset += take
            if left[s]:
                heapq.heappush(heap, (-credit[s], rank, s))
        total -= size
        sequence += 1


PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, source string"


def _pack(table: pa.Table, window: int, wide: bool, weights: dict | None = None) -> pa.Table:
    rows = table.to_pylist()
    rows.sort(key=lambda r: r["place"])
    shard, dtype = rows[0]["shard"], np.uint32 if wide else np.uint16
    open_ = zstandard.ZstdDecompressor().decompress
    queues: dict = {}
    for r in rows:
        queues.setdefault(r["source"], []).append((r, r["stop"] - r["lo"]))
    sums = {s: sum(n for _, n in q) for s, q in queues.items()}
    credit = {r["source"]: r["carried"] for r in rows}
    out = []
    shares = sums if weights is None else {s: weights.get(s, 0.0) for s in sums}
    total = sum(shares.values()) or 1
    for sequence, offset, r, begin, n in fill(queues, {s: x / total for s, x in shares.items()}, credit, window):
        if begin == 0:
            r["data"] = np.frombuffer(open_(r.pop("ids")), dtype).astype("<u4")
        a = r["lo"] + begin
        out.append((r["doc_id"], r["start"] + a, n, zlib.crc32(r["data"][a : a + n].tobytes()), r["doc_tokens"], shard * STRIDE + sequence, offset, r["source"]))
        if a + n == r["stop"]:
            del r["data"]
    names = [x.split()[0] for x in PIECES.split(", ")]
    return pa.table({k: pa.array(c, pa.string() if k == "source" else pa.int64()) for k, c in zip(names, zip(*out, strict=True), strict=True)})


def pack(docs: DataFrame, vocabulary: str | None = None, end_id: int = END_ID, window: int = WINDOW, shard_windows: int = SHARD_WINDOWS, weights: dict | None = None) -> DataFrame:
    """One row per piece: where it comes from, what it holds, and its place in a sequence.

    Windows hold the sources in the proportions of ``weights`` (by source; others
    weigh nothing) until a source has run dry, then in those of the others. Without
    weights they hold them in the corpus's own, so that all last to the end.
    """
    spark = docs.sparkSession
    tokens = written(token_chunks(docs, vocabulary, end_id), "packing-tokens")
    parts = tokens.groupBy("source", "task").agg(F.sum("n").alias("part"))
    by_source = Window.partitionBy("source")
    queue = by_source.orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    prefix = written(parts.select("source", "task", F.coalesce(F.sum("part").over(queue), F.lit(0)).alias("before"), F.sum("part").over(by_source).alias("all")), "packing-queues")
    total = prefix.groupBy("source").agg(F.first("all").alias("all")).agg(F.sum("all")).first()[0]
    if not total:
        return spark.createDataFrame([], PIECES)
    shards = max(1, round(total / (window * shard_windows)))
    known = small(prefix.select(F.col("source").alias("q_source"), F.col("task").alias("q_task"), "before", "all"), PREFIX_ROWS)
    placed = tokens.join(known, F.col("source").eqNullSafe(F.col("q_source")) & (F.col("task") == F.col("q_task"))).withColumn("place", F.col("before") + F.col("at"))
    # Products of offsets and shards pass 64 bits; integer division keeps the cuts exact.
    cut = "cast((cast(`all` as decimal(20,0)) * cast({} as decimal(12,0))) div cast({} as decimal(12,0)) as long)"
    within = "cast((cast({0} + 1 as decimal(20,0)) * cast({1} as decimal(12,0)) + cast(`all` - 1 as decimal(20,0))) div cast(`all` as decimal(20,0)) as long) - 1"
    spread = (
        placed.withColumn("shard", F.expr(f"explode(sequence({within.format('place', shards)}, {within.format('(place + n - 1)', shards)}))"))
        .withColumn("lo", F.expr(f"greatest(0L, {cut.format('shard', shards)} - place)"))
        .withColumn("stop", F.expr(f"least(cast(n as long), {cut.format('(shard + 1)', shards)} - place)"))
        .where("stop > lo")
        .withColumn("carried", (F.col("all").cast("double") * F.col("shard") / shards) % 1.0)
        .select("shard", "doc_id", "source", "place", "start", "lo", "stop", "doc_tokens", "carried", "ids")
    )
    wide = encoder(vocabulary or vocabulary_path(), end_id).dtype is np.uint32

    def run(table: pa.Table) -> pa.Table:
        return _pack(table, window, wide, weights)

    return spread.groupBy("shard").applyInArrow(run, PIECES)


def packed_pieces(docs: DataFrame) -> DataFrame:
    return pack(docs)
