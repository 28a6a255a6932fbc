"""Near-duplicates by SetSketch registers: bands propose, a joint likelihood sifts, full sets decide.

1. One pass makes each text's registers, its number of distinct shingles and an
   identity of its set. Equal sets form classes; each class goes on as one node.
2. Bands of registers are bucket keys. In each bucket only two members, the
   pivots, are paired with others, never all with all.
3. Pairs whose likely similarity (from both sketches jointly) is far below the
   threshold go; the others are confirmed on the full sets of both texts.
4. Confirmed links are merged into components. In buckets that still hold
   several, members outside the main component are compared with that component
   once, however many buckets they share with it, and with each other bucket by
   bucket: block by block, by sketches and then on full sets, until the block
   has nothing to merge. So no link between components is lost.

With 48 bands of 7 registers a pair at similarity 0.8 shares no bucket with a
probability of about 0.000012. One of equally large sets falls below the cut on
the likely similarity with about 0.0000013, so at most 0.000014 are missed by
either.

Defined results: null and empty texts, and texts without words, have no set and
are linked with nothing; repeated rows are equal sets (and get a row each);
different texts of one id are documents of their own that share the id; rows
without an id form no links and have no component; extra columns are ignored;
an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.llm._tables import small, written
from tilecomp.llm._text import Piece, mix, pieces
from tilecomp.llm.components import components
from tilecomp.llm.sketch import REGISTERS, identity, likely_similarity, registers, shingles

PERCENT = 80
BAND = 7
BANDS = REGISTERS // BAND
#: Standard errors of the likely similarity by which a pair may fall short before it is dropped.
SLACK = 5.0
#: Rows of a table of at most four numbers each that may be broadcast.
BROADCAST_ROWS = 500_000
#: Members of a component or bucket in a block, on average.
BLOCK = 1024
#: Shingles of sets that a block keeps at hand.
HELD_SHINGLES = 2_000_000
IDENTITY = ["id_a", "id_b", "n_shingles"]


def sketches(docs: DataFrame, k: int) -> DataFrame:
    """(doc_id, n_words, n_shingles, id_a, id_b, regs) of every document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in pieces(batch.column(1)):
                h, offs, words = shingles(p, k)
                a, b = identity(h, offs)
                regs = registers(h, offs)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(p.row, p.n), pa.array(words.astype(np.int64)), pa.array(np.diff(offs).astype(np.int64)), pa.array(a), pa.array(b), pa.array([r.tobytes() for r in regs], pa.binary())],
                    ["doc_id", "n_words", "n_shingles", "id_a", "id_b", "regs"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_words long, n_shingles long, id_a long, id_b long, regs binary")


def _keys_of(regs: np.ndarray) -> np.ndarray:
    """The bucket key of every band of each row of registers."""
    regs = regs.reshape(len(regs), BANDS, BAND).astype(np.uint64)
    key = np.broadcast_to(np.arange(1, BANDS + 1, dtype=np.uint64), regs.shape[:2]).copy()
    for c in range(BAND):
        key = mix(key ^ regs[:, :, c] * np.uint64(0x9E3779B97F4A7C15))
    return key.view(np.int64)


def _registers(column: pa.Array) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint16).reshape(len(column), REGISTERS)


def _band_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i in range(0, batch.num_rows, 2048):
            part = batch.slice(i, 2048)
            yield pa.RecordBatch.from_arrays([pa.array(_keys_of(_registers(part.column(1))).reshape(-1)), pa.array(np.repeat(part.column(0).to_numpy(), BANDS))], ["key", "node"])


def _least(percent: int) -> float:
    """The likely similarity below which a pair is dropped."""
    return percent / 100 - SLACK * np.sqrt(percent / 100 * (1 - percent / 100) / REGISTERS)


def _sets(bodies: list[bytes], k: int) -> list[np.ndarray]:
    """Shingle sets of compressed texts."""
    open_ = zstandard.ZstdDecompressor().decompress
    texts = [open_(x) for x in bodies]
    offs = np.append(0, np.cumsum([len(t) for t in texts]))
    h, o, _ = shingles(Piece(0, np.frombuffer(b"".join(texts), np.uint8), offs, np.zeros(len(texts), bool)), k)
    return np.split(h, o[1:-1])


def _linked(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both > 0 and 100 * both >= percent * (len(x) + len(y) - both)


def _partners(table: pa.Table, percent: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """For each row of side 0: the rows of side 1 in other components that are likely links, and how likely, likeliest first."""
    side, comp, n = (table[c].to_numpy() for c in ("side", "comp", "n_shingles"))
    regs = _registers(table["regs"])
    x, y = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    y = y[np.argsort(n[y], kind="stable")]
    right, sizes = regs[y], n[y]
    for i in x:
        lo, hi = np.searchsorted(100 * sizes, percent * n[i]), np.searchsorted(percent * sizes, 100 * n[i], "right")
        near = np.flatnonzero((right[lo:hi] == regs[i]).sum(1) >= 0.5 * REGISTERS) + lo
        j = y[near]
        j = j[comp[j] != comp[i]]
        if not len(j):
            continue
        got = likely_similarity(np.broadcast_to(regs[i], (len(j), REGISTERS)), regs[j], np.full(len(j), float(n[i])), n[j].astype(float))
        order = np.argsort(-got, kind="stable")
        order = order[got[order] >= _least(percent)]
        if len(order):
            yield i, j[order], got[order]


def _new_links(k: int, percent: int):
    """A block with texts: confirmed links, as many as it takes to merge what the block can merge."""

    def run(table: pa.Table) -> pa.Table:
        node, comp, body, held, size = table["node"].to_numpy(), table["comp"].to_numpy(), table["body"], {}, 0
        top: dict[int, int] = {}

        def own(i: int) -> np.ndarray:
            nonlocal size
            if i not in held:
                if size > HELD_SHINGLES:
                    held.clear()
                    size = 0
                held[i] = _sets([body[i].as_py()], k)[0]
                size += len(held[i])
            return held[i]

        def find(c: int) -> int:
            while (up := top.get(c, c)) != c:
                top[c] = c = top.get(up, up)
            return c

        out: list[tuple[int, int]] = []
        for i, j, _ in _partners(table, percent):
            for z in map(int, j):
                if find(comp[i]) != find(comp[z]) and _linked(own(int(i)), own(z), percent):
                    out.append((node[i], node[z]))
                    top[find(comp[i])] = find(comp[z])
        return pa.table({"a": pa.array([min(r) for r in out], pa.int64()), "b": pa.array([max(r) for r in out], pa.int64())})

    return run


def _likely(percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 2048):
                part = batch.slice(i, 2048)
                regs = [_registers(part.column(c)) for c in (2, 3)]
                sizes = [part.column(c).to_numpy().astype(float) for c in (4, 5)]
                fits = 100 * np.minimum(*sizes) >= percent * np.maximum(*sizes)
                keep = pa.array((likely_similarity(*regs, *sizes) >= _least(percent)) & fits)
                yield pa.RecordBatch.from_arrays([part.column(0).filter(keep), part.column(1).filter(keep)], ["a", "b"])

    return run


def _confirm(k: int, percent: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(0, batch.num_rows, 64):
                part = batch.slice(i, 64)
                sets = _sets([x for c in (2, 3) for x in part.column(c).to_pylist()], k)
                keep = pa.array([_linked(sets[j], sets[part.num_rows + j], percent) for j in range(part.num_rows)])
                yield pa.RecordBatch.from_arrays([part.column(0).filter(keep), part.column(1).filter(keep)], ["a", "b"])

    return run


def _compressed(k: int | None):
    """(doc_id, body), with the identity of the set before the body if k is given."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(level=1).compress
        for batch in batches:
            for p in pieces(batch.column(1)):
                cols = [batch.column(0).slice(p.row, p.n)]
                if k:
                    h, offs, _ = shingles(p, k)
                    cols += [pa.array(x) for x in (*identity(h, offs), np.diff(offs).astype(np.int64))]
                yield pa.RecordBatch.from_arrays([*cols, pa.array([pack(p.text(i)) for i in range(p.n)], pa.binary())], ["doc_id", *IDENTITY * bool(k), "body"])

    return run


def _ends(pairs: DataFrame, side: DataFrame, columns: dict[str, str]) -> DataFrame:
    """``pairs`` (a, b) with the named columns of ``side`` (node, ...) for both ends."""
    out = pairs
    for end in "ab":
        out = out.join(side.select(F.col("node").alias(end), *(F.col(c).alias(f"{v}_{end}") for c, v in columns.items())), end)
    return out.select(*pairs.columns, *(f"{v}_{end}" for v in columns.values() for end in "ab"))


class _Links:
    """Finds and confirms links among classes; ``labels`` (node, comp) holds what is linked so far."""

    def __init__(self, docs: DataFrame, classes: DataFrame, repeats: bool, k: int, percent: int):
        self.k, self.percent = k, percent
        keys = classes.select("node", "regs").mapInArrow(_band_keys, "key long, node long")
        shared = written(keys.groupBy("key").agg(F.min("node").alias("pivot"), F.max("node").alias("last")).where("pivot < last"), "near-keys")
        self.members = written(keys.join(shared, "key"), "near-buckets")
        inside = small(written(self.members.select("node").distinct(), "near-members"), BROADCAST_ROWS)
        self.held = written(classes.join(inside, "node", "left_semi").select("node", "rep", *IDENTITY, "regs"), "near-held")
        self.labels = self.held.select("node", F.col("node").alias("comp"))
        self.bodies = written(self._bodies(docs, repeats), "near-bodies")

    def _bodies(self, docs: DataFrame, repeats: bool) -> DataFrame:
        """(node, body) of every node in a bucket."""
        texts = docs.where("doc_id is not null").select("doc_id", "text")
        want = small(self.held.select("node", F.col("rep").alias("doc_id"), *IDENTITY * repeats), BROADCAST_ROWS)
        if not repeats:
            return texts.mapInArrow(_compressed(None), "doc_id long, body binary").join(want, "doc_id").select("node", "body")
        texts = texts.mapInArrow(_compressed(self.k), "doc_id long, id_a long, id_b long, n_shingles long, body binary")
        return texts.join(want, ["doc_id", *IDENTITY]).groupBy("node").agg(F.min("body").alias("body"))

    def sift(self, pairs: DataFrame) -> DataFrame:
        """The pairs that are likely links."""
        pairs = small(written(pairs, "near-pairs"), BROADCAST_ROWS)
        both = _ends(pairs, self.held, {"regs": "r", "n_shingles": "n"})
        return written(both.mapInArrow(_likely(self.percent), "a long, b long"), "near-likely")

    def confirm(self, pairs: DataFrame) -> None:
        """Confirms pairs on full sets and labels components anew."""
        both = _ends(small(pairs, BROADCAST_ROWS), self.bodies, {"body": "t"})
        self.link(written(both.mapInArrow(_confirm(self.k, self.percent), "a long, b long"), "near-links"))

    def link(self, links: DataFrame) -> None:
        """Merges the components that confirmed links join."""
        tops = _ends(small(links, BROADCAST_ROWS), self.labels, {"comp": "c"}).select(F.col("c_a").alias("a"), F.col("c_b").alias("b")).where("a <> b").distinct()
        tops = written(tops, "near-merges")
        if tops.take(1):
            new = components(tops).select(F.col("node").alias("comp"), "component")
            self.labels = written(self.labels.join(small(new, BROADCAST_ROWS), "comp", "left").select("node", F.coalesce("component", "comp").alias("comp")), "near-labels")

    def pivots(self) -> None:
        """Each node meets the first and the last member of a bucket that it shares most buckets with."""
        pairs = None
        for pivot in ("pivot", "last"):
            met = self.members.where(f"node <> {pivot}").groupBy("node", pivot).agg(F.count("*").alias("n"))
            ends = met.groupBy("node").agg(F.max(F.struct("n", -F.col(pivot), F.col(pivot).alias("to"))).alias("m"))
            ends = ends.select(F.least("node", "m.to").alias("a"), F.greatest("node", "m.to").alias("b"))
            pairs = ends if pairs is None else pairs.union(ends)
        self.confirm(self.sift(pairs.distinct()))

    def blocks(self, outer: DataFrame, inner: DataFrame, key: str) -> DataFrame:
        """Links between rows of ``outer`` and of ``inner`` with the same key, in blocks of bounded size; both have key, node, comp."""
        count = lambda df, name: df.groupBy(key).agg(F.ceil(F.count("*") / BLOCK).cast("int").alias(name))
        sizes = small(written(count(outer, "os").join(count(inner, "is"), key), "near-sizes"), BROADCAST_ROWS)
        own = lambda n: F.pmod(F.xxhash64("node"), F.col(n)).cast("int")
        every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
        rows = outer.join(sizes, key).select(key, own("os").alias("o"), every("is").alias("i"), F.lit(0).alias("side"), "node", "comp")
        rows = rows.unionByName(inner.join(sizes, key).select(key, every("os").alias("o"), own("is").alias("i"), F.lit(1).alias("side"), "node", "comp"))
        near = self.held.select("node", "n_shingles", "regs").join(self.bodies, "node")
        return rows.join(near, "node").groupBy(key, "o", "i").applyInArrow(_new_links(self.k, self.percent), "a long, b long")

    def across(self) -> None:
        """Finds what links lie across components in mixed buckets."""
        at = written(self.members.select("key", "node").join(small(self.labels, BROADCAST_ROWS), "node"), "near-labelled")
        tally = at.groupBy("key", "comp").agg(F.count("*").alias("n")).groupBy("key").agg(F.count("*").alias("comps"), F.max(F.struct("n", "comp")).alias("m"))
        mixed = written(tally.where("comps > 1").select("key", F.col("m.comp").alias("main"), "comps"), "near-mixed")
        outside = written(at.join(small(mixed, BROADCAST_ROWS), "key").where("comp <> main"), "near-outside")
        if not outside.take(1):
            return
        outer = outside.select("main", "node", "comp").distinct()
        mains = small(written(outside.select(F.col("main").alias("comp")).distinct(), "near-mains"), BROADCAST_ROWS)
        inner = self.labels.join(mains, "comp", "left_semi").select(F.col("comp").alias("main"), "node", "comp")
        rest = outside.where("comps > 2").select("key", "node", "comp")
        self.link(written(self.blocks(outer, inner, "main").unionByName(self.blocks(rest, rest, "key")).distinct(), "near-links"))

    def run(self) -> DataFrame:
        """(node, comp, top): the component of every node in a bucket, and the component's least id."""
        self.pivots()
        self.across()
        tops = self.labels.join(self.held.select("node", "rep"), "node").groupBy("comp").agg(F.min("rep").alias("top"))
        return written(self.labels.join(tops, "comp").select("node", "comp", "top"), "near-tops")


def _repeats(sk: DataFrame) -> bool:
    return bool(sk.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").take(1))


def _resolved(docs: DataFrame, k: int, percent: int) -> tuple[DataFrame, bool]:
    """(doc_id, id_a, id_b, n_shingles, comp, component_id) of every row, where comp tells components apart; and whether ids repeat."""
    sk = written(sketches(docs, k), "near-sketches")
    repeats = _repeats(sk)
    found = sk.where("doc_id is not null and n_shingles > 0").groupBy(*IDENTITY).agg(F.min("doc_id").alias("rep"), F.first("regs").alias("regs"))
    classes = written(found.withColumn("node", F.monotonically_increasing_id()), "near-classes")
    tops = _Links(docs, classes, repeats, k, percent).run()
    top = classes.select(*IDENTITY, "node", "rep").join(small(tops, BROADCAST_ROWS), "node", "left").select(*IDENTITY, F.coalesce("comp", "node").alias("comp"), F.coalesce("top", "rep").alias("top"))
    own = sk.select("doc_id", *IDENTITY).join(top, IDENTITY, "left")
    return own.select("doc_id", *IDENTITY, "comp", F.when(F.col("doc_id").isNotNull(), F.coalesce("top", "doc_id")).alias("component_id")), repeats


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = PERCENT) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id (the least id reachable by links) and kept."""
    rows, _ = _resolved(docs, k, percent)
    return rows.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, k: int = 5, percent: int = PERCENT) -> DataFrame:
    """One document of each component, that with its least id; equal rows of an id stay once, rows without an id all stay.

    If several texts of that id are in the component, one of them stays; texts
    of the same id in other components are judged there.
    """
    rows, repeats = _resolved(docs, k, percent)
    rows = rows.where("doc_id is not null")
    if not repeats:
        gone = small(written(rows.where("doc_id <> component_id").select("doc_id"), "near-gone"), BROADCAST_ROWS)
        return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
    rows = written(rows.distinct(), "near-rows")
    stay = rows.where("doc_id = component_id and n_shingles > 0").groupBy("comp").agg(F.min(F.struct("doc_id", *IDENTITY)).alias("m")).select("m.*")
    stay = written(stay.union(rows.where("n_shingles = 0").select("doc_id", *IDENTITY)), "near-stay")
    own = docs.where("doc_id is not null").dropDuplicates(["doc_id", "text"])
    texts = own.select("doc_id", "text", F.sha2("text", 256).alias("digest"))
    sets = texts.mapInArrow(_identified(k), "doc_id long, digest string, id_a long, id_b long, n_shingles long")
    # Of texts with equal sets one stays; texts without words all do.
    held = sets.join(stay, ["doc_id", *IDENTITY], "left_semi").groupBy("doc_id", *IDENTITY, F.when(F.col("n_shingles") == 0, F.coalesce("digest", F.lit("")))).agg(F.min(F.coalesce("digest", F.lit(""))).alias("digest"))
    held = written(held.select(F.col("doc_id").alias("h_id"), F.col("digest").alias("h_digest")), "near-texts")
    kept = own.join(held, (F.col("doc_id") == F.col("h_id")) & (F.coalesce(F.sha2("text", 256), F.lit("")) == F.col("h_digest")), "left_semi")
    return kept.select(*docs.columns).unionByName(docs.where("doc_id is null"))


def _identified(k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in pieces(batch.column(1)):
                h, offs, _ = shingles(p, k)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(p.row, p.n), batch.column(2).slice(p.row, p.n), *(pa.array(x) for x in (*identity(h, offs), np.diff(offs).astype(np.int64)))], ["doc_id", "digest", *IDENTITY])

    return run
