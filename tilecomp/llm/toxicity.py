"""Toxicity by a chain of linear classifiers.

Categories are predicted one after the other: each model sees the counts of a
few hundred associated words and word stems and the probabilities of the categories before it.
While training, those probabilities come from models that have not seen the row
(out of fold), so later models learn from what they will meet.

The label table has one toxicity label. The chain is ``insult`` (labelled toxic
and holding one of the most associated words), ``severe`` (labelled toxic and
holding three or more of them) and ``toxic`` (the label itself).

Training reads at most ``max_rows`` labelled documents (a documented bound, the
first by a hash of the id); copies among them count once. Words count as
features if they occur in enough different training documents of one class.
Scoring reads every text in full.

Defined results: null and empty texts have no words and get the models'
intercepts; with no labels, or one class only, every probability is 0 and all
documents stay; repeated label rows are toxic if any is; rows whose label is
null are unlabelled; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilecomp.llm._text import LOWER, BYTE_CODE, Piece, Words, mix, pieces, rolling, windows

MAX_ROWS, MAX_FEATURES, MIN_SUPPORT, FOLDS, RIDGE, SHINGLE = 6000, 256, 6, 5, 0.3, 4
PREFIXES = (4, 5, 6, 7, 8)
CHAIN = ("insult", "severe", "toxic")
THRESHOLD = 0.5

LETTERS = np.zeros(256, bool)
LETTERS[65:91] = LETTERS[97:123] = LETTERS[128:] = True


def letter_words(p: Piece) -> tuple[Words, np.ndarray]:
    """Runs of letters and their hashes in lower case."""
    inside = LETTERS[p.buf]
    lens = np.diff(p.offs)
    first, last = p.offs[:-1][lens > 0], p.offs[1:][lens > 0] - 1
    s, e = inside.copy(), inside.copy()
    s[1:] &= ~inside[:-1]
    e[:-1] &= ~inside[1:]
    s[first], e[last] = inside[first], inside[last]
    s, e = np.flatnonzero(s), np.flatnonzero(e) + 1
    return Words(s, e, np.searchsorted(s, p.offs)), rolling(BYTE_CODE[LOWER[p.buf]], s, e, "byte")


def terms_of(p: Piece) -> tuple[np.ndarray, np.ndarray, Words, np.ndarray]:
    """Hashes of whole words and of their first 4 to 8 bytes, with the row of each; then the words and their hashes.

    Prefixes carry what words of one stem share in languages that compose words.
    """
    w, h = letter_words(p)
    codes, row, terms, rows = BYTE_CODE[LOWER[p.buf]], w.row(), [h], [w.row()]
    for n in PREFIXES:
        long = w.end - w.start > n
        s = w.start[long]
        terms.append(mix(rolling(codes, s, s + n, "byte") + np.uint64(1)))
        rows.append(row[long])
    return np.concatenate(terms), np.concatenate(rows), w, h


@dataclass
class ToxicityChain:
    """``terms``: sorted hashes; ``weights``: by category, for the terms, earlier categories and an intercept."""

    terms: np.ndarray
    strong: np.ndarray
    weights: list[np.ndarray]

    def counts(self, p: Piece) -> np.ndarray:
        h, row, _, _ = terms_of(p)
        out = np.zeros((p.n, len(self.terms)))
        if len(self.terms) and len(h):
            sieve = np.zeros(1 << 16, bool)
            sieve[self.terms >> np.uint64(48)] = True
            maybe = sieve[h >> np.uint64(48)]
            h, row = h[maybe], row[maybe]
            at = np.minimum(np.searchsorted(self.terms, h), len(self.terms) - 1)
            hit = self.terms[at] == h
            np.add.at(out, (row[hit], at[hit]), 1)
        return out

    def predict(self, x: np.ndarray) -> np.ndarray:
        x, out = np.log1p(x), np.zeros((len(x), len(CHAIN)))
        for k, w in enumerate(self.weights):
            out[:, k] = _sigmoid(_design(x, out[:, :k]) @ w)
        return out


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def _design(x: np.ndarray, earlier: np.ndarray) -> np.ndarray:
    return np.hstack([x, earlier, np.ones((len(x), 1))])


def _fit(x: np.ndarray, y: np.ndarray, ridge: float = RIDGE, steps: int = 25) -> np.ndarray:
    """Logistic regression by Newton steps; the intercept is not shrunk."""
    w, shrink = np.zeros(x.shape[1]), np.full(x.shape[1], ridge)
    shrink[-1] = 1e-6
    for _ in range(steps):
        p = _sigmoid(x @ w)
        g = x.T @ (p - y) + shrink * w
        h = (x * (p * (1 - p))[:, None]).T @ x + np.diag(shrink) + 1e-9 * np.eye(len(w))
        d = np.linalg.solve(h, g)
        w -= d
        if np.abs(d).max() < 1e-8:
            break
    return w


def fit_chain(ids: np.ndarray, toxic: np.ndarray, bags: list[np.ndarray], tallies: list[np.ndarray], marks: list[np.ndarray]) -> ToxicityChain | None:
    """``bags``: distinct word hashes of each document; ``tallies``: how often each occurs; ``marks``: least shingle hashes. None if a class is missing."""
    order = np.argsort(ids, kind="stable")
    seen: set[int] = set()
    rows = []
    for i in order:  # copies count once: they share the least shingle under some hash
        if seen.isdisjoint(mine := marks[i].tolist()):
            rows.append(i)
        seen.update(mine)
    toxic, bags, tallies = toxic[rows].astype(float), [bags[i] for i in rows], [tallies[i] for i in rows]
    if not 0 < toxic.sum() < len(toxic):
        return None
    doc = np.repeat(np.arange(len(bags)), [len(b) for b in bags])
    flat = np.concatenate(bags) if bags else np.zeros(0, np.uint64)
    terms, at = np.unique(flat, return_inverse=True)
    pos, all_ = np.bincount(at, toxic[doc], len(terms)), np.bincount(at, minlength=len(terms))
    neg, n_pos, n_neg = all_ - pos, toxic.sum(), len(toxic) - toxic.sum()
    lift = np.log((pos + 0.5) / (n_pos + 1)) - np.log((neg + 0.5) / (n_neg + 1))
    # Words of one class must have more support than chance gives over so many words.
    p0 = n_pos / len(toxic)
    z = (pos - all_ * p0) / np.sqrt(all_ * p0 * (1 - p0) + 1e-9)
    usable = (all_ >= MIN_SUPPORT) & (z > 5)
    pick = np.flatnonzero(usable)[np.argsort(-z[usable], kind="stable")][:MAX_FEATURES]
    pick = np.sort(pick)
    chosen = terms[pick]
    strong = lift[pick] > 2
    col = np.full(len(terms), -1)
    col[pick] = np.arange(len(pick))
    x = np.zeros((len(bags), len(pick)))
    hit = col[at] >= 0
    x[doc[hit], col[at][hit]] = np.concatenate(tallies)[hit]
    hits = x[:, strong].sum(1)
    labels = [toxic * (hits > 0), toxic * (hits >= 3), toxic]
    fold = (mix(ids[rows].astype(np.uint64)) % np.uint64(FOLDS)).astype(int)
    logs, held, weights = np.log1p(x), np.zeros((len(bags), 0)), []
    for y in labels:
        d, out = _design(logs, held), np.zeros(len(y))
        weights.append(_fit(d, y))
        for f in range(FOLDS):
            if (fold == f).any():
                out[fold == f] = _sigmoid(d[fold == f] @ _fit(d[fold != f], y[fold != f])) if (fold != f).any() else y.mean()
        held = np.hstack([held, out[:, None]])
    return ToxicityChain(chosen, strong, weights)


def _bags(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for p in pieces(batch.column(2)):
            t, row, w, h = terms_of(p)
            order = np.argsort(row, kind="stable")
            got = [np.unique(x, return_counts=True) for x in np.split(t[order], np.searchsorted(row[order], np.arange(1, p.n)))]
            at = windows(w, SHINGLE)
            shingles = np.split(rolling(h, at, at + SHINGLE, "word"), np.searchsorted(at, w.offs[1:-1]))
            marks = [np.array([mix(x ^ np.uint64(k)).min() for k in range(1, 7)], np.uint64) if len(x) else x for x in shingles]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(p.row, p.n), batch.column(1).slice(p.row, p.n), *(pa.array(v, pa.binary()) for v in ([g[0].tobytes() for g in got], [g[1].astype(np.int32).tobytes() for g in got], [m.tobytes() for m in marks]))],
                ["doc_id", "toxic", "words", "times", "marks"],
            )


def train(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_ROWS) -> ToxicityChain | None:
    """Fits on at most ``max_rows`` labelled documents. The sample's ids are broadcast: their number is bounded."""
    known = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).where("doc_id is not null and toxic is not null")
    sample = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_rows)
    held = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").select("doc_id", "toxic", "text")
    got = held.mapInArrow(_bags, "doc_id long, toxic int, words binary, times binary, marks binary").toArrow()
    if got.num_rows == 0:
        return None
    first = np.unique(got["doc_id"].to_numpy(), return_index=True)[1]
    got = got.take(pa.array(first))
    return fit_chain(
        got["doc_id"].to_numpy(),
        got["toxic"].to_numpy(),
        [np.frombuffer(x, np.uint64) for x in got["words"].to_pylist()],
        [np.frombuffer(x, np.int32) for x in got["times"].to_pylist()],
        [np.frombuffer(x, np.uint64) for x in got["marks"].to_pylist()],
    )


SCHEMA = "doc_id long, p_insult double, p_severe double, p_toxic double, toxic boolean, kept boolean"


def score(docs: DataFrame, model: ToxicityChain | None, threshold: float = THRESHOLD) -> DataFrame:
    """One row per document: probabilities along the chain and the verdict."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in pieces(batch.column(1)):
                got = model.predict(model.counts(p)) if model else np.zeros((p.n, len(CHAIN)))
                bad = got[:, -1] >= threshold
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(p.row, p.n), *(pa.array(got[:, k]) for k in range(len(CHAIN))), pa.array(bad), pa.array(~bad)],
                    ["doc_id", "p_insult", "p_severe", "p_toxic", "toxic", "kept"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA)


def drop_toxic(docs: DataFrame, model: ToxicityChain | None, threshold: float = THRESHOLD) -> DataFrame:
    """The documents that the chain doesn't reject, columns and rows as given."""
    at, names = docs.columns.index("text"), docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in pieces(batch.column(at)):
                part = batch.slice(p.row, p.n)
                if model:
                    part = part.filter(pa.array(model.predict(model.counts(p))[:, -1] < threshold))
                yield pa.RecordBatch.from_arrays(part.columns, names)

    return docs.mapInArrow(run, docs.schema)
