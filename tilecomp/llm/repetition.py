"""Repetition rules: how much of a text lies inside n-grams and lines that it repeats.

Rolling hashes over word hashes give every n-gram of each length in one numpy
pass; equal hashes inside one text are confirmed word by word, and the words
under any repeated n-gram are counted once. Lines are treated the same way.

Defined results: a null or empty text has no words, so every measure is 0 and
``base_failed`` holds; repeated rows give one row each; extra columns are ignored;
an empty table gives an empty result. Very long texts are one piece each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from tilecomp.llm._text import BYTE_CODE, Piece, Words, mix, per_row, pieces, rolling, windows

#: Highest share (percent) of word characters that repeated n-grams of each length may cover.
#: A window that occurs once more than once covers all its occurrences.
NGRAM_LIMITS = {5: 32, 6: 31, 7: 30, 8: 30, 9: 29, 10: 28}
LINE_LIMIT = 20
BASE_WINDOW, BASE_PERCENT, MIN_WORDS = 8, 30, 20
SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#*$%&|<>")] = True


def repeated(w: Words, word_hash: np.ndarray, n: int, row: np.ndarray) -> np.ndarray:
    """Which words lie in a run of n words found twice or more in their text (first included)."""
    covered = np.zeros(len(w.start) + 1, np.int64)
    at = windows(w, n)
    if len(at) > 1:
        key = mix(rolling(word_hash, at, at + n, "word") ^ mix(row[at].astype(np.uint64)))
        order = np.argsort(key)
        key = key[order]
        near = np.flatnonzero(key[1:] == key[:-1])
        a, b = at[order[near]], at[order[near + 1]]
        same = row[a] == row[b]
        for k in range(n):
            same &= word_hash[a + k] == word_hash[b + k]
        hit = np.unique(np.concatenate([a[same], b[same]]))
        covered[hit] += 1
        covered[hit + n] -= 1
    return np.cumsum(covered)[:-1] > 0


def repeated_lines(piece: Piece, w: Words, chars: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """By text: lines with a word that equal an earlier line, and the characters of words in them."""
    lens = np.diff(piece.offs)
    cut = piece.buf == 10
    breaks = np.flatnonzero(cut)
    starts = np.union1d(piece.offs[:-1][lens > 0], breaks + 1)
    starts = starts[starts < len(piece.buf)]
    ends = np.minimum.reduce([np.append(starts[1:], len(piece.buf))]) if len(starts) else starts
    ends = ends - ((ends > starts) & cut[np.maximum(ends - 1, 0)]) if len(starts) else ends
    row = np.searchsorted(piece.offs, starts, "right") - 1
    first, stop = np.searchsorted(w.start, starts), np.searchsorted(w.start, ends)
    keep = stop > first
    starts, ends, row, first, stop = (x[keep] for x in (starts, ends, row, first, stop))
    again = np.zeros(len(starts), bool)
    if len(starts) > 1:
        key = mix(rolling(BYTE_CODE[piece.buf], starts, ends, "byte") ^ mix(row.astype(np.uint64)))
        order = np.argsort(key, kind="stable")
        key = key[order]
        run = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
        size = np.diff(np.append(run, len(key)))
        for lo, k in zip(run[size > 1], size[size > 1], strict=True):
            seen: set[bytes] = set()
            for i in np.sort(order[lo : lo + k]):
                line = piece.buf[starts[i] : ends[i]].tobytes()
                again[i] = line in seen
                seen.add(line)
    sums = np.append(0, np.cumsum(chars))
    in_line = sums[stop] - sums[first]
    n = piece.n
    return np.bincount(row[again], minlength=n), np.bincount(row[again], in_line[again], n).astype(np.int64)


def measure(piece: Piece, limits: dict[int, int] = NGRAM_LIMITS, line_limit: int = LINE_LIMIT) -> dict[str, np.ndarray]:
    w = piece.words()
    h = piece.hashes(w)
    points = piece.code_points()
    chars = points[w.end] - points[w.start]
    row = w.row()
    symbols = np.append(0, np.cumsum(SYMBOLS[piece.buf]))
    n_words, word_chars = w.counts, per_row(chars, w.offs)
    base = repeated(w, h, BASE_WINDOW, row)
    dup_lines, dup_line_chars = repeated_lines(piece, w, chars)
    out = {
        "n_words": n_words,
        "word_chars": word_chars,
        "n_symbols": symbols[piece.offs[1:]] - symbols[piece.offs[:-1]],
        "n_dup_lines": dup_lines,
        "n_repeat_words": per_row(base, w.offs),
    }
    failed = (n_words < MIN_WORDS) | (100 * out["n_repeat_words"] > BASE_PERCENT * n_words)
    good = ~failed & (100 * dup_line_chars <= line_limit * word_chars)
    out |= {"base_failed": failed, "kept": good, "dup_line_chars": dup_line_chars}
    for n, most in limits.items():
        inside = base if n == BASE_WINDOW else repeated(w, h, n, row)
        out[f"dup_{n}gram_chars"] = per_row(np.where(inside, chars, 0), w.offs)
        out["kept"] = out["kept"] & (100 * out[f"dup_{n}gram_chars"] <= most * word_chars)
    return out


def schema(limits: dict[int, int] = NGRAM_LIMITS) -> str:
    return (
        "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, dup_line_chars long, "
        + ", ".join(f"dup_{n}gram_chars long" for n in limits)
    )


def repetition_rules(docs: DataFrame, limits: dict[int, int] = NGRAM_LIMITS, line_limit: int = LINE_LIMIT) -> DataFrame:
    """One row per document with its measures and the verdict ``kept``. No shuffle: one pass over the scan."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in pieces(batch.column(1)):
                got = measure(p, limits, line_limit)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(p.row, p.n), *(pa.array(v if v.dtype == bool else v.astype(np.int64)) for v in got.values())],
                    ["doc_id", *got],
                )

    return docs.select("doc_id", "text").mapInArrow(run, schema(limits))
