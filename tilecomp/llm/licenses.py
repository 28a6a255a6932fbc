"""License scans: sparse TF-IDF cosine of headers and licence files to templates, then inheritance by path.

Templates are one-sentence notices, and the full notices and licence texts of
``licence_texts``. Document frequencies of their terms are counted over all
documents. Segments of a text that holds a cue are runs of adjacent lines, at
most ``RUN_WORDS`` long, around cues, the lines from the first cue to the last,
and the whole text, the latter two of any length; comment markers and lines
without words don't count. The likeliest full licence text above the threshold,
or else the likeliest notice, is the document's own licence. Directories take the licence of a licence file in them, or else of
their first document with its own; documents without one inherit from the
nearest directory above them that has one, by equality joins on ancestor paths.

Defined results: null and empty texts have no own licence; a null path inherits
nothing; ties between templates go to the first by name, between segments to the
whole text and then to the first in the text; repeated rows get a row each; extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from importlib import resources

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tilecomp.llm._tables import written
from tilecomp.llm._text import BYTE_CODE, LOWER, Piece, Words, per_row, pieces, rolling

#: Notices of common licences.
TEMPLATES = {
    "Apache-2.0": ["Licensed under the Apache License, Version 2.0.", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License."],
    "BSD-3-Clause": ["Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met.", "Use of this source code is governed by a BSD-style license."],
    "CC-BY-4.0": ["Licensed under CC BY 4.0.", "This work is licensed under a Creative Commons Attribution 4.0 International License."],
    "CC-BY-NC-4.0": ["Licensed under CC BY-NC 4.0.", "This work is licensed under a Creative Commons Attribution-NonCommercial 4.0 International License."],
    "CC-BY-SA-4.0": ["Licensed under CC BY-SA 4.0.", "This work is licensed under a Creative Commons Attribution-ShareAlike 4.0 International License."],
    "GPL-2.0": ["This work is licensed under the GNU General Public License, version 2.", "This program is free software; you can redistribute it and/or modify it under the terms of the GNU General Public License version 2."],
    "GPL-3.0": ["This work is licensed under the GNU General Public License, version 3.", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3."],
    "MIT": ["Released under the MIT License.", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files."],
    "MPL-2.0": ["This Source Code Form is subject to the terms of the Mozilla Public License, version 2.0."],
}
CUES = ("license", "licensed", "licence", "licenced", "permission", "redistribution", "copyright")
#: Words that mark a comment where they begin a line; other markers hold no token.
MARKERS = ("c", "dnl", "rem")
THRESHOLD = 0.7
#: A run holds the longest notices and the licences that are put into headers (the longest has 230 tokens) with some words more.
RUN_WORDS = 320
#: Texts are read in parts of about this size, which bounds a worker's memory.
PART_BYTES = 1 << 18
FILE_NAME = r"(?i)(^|/)(licen[cs]e|copying|notice|unlicense)(\.[a-z]+)?$"

TOKEN = np.zeros(256, bool)
TOKEN[48:58] = TOKEN[65:91] = TOKEN[97:123] = TOKEN[128:] = True


def _tokens(p: Piece) -> tuple[Words, np.ndarray]:
    """Runs of letters and digits, hashed in lower case."""
    inside = TOKEN[p.buf]
    lens = np.diff(p.offs)
    first, last = p.offs[:-1][lens > 0], p.offs[1:][lens > 0] - 1
    s, e = inside.copy(), inside.copy()
    s[1:] &= ~inside[:-1]
    e[:-1] &= ~inside[1:]
    s[first], e[last] = inside[first], inside[last]
    s, e = np.flatnonzero(s), np.flatnonzero(e) + 1
    return Words(s, e, np.searchsorted(s, p.offs)), rolling(BYTE_CODE[LOWER[p.buf]], s, e, "byte")


def _hashes(texts: list[str]) -> list[np.ndarray]:
    data = [t.encode() for t in texts]
    offs = np.append(0, np.cumsum([len(d) for d in data]))
    w, h = _tokens(Piece(0, np.frombuffer(b"".join(data), np.uint8), offs, np.zeros(len(data), bool)))
    return np.split(h, w.offs[1:-1])


def held_texts() -> list[tuple[str, str, bool]]:
    """(licence, text, whether it is a full licence) of each file in ``licence_texts``."""
    files = [f for f in resources.files("tilecomp.llm").joinpath("licence_texts").iterdir() if f.name.endswith(".txt")]
    return [(re.sub(r"(\.holder)?\.(full|notice)\.txt$", "", f.name), f.read_text("utf-8"), f.name.endswith(".full.txt")) for f in sorted(files, key=lambda f: f.name)]


class Templates:
    """Term-frequency vectors of notices and licence texts over their own vocabulary."""

    def __init__(self, notices: dict[str, list[str]] | None = None):
        texts = [(n, t, False) for n, held in (TEMPLATES if notices is None else notices).items() for t in held]
        texts = sorted(texts + (held_texts() if notices is None else []), key=lambda x: x[0])
        self.names = [n for n, _, _ in texts]
        self.full = np.array([f for _, _, f in texts])
        rows, cues = _hashes([t for _, t, _ in texts]), np.concatenate(_hashes(list(CUES)))
        self.terms = np.unique(np.concatenate([*rows, cues]))
        self.tf = np.stack([np.bincount(np.searchsorted(self.terms, r), minlength=len(self.terms)) for r in rows]).astype(float)
        self.cue = np.isin(self.terms, cues)
        self.markers = np.concatenate(_hashes(list(MARKERS)))

    def index(self, h: np.ndarray) -> np.ndarray:
        """The term of each hash, or -1."""
        at = np.minimum(np.searchsorted(self.terms, h), len(self.terms) - 1)
        return np.where(self.terms[at] == h, at, -1)


def document_frequencies(docs: DataFrame, t: Templates) -> tuple[int, np.ndarray]:
    """How many documents there are and how many hold each term. Counted over all of them; as many rows come back as templates have terms."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, seen = 0, np.zeros(len(t.terms), np.int64)
        for batch in batches:
            for p in pieces(batch.column(0), PART_BYTES):
                w, h = _tokens(p)
                at = t.index(h)
                hit = at >= 0
                pairs = np.unique(w.row()[hit] * len(t.terms) + at[hit])
                seen += np.bincount(pairs % len(t.terms), minlength=len(t.terms))
                n += p.n
        held = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(np.append(-1, held), pa.int32()), pa.array(np.append(n, seen[held]))], ["term", "n"])

    got = {r["term"]: r["n"] for r in docs.select("text").mapInArrow(run, "term int, n long").groupBy("term").agg(F.sum("n").alias("n")).collect()}
    return got.get(-1, 0), np.array([got.get(k, 0) for k in range(len(t.terms))], float)


def _cosines(h: np.ndarray, at: np.ndarray, ends: np.ndarray, unit: np.ndarray, idf: np.ndarray, rare: float) -> np.ndarray:
    """Cosine to each template of the tokens before each of ``ends``, which ascend."""
    _, first, local = np.unique(h, return_index=True, return_inverse=True)
    term = at[first]
    weight = np.where(term >= 0, idf[term], rare)
    counts = np.zeros((len(ends), len(term)))
    np.add.at(counts, (np.searchsorted(ends, np.arange(len(h)), "right"), local), 1)
    x = counts.cumsum(0) * weight
    norm = np.sqrt((x**2).sum(1, keepdims=True))
    return x[:, term >= 0] @ unit[:, term[term >= 0]].T / norm


def best_segment(p: Piece, t: Templates, idf: np.ndarray, rare: float, threshold: float) -> list[tuple[str | None, float, bool]]:
    """By text: (licence, cosine, whether the whole text reaches the threshold for it too)."""
    unit = t.tf * idf
    unit /= np.linalg.norm(unit, axis=1, keepdims=True)
    w, h = _tokens(p)
    at = t.index(h)
    out: list[tuple[str | None, float, bool]] = [(None, 0.0, False)] * p.n
    cue = np.where(at >= 0, t.cue[at], False)
    breaks = np.flatnonzero(p.buf == 10)
    for i in np.unique(w.row()[cue]).tolist():
        lo, hi = int(w.offs[i]), int(w.offs[i + 1])
        line = np.searchsorted(breaks, w.start[lo:hi])
        begins = np.append(True, line[1:] != line[:-1])
        use = ~(begins & np.isin(h[lo:hi], t.markers))
        line, hs, terms = line[use], h[lo:hi][use], at[lo:hi][use]
        starts = np.flatnonzero(np.append(True, line[1:] != line[:-1]))
        ends = np.append(starts[1:], len(hs))
        n, cues = len(hs), np.flatnonzero(cue[lo:hi][use])
        best: dict[bool, tuple[str | None, float]] = {}

        def offer(a: int, stops: np.ndarray) -> np.ndarray:
            got = _cosines(hs[a : stops[-1]], terms[a : stops[-1]], stops - a, unit, idf, rare)
            for full in (True, False):
                held = np.where(t.full == full, got, -1.0)
                e, k = np.unravel_index(int(np.argmax(held)), held.shape)
                if held[e, k] >= threshold and held[e, k] > best.get(full, out[i])[1] + 1e-12:
                    best[full] = (t.names[k], float(held[e, k]))
            return got

        whole = {t.names[k] for k in np.flatnonzero(offer(0, np.array([n]))[0] >= threshold)}
        at_line = np.searchsorted(starts, cues, "right") - 1
        offer(int(starts[at_line[0]]), ends[at_line[-1:]])
        for a in starts.tolist():
            c = int(np.searchsorted(cues, a))
            if c == len(cues):
                break
            stop = ends[at_line[c]]  # a run ends with the line of its first cue or later
            if a < starts[at_line[c]] and stop - a > RUN_WORDS:
                continue
            offer(a, ends[at_line[c] : max(at_line[c] + 1, int(np.searchsorted(ends, a + RUN_WORDS, "right")))])
        if best:
            name, score = best.get(True) or best[False]
            out[i] = (name, score, name in whole)
    return out


def own_licenses(docs: DataFrame, threshold: float = THRESHOLD, notices: dict[str, list[str]] | None = None) -> DataFrame:
    """(doc_id, path, license, score, whole) of each document of (doc_id, path, text)."""
    t = Templates(notices)
    n, df = document_frequencies(docs, t)
    idf, rare = np.log((n + 1) / (df + 1)) + 1, float(np.log(n + 1) + 1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in pieces(batch.column(2), PART_BYTES):
                got = best_segment(p, t, idf, rare, threshold)
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(p.row, p.n), batch.column(1).slice(p.row, p.n), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got]), pa.array([g[2] for g in got])],
                    ["doc_id", "path", "license", "score", "whole"],
                )

    return docs.select("doc_id", "path", "text").mapInArrow(run, "doc_id long, path string, license string, score double, whole boolean")


def parent(path: Column) -> Column:
    """The directory of a path; the root is the empty string."""
    return F.regexp_replace(path, r"/?[^/]*$", "")


def ancestors(folder: Column) -> Column:
    """A directory and all above it, the root included, each with its depth."""
    parts = F.filter(F.split(folder, "/"), lambda x: x != "")
    return F.transform(F.sequence(F.lit(0), F.size(parts)), lambda k: F.struct(k.alias("depth"), F.array_join(F.slice(parts, F.lit(1), k), "/").alias("above")))


def inherit(own: DataFrame) -> DataFrame:
    """Adds inherited_license and inherited_from (a directory) where there is no own licence."""
    placed = own.withColumn("folder", F.array_join(F.filter(F.split(parent(F.col("path")), "/"), lambda x: x != ""), "/"))
    rank = F.struct((~(F.col("whole") | F.col("path").rlike(FILE_NAME))).cast("int").alias("r"), "path", "doc_id", "license")
    held = written(placed.where("license is not null and folder is not null").groupBy("folder").agg(F.min(rank).alias("first")).select(F.col("folder").alias("above"), F.col("first.license").alias("held")), "license-folders")
    folders = placed.where("license is null and folder is not null").select("folder").distinct()
    up = folders.withColumn("up", F.explode(ancestors(F.col("folder")))).select("folder", "up.depth", "up.above")
    nearest = up.join(held, "above").groupBy("folder").agg(F.max(F.struct("depth", "above", "held")).alias("n"))
    nearest = written(nearest.select(F.col("folder").alias("n_folder"), F.col("n.above").alias("inherited_from"), F.col("n.held").alias("inherited_license")), "license-nearest")
    bare = F.col("license").isNull() & (F.col("folder") == F.col("n_folder"))
    return placed.join(nearest, bare, "left").drop("folder", "n_folder")


def license_scan(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """One row per document: own licence and score, or the inherited one and where it comes from."""
    own = written(own_licenses(docs, threshold), "licenses")
    return inherit(own).select("doc_id", "path", "license", "score", "whole", "inherited_license", "inherited_from")


def corpus_path(doc_id: Column, source: Column) -> Column:
    """A place for documents that come without one: a folder per source and thousand of ids; of three documents two lie in a folder per hundred below it."""
    hundred = F.when(doc_id % 3 != 0, F.floor(doc_id / 100).cast("string"))
    return F.concat_ws("/", F.coalesce(source, F.lit("none")), F.floor(doc_id / 1000).cast("string"), hundred, F.concat(doc_id.cast("string"), F.lit(".txt")))
