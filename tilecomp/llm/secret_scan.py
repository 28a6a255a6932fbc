"""Secret scans: an automaton over keywords finds where to look, anchored patterns match only there, checksums decide.

Base kinds (``assign``, ``access``, ``hex``) have no checksum. The kinds that the
method adds carry one inside: service tokens whose last six base-62 digits are
the CRC-32 of the rest, signed web tokens whose header must decode to an object
with an algorithm, and private key blocks whose body must decode.

Defined results: null and empty texts have no spans; repeated rows give a row
each; extra columns are ignored; offsets are code points. One pass, no shuffle.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re
import zlib
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from tilecomp.llm._text import Piece, pieces

#: Patterns and orders of the kinds.
ASSIGN_WORDS = ("password", "passwd", "secret", "token", "apikey", "api_key")
ASSIGN = re.compile(rb"""(?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
SERVICE = re.compile(rb"(?:gh[pousr]|npm)_([A-Za-z0-9]{36})(?![A-Za-z0-9])")
WEB = re.compile(rb"(eyJ[A-Za-z0-9_-]++)\.([A-Za-z0-9_-]++)\.([A-Za-z0-9_-]++)")
WEB_RUN = re.compile(rb"eyJ[A-Za-z0-9_-]*")
BLOCK = re.compile(rb"-----BEGIN ((?:[A-Z]+ )?PRIVATE KEY)-----([A-Za-z0-9+/=\s]+)-----END \1-----")
KINDS = ("assign", "access", "hex", "service", "web", "block")
BASE_KINDS = KINDS[:3]
MIN_VALUE, MIN_ACCESS, MIN_HEX = 6, 20, 24
BASE62 = b"0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"

HEX = np.zeros(256, bool)
HEX[list(b"0123456789abcdef")] = True


def service_checksum(body: bytes) -> bytes:
    """Six base-62 digits of the CRC-32 of a token's body."""
    x, out = zlib.crc32(body), b""
    for _ in range(6):
        x, d = divmod(x, 62)
        out = BASE62[d : d + 1] + out
    return out


def _service_ok(m: re.Match) -> bool:
    return service_checksum(m[1][:30]) == m[1][30:]


def _web_ok(m: re.Match) -> bool:
    try:
        head = json.loads(base64.urlsafe_b64decode(m[1] + b"=" * (-len(m[1]) % 4)))
    except (binascii.Error, ValueError):
        return False
    return isinstance(head, dict) and "alg" in head


def _block_ok(m: re.Match) -> bool:
    try:
        return len(base64.b64decode(re.sub(rb"\s", b"", m[2]), validate=True)) >= 16
    except (binascii.Error, ValueError):
        return False


#: keyword in lower case -> kinds that may start there.
STARTS = {w: "assign" for w in ASSIGN_WORDS} | {"akia": "access", "npm_": "service", "eyj": "web", "-----begin ": "block"} | {f"gh{c}_": "service" for c in "pousr"}
RULES = {
    "assign": (ASSIGN, lambda m: len(m[1]) >= MIN_VALUE),
    "access": (ACCESS, lambda m: len(m[0]) >= MIN_ACCESS),
    "service": (SERVICE, _service_ok),
    "web": (WEB, _web_ok),
    "block": (BLOCK, _block_ok),
}


def automaton() -> ahocorasick.Automaton:
    a = ahocorasick.Automaton()
    for word, kind in STARTS.items():
        a.add_word(word, (kind, len(word)))
    a.make_automaton()
    return a


def scan(piece: Piece, a: ahocorasick.Automaton) -> list[list[tuple[int, str, int]]]:
    """By row of the piece: (start, kind, end) in bytes of the piece, by start and then kind."""
    out: list[list[tuple[int, str, int]]] = [[] for _ in range(piece.n)]
    data = piece.buf.tobytes()
    hits = sorted((end - size + 1, kind) for end, (kind, size) in a.iter(data.lower().decode("latin-1")))
    over: dict[str, int] = {}
    for at, kind in hits:
        if at < over.get(kind, 0):
            continue
        i = int(np.searchsorted(piece.offs, at, "right")) - 1
        pattern, good = RULES[kind]
        if m := pattern.match(data, at, int(piece.offs[i + 1])):
            over[kind] = m.end()
            if good(m):
                out[i].append((m.start(), kind, m.end()))
        elif kind == "web" and (m := WEB_RUN.match(data, at, int(piece.offs[i + 1]))):
            over[kind] = m.end()  # what lacks a second or third part lacks it wherever in this run it begins
    inside = HEX[piece.buf]
    if inside.any():
        lens = np.diff(piece.offs)
        first, last = piece.offs[:-1][lens > 0], piece.offs[1:][lens > 0] - 1
        s, e = inside.copy(), inside.copy()
        s[1:] &= ~inside[:-1]
        e[:-1] &= ~inside[1:]
        s[first], e[last] = inside[first], inside[last]
        s, e = np.flatnonzero(s), np.flatnonzero(e) + 1
        long = e - s >= MIN_HEX
        for x, y in zip(s[long].tolist(), e[long].tolist(), strict=True):
            out[int(np.searchsorted(piece.offs, x, "right")) - 1].append((x, "hex", y))
    rank = {k: i for i, k in enumerate(KINDS)}
    for spans in out:
        spans.sort(key=lambda x: (x[0], rank[x[1]], x[2]))
    return out


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


def secret_spans(docs: DataFrame) -> DataFrame:
    """One row per document: counts of base kinds, a digest of base spans and all spans as kind:start:end."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = automaton()
        for batch in batches:
            for p in pieces(batch.column(1)):
                points, rows = p.code_points(), []
                for i, spans in enumerate(scan(p, a)):
                    o = points[p.offs[i]]
                    said = [(k, f"{k}:{points[s] - o}:{points[e] - o}") for s, k, e in spans]
                    n = {k: sum(x == k for x, _ in said) for k in BASE_KINDS}
                    base = ",".join(x for k, x in said if k in BASE_KINDS)
                    rows.append((*n.values(), hashlib.sha256(base.encode()).hexdigest(), ",".join(x for _, x in said)))
                cols = list(zip(*rows, strict=True))
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(p.row, p.n), *(pa.array(c, pa.int64()) for c in cols[:3]), *(pa.array(c, pa.string()) for c in cols[3:])],
                    ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA)


def redact(docs: DataFrame, mark: str = "[SECRET]", text: str = "text") -> DataFrame:
    """The same rows and columns with every found span replaced by ``mark``; overlapping spans become one. Null stays null."""
    at, names = docs.columns.index(text), docs.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a = automaton()
        for batch in batches:
            for p in pieces(batch.column(at)):
                values: list[bytes | None] = []
                for i, spans in enumerate(scan(p, a)):
                    out, done = [], int(p.offs[i])
                    for s, _, e in spans:
                        if s >= done:
                            out += [p.buf[done:s].tobytes(), mark.encode()]
                        done = max(done, e)
                    values.append(None if p.null[i] else b"".join([*out, p.buf[done : p.offs[i + 1]].tobytes()]))
                part = batch.slice(p.row, p.n)
                cols = [pa.array(values, pa.binary()).cast(pa.string()) if c == at else part.column(c) for c in range(len(names))]
                yield pa.RecordBatch.from_arrays(cols, names)

    return docs.mapInArrow(run, docs.schema)
