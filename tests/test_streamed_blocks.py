"""Blocks put together from cells as they stream by."""

import numpy as np
import pyarrow as pa
import pytest

from tilecomp.kernels import arrow
from tilecomp.kernels.arrow import blocks, gathered, pasted, unbits


def _cells(x: np.ndarray, keep: np.ndarray, n: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    i, j = np.nonzero(keep)
    order = np.lexsort((j // n, i // n))
    i, j = i[order], j[order]
    return [i // n, j // n], (i % n) * n + j % n, x[i, j]


def _whole(batches, dims, n):
    out, held = np.zeros(dims), np.zeros(dims, bool)
    for b in batches:
        cells = blocks(b.column(2), (n, n))
        for r in range(b.num_rows):
            t0, t1, mask = b.column(0)[r].as_py(), b.column(1)[r].as_py(), unbits(b.column(3)[r].as_py(), (n, n))
            h, w = min(n, dims[0] - t0 * n), min(n, dims[1] - t1 * n)
            at = (slice(t0 * n, t0 * n + h), slice(t1 * n, t1 * n + w))
            assert not held[at].any()
            out[at], held[at] = cells[r][:h, :w], True if mask is None else mask[:h, :w]
    return out, held


@pytest.mark.parametrize("step", [1, 3, 1000])
def test_blocks_may_end_anywhere_in_a_batch(step):
    rng = np.random.default_rng(1)
    x, keep, n = rng.random((11, 7)), rng.random((11, 7)) < 0.6, 4
    keep[:4, :4] = True
    keys, pos, v = _cells(x, keep, n)
    parts = [([k[a : a + step] for k in keys], pos[a : a + step], v[a : a + step]) for a in range(0, len(v), step)]
    out, held = _whole(pasted(iter(parts), x.shape, n), x.shape, n)
    assert (held == keep).all() and (out == np.where(keep, x, 0)).all()


def test_no_cells_give_no_blocks():
    empty = ([np.zeros(0, np.int64)] * 2, np.zeros(0, np.int64), np.zeros(0))
    assert list(pasted(iter([]), (5, 5), 2)) == list(pasted(iter([empty]), (5, 5), 2)) == []


def test_two_cells_with_one_index_are_refused_across_batches():
    part = ([np.array([0]), np.array([0])], np.array([1]), np.array([2.0]))
    with pytest.raises(ValueError, match="two cells have one index"):
        list(pasted(iter([part, part]), (5, 5), 2))


def test_gathered_keeps_every_row_in_order(monkeypatch):
    monkeypatch.setattr(arrow, "GATHER_BYTES", 100)
    small = [pa.record_batch({"a": pa.array([k, k + 1]), "c": pa.array([[1.0] * k, []], pa.list_(pa.float64()))}) for k in range(0, 40, 2)]
    got = list(gathered(iter)(small))
    assert 1 < len(got) < len(small)
    assert pa.Table.from_batches(got).to_pylist() == pa.Table.from_batches(small).to_pylist()
    assert list(gathered(iter)([])) == []
