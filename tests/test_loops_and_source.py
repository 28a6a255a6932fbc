"""Loops as comprehensions, and the random source."""

import numpy as np
import pytest

from tilecomp.io.source import register
from tilecomp.lang.ast import ComprehensionError
from tilecomp.lang.loops import translate
from tilecomp.plan import comp
from tilecomp.storage import Tiled
from tilecomp.storage.arrays import from_numpy


def test_loops_become_comprehensions(spark):
    x, w = np.arange(12.0).reshape(4, 3), np.array([1.0, 2.0, 3.0])
    env = {"M": from_numpy(spark, x, 2), "W": from_numpy(spark, w, 2), "n": 4, "m": 3}
    name, text = translate("for i in range(n):\n  for j in range(m):\n    V[i] += M[i, j] * W[j]", {"V": ("n",)})
    assert name == "V" and np.allclose(comp(text, spark, **env).to_numpy(), x @ w)
    _, text = translate("for i in range(n):\n  for j in range(m):\n    T[j, i] = M[i, j] + 1", {"T": ("m", "n")})
    assert np.allclose(comp(text, spark, **env).to_numpy(), x.T + 1)
    _, text = translate("for i in range(n):\n  for j in range(n):\n    for k in range(m):\n      P[i, j] += M[i, k] * M[j, k]", {"P": ("n", "n")})
    assert np.allclose(comp(text, spark, **env).to_numpy(), x @ x.T)
    with pytest.raises(ComprehensionError):
        translate("x = 1", {})


def test_random_source_and_sql_product(spark):
    register(spark)
    df = spark.read.format("random_tiles").options(rows=5, cols=7, side=3, seed=2).load()
    x = Tiled(df, (5, 7), 3, True).to_numpy()
    assert x.shape == (5, 7) and 0 < x.min() and x.max() < 1
    assert np.array_equal(x, Tiled(df, (5, 7), 3, True).to_numpy())
    got = spark.sql("select tile_matmul(array(1D, 2D, 3D, 4D), array(1D, 0D, 0D, 1D), 2) p").first().p
    assert got == [1.0, 2.0, 3.0, 4.0]
