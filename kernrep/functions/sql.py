"""The engine's functions for SQL: Arrow UDFs on array columns, grouped aggregates and table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..operators import reductions
from ..operators.blocks import lists, matrix
from . import elastic, spectral


def _pairwise(f, a: pa.Array, b: pa.Array, step: int = 2048) -> pa.Array:
    x, y = matrix(a), matrix(b)
    out = np.concatenate([f(x[i : i + step], y[i : i + step]) for i in range(0, len(x), step)]) if len(x) else np.zeros(0)
    return pa.array(out, pa.float64())


def _paired_ncc(x: np.ndarray, y: np.ndarray, energy: float = 1.0) -> tuple[np.ndarray, spectral.Spectra, spectral.Spectra]:
    a, b = spectral.spectra(x, energy=energy), spectral.spectra(y, energy=energy)
    n = a.norm * b.norm
    c = np.fft.irfft(a.f * np.conj(b.f), a.length) / np.where(n > 0, n, 1)[:, None] * (n > 0)[:, None]
    return c, a, b


def paired_shift_kernel(x: np.ndarray, y: np.ndarray, gamma: float, energy: float = 1.0) -> np.ndarray:
    c, a, b = _paired_ncc(x, y, energy)
    g = np.array([gamma])
    return np.exp(gamma * (c - 1)).sum(1) / np.sqrt(spectral.self_kernel(a, g)[0] * spectral.self_kernel(b, g)[0])


def _one(v: pa.Array) -> float:
    """A parameter column's value; it has to be one number."""
    u = v.unique()
    if len(u) > 1:
        raise ValueError("a parameter has to be constant")
    return float(u[0].as_py()) if len(u) else 0.0


def znorm_udf():
    return F.arrow_udf(lambda v: lists(spectral.znorm(matrix(v))), "array<double>")


def register(spark: SparkSession) -> list[str]:
    """Register ts_* functions in the session; their names."""

    def ts_znorm(v: pa.Array) -> pa.Array:
        return lists(spectral.znorm(matrix(v)))

    def ts_ncc(a: pa.Array, b: pa.Array) -> pa.Array:
        c = _paired_ncc(matrix(a), matrix(b))[0]
        m = matrix(a).shape[1]
        return lists(c[:, np.arange(-(m - 1), m) % c.shape[1]])

    def ts_shift_kernel(a: pa.Array, b: pa.Array, gamma: pa.Array, energy: pa.Array) -> pa.Array:
        g, e = _one(gamma), _one(energy)
        return _pairwise(lambda x, y: paired_shift_kernel(x, y, g, e), a, b)

    def ts_sbd(a: pa.Array, b: pa.Array) -> pa.Array:
        return _pairwise(lambda x, y: 1 - np.round(_paired_ncc(x, y)[0], 9).max(1), a, b)

    def ts_dtw(a: pa.Array, b: pa.Array) -> pa.Array:
        return _pairwise(elastic.dtw, a, b)

    def ts_ga(a: pa.Array, b: pa.Array, sigma: pa.Array) -> pa.Array:
        s = _one(sigma)
        return _pairwise(lambda x, y: np.exp(elastic.ga_log(x, y, s) - (elastic.ga_log(x, x, s) + elastic.ga_log(y, y, s)) / 2), a, b)

    def ts_paa(v: pa.Array, k: pa.Array) -> pa.Array:
        return lists(reductions.paa(matrix(v), int(_one(k))))

    def ts_dft(v: pa.Array, k: pa.Array) -> pa.Array:
        return lists(reductions.dft(matrix(v), int(_one(k))))

    doubles, number = "array<double>", "double"
    made = {ts_znorm: doubles, ts_ncc: doubles, ts_shift_kernel: number, ts_sbd: number, ts_dtw: number, ts_ga: number, ts_paa: doubles, ts_dft: doubles}
    for f, kind in made.items():
        spark.udf.register(f.__name__, F.arrow_udf(f, kind))

    def ts_var(v: pd.Series) -> float:
        return float(np.var(v.to_numpy(dtype=float))) if len(v) else float("nan")

    spark.udf.register("ts_var", F.pandas_udf(ts_var, "double", F.PandasUDFType.GROUPED_AGG))

    def ts_centroid(v: pd.Series) -> list:
        return list(np.mean(np.array(v.tolist(), dtype=float), axis=0))

    spark.udf.register("ts_centroid", F.pandas_udf(ts_centroid, doubles, F.PandasUDFType.GROUPED_AGG))

    class Lags:
        def eval(self, a, b):
            x, y = np.array([a], float), np.array([b], float)
            c, m = _paired_ncc(x, y)[0][0], len(a)
            for s in range(-(m - 1), m):
                yield s, float(c[s % len(c)])

    class Windows:
        def eval(self, values, width, step):
            for i in range(0, len(values) - width + 1, step):
                yield i, [float(v) for v in values[i : i + width]]

    spark.udtf.register("ts_lags", F.udtf(Lags, returnType="lag int, ncc double"))
    spark.udtf.register("ts_windows", F.udtf(Windows, returnType="start int, values array<double>"))
    return [f.__name__ for f in made] + ["ts_var", "ts_centroid", "ts_lags", "ts_windows"]
