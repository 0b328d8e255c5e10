"""Diverse samples by a determinantal process on representations, in its dual form."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.linalg import eigh_down, gumbel, uniform, uniforms
from .blocks import fold


def elementary(values: np.ndarray, c: int) -> np.ndarray:
    """[l, j]: logarithm of the l-th elementary symmetric polynomial of the first j values."""
    e = np.full((c + 1, len(values) + 1), -np.inf)
    e[0] = 0
    with np.errstate(divide="ignore"):
        lv = np.log(np.maximum(values, 0))
    for j, v in enumerate(lv, 1):
        e[1:, j] = np.logaddexp(e[1:, j - 1], v + e[:-1, j - 1])
    return e


def pick_vectors(values: np.ndarray, c: int, seed=0) -> list[int]:
    """c eigenvectors, from the last to the first, each with its conditional probability."""
    e, out, left = elementary(values, c), [], c
    for j in range(len(values), 0, -1):
        if not left:
            break
        with np.errstate(divide="ignore"):
            p = np.exp(np.log(max(values[j - 1], 0)) + e[left - 1, j - 1] - e[left, j]) if np.isfinite(e[left, j]) else 0.0
        if left == j or uniform(seed, "vector", j) < p:
            out.append(j - 1)
            left -= 1
    return out


def _start(c_matrix: np.ndarray, c: int, seed) -> np.ndarray:
    values, q = eigh_down(c_matrix)
    values = np.where(values > 1e-10 * max(values[0], 1e-300), values, 0)
    c = min(c, int(np.count_nonzero(values)))
    s = pick_vectors(values[: np.count_nonzero(values)], c, seed)
    return q[:, s] / np.sqrt(values[s])


def dpp_block(z: np.ndarray, ids: np.ndarray, c: int, seed=0) -> np.ndarray:
    """Places of c diverse rows of a block; the draws depend on ids, not on places."""
    v = z @ _start(z.T @ z, c, seed)
    chosen = []
    for step in range(v.shape[1]):
        p = (v * v).sum(1)
        p[chosen] = 0
        score = np.where(p > 1e-12, np.log(np.maximum(p, 1e-300)) + gumbel(uniforms(seed, ids, step)), -np.inf)
        at = int(score.argmax())
        chosen.append(at)
        u = v[at] / np.linalg.norm(v[at])
        v = v - np.outer(v @ u, u)
    return np.array(chosen, dtype=int)


def rep_dpp(rep: DataFrame, c: int, seed=0) -> DataFrame:
    """(step, series_id): c diverse rows of rep(series_id, z). A pass sums the Gram matrix, then each draw is one max_by over all rows.

    A draw needs log p + Gumbel noise from (seed, id, step); p follows from the row's z, the chosen eigenvectors and the growing
    set of directions taken, which is c x k numbers in the query's expressions.
    """

    def part(blocks):
        return [np.asarray(sum((v.T @ v for v in blocks), np.zeros((1, 1)))).tobytes()]

    g = np.frombuffer(fold(rep, part, lambda ps: [sum(np.frombuffer(p[0]) for p in ps).tobytes()], column="z")[0])
    k = int(round(len(g) ** 0.5))
    basis = _start(g.reshape(k, k), c, seed)
    taken, out = [], []
    space = np.eye(basis.shape[1])
    for step in range(basis.shape[1]):
        b = basis @ space  # k x c, complement of what is taken
        sq = sum((F.pow(_dot("z", b[:, j]), 2) for j in range(b.shape[1])), F.lit(0.0))
        u = (F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("series_id").cast("string"), F.lit(f":{step}"))), 1, 13), 16, 10).cast("double") + 0.5) / float(2**52)
        rest = rep.where(~F.col("series_id").isin(taken)) if taken else rep
        scored = rest.select("series_id", "z", sq.alias("p"), (-F.log(-F.log(u))).alias("g")).where("p > 1e-12")
        best = scored.agg(F.max_by(F.struct("series_id", "z"), F.struct(F.log("p") + F.col("g"), -F.col("series_id"))).alias("r")).first()["r"]
        if best is None:
            break
        taken.append(best["series_id"])
        out.append((step, best["series_id"]))
        d = space.T @ (basis.T @ np.array(best["z"]))
        d = d / np.linalg.norm(d)
        space = space @ (np.eye(len(d)) - np.outer(d, d))
    return rep.sparkSession.createDataFrame(out, "step int, series_id long")


def _dot(column: str, w: np.ndarray):
    return F.aggregate(F.zip_with(column, F.array(*map(F.lit, map(float, w))), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
