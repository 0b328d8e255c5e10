"""Learning kernel-preserving representations: Nyström embedding by landmarks, rotated and cut to k ordered columns.

Two passes over all rows: one emits a Gram matrix or a sketch a partition, one writes the final columns with the
embedding and the rotation folded into one d x k matrix. The n x d embedding is never stored.
"""

from __future__ import annotations

import io
import json
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.kernels import Kernel
from ..functions.linalg import FrequentDirections, choose_k, eigh_down, inv_sqrt
from ..session import stored
from . import kshape, tuner
from .blocks import SAMPLE_ROWS, fold, map_rows, sample
from .landmarks import choose_block, default_count


@dataclass
class RepModel:
    """kernel and landmarks; root: d x d' with E root = Zd; rotation: d' x k; values: eigenvalues of the final columns."""

    kernel: Kernel
    landmarks: np.ndarray
    root: np.ndarray
    rotation: np.ndarray
    values: np.ndarray
    info: dict = field(default_factory=dict)

    @property
    def k(self) -> int:
        return self.rotation.shape[1]

    def similarities(self, x: np.ndarray, prepared=None) -> np.ndarray:
        return self.kernel.block(self.kernel.prepare(x), prepared or self.kernel.prepare(self.landmarks))

    def embed(self, x: np.ndarray, prepared=None) -> np.ndarray:
        """Zd of a block."""
        return self.similarities(x, prepared) @ self.root

    def project(self, x: np.ndarray, prepared=None, k: int | None = None) -> np.ndarray:
        """Zk of a block."""
        return self.similarities(x, prepared) @ (self.root @ self.rotation[:, :k])

    def transform(self, x: DataFrame, keep: tuple[str, ...] = ("series_id",), k: int | None = None) -> DataFrame:
        """keep, z, resid: root of what the kernel's self-similarity has outside of the columns. Batch or stream, no shuffle."""
        shared = x.sparkSession.sparkContext.broadcast((self, self.kernel.prepare(self.landmarks)))

        def run(v: np.ndarray) -> dict:
            model, ready = shared.value
            z = model.project(v, ready, k)
            return {"z": z, "resid": np.sqrt(np.maximum(model.kernel.diagonal(v) - (z * z).sum(1), 0))}

        return map_rows(x, run, {"z": "array<double>", "resid": "double"}, keep, rows=512)

    def approx_eig(self, rep: DataFrame, source: str = "rep") -> tuple[DataFrame, np.ndarray]:
        """(rows of approximate eigenvectors, eigenvalues) of the full similarity matrix. ``W`` scales z by landmarks' eigenvalues, which isn't orthogonal."""
        lam = self.values[: self.k] if source == "rep" else eigh_down(self.kernel.gram(self.landmarks))[0][: self.k]
        inv = [float(1 / np.sqrt(v)) if v > 0 else 0.0 for v in lam]
        scale = F.array(*map(F.lit, inv))
        return rep.select("series_id", F.zip_with("z", scale, lambda a, b: a * b).alias("q")), lam

    def save(self, spark: SparkSession, path: str) -> None:
        """One row of Parquet: arrays as npz, the rest as JSON; any file system that Spark writes."""
        b = io.BytesIO()
        np.savez(b, landmarks=self.landmarks, root=self.root, rotation=self.rotation, values=self.values)
        meta = json.dumps({"kernel": self.kernel.name, "params": self.kernel.params, "info": self.info})
        spark.createDataFrame([(meta, bytearray(b.getvalue()))], "meta string, arrays binary").coalesce(1).write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> RepModel:
        r = spark.read.parquet(path).first()
        meta, a = json.loads(r["meta"]), np.load(io.BytesIO(bytes(r["arrays"])))
        return RepModel(Kernel(meta["kernel"], meta["params"]), a["landmarks"], a["root"], a["rotation"], a["values"], meta["info"])


def prefix(q: int, z: str = "z") -> Column:
    """The first q coordinates."""
    return F.slice(z, 1, q)


def sd_matrix(x: DataFrame, g: np.ndarray, kernel: Kernel, keep: tuple[str, ...] = ("series_id",)) -> DataFrame:
    """(series_id, sims): similarities of each series to the landmarks."""
    shared = x.sparkSession.sparkContext.broadcast((kernel, kernel.prepare(g)))

    def run(v: np.ndarray) -> dict:
        kern, ready = shared.value
        return {"sims": kern.block(kern.prepare(v), ready)}

    return map_rows(x, run, {"sims": "array<double>"}, keep, rows=512)


def gram_of(x: DataFrame, base: RepModel) -> tuple[np.ndarray, int]:
    """ZdᵀZd over all rows and the number of rows: a d x d sum a partition, merged in the cluster."""
    shared = x.sparkSession.sparkContext.broadcast((base, base.kernel.prepare(base.landmarks)))
    d = base.root.shape[1]

    def part(blocks: Iterator[np.ndarray]) -> list[bytes]:
        model, ready = shared.value
        c, n = np.zeros((d, d)), 0
        for v in blocks:
            for i in range(0, len(v), 512):
                z = model.embed(v[i : i + 512], ready)
                c, n = c + z.T @ z, n + len(z)
        return [np.append(c.ravel(), n).tobytes()]

    def merge(parts: list[list[bytes]]) -> list[bytes]:
        return [sum(np.frombuffer(p[0]) for p in parts).tobytes()]

    a = np.frombuffer(fold(x, part, merge)[0])
    return a[:-1].reshape(d, d), int(a[-1])


def sketch_of(x: DataFrame, base: RepModel, rows: int) -> FrequentDirections:
    """Frequent Directions of Zd, one sketch a partition, merged in the cluster."""
    shared = x.sparkSession.sparkContext.broadcast((base, base.kernel.prepare(base.landmarks)))
    d = base.root.shape[1]

    def part(blocks: Iterator[np.ndarray]) -> list[bytes]:
        model, ready = shared.value
        s = FrequentDirections(rows, d)
        for v in blocks:
            for i in range(0, len(v), 512):
                s.add(model.embed(v[i : i + 512], ready))
        return [s.pack()]

    def merge(parts: list[list[bytes]]) -> list[bytes]:
        s = FrequentDirections.unpack(parts[0][0])
        for p in parts[1:]:
            s.merge(FrequentDirections.unpack(p[0]))
        return [s.pack()]

    return FrequentDirections.unpack(fold(x, part, merge)[0])


def embedding_model(g: np.ndarray, kernel: Kernel, tau: float = 1e-10) -> RepModel:
    """The Nyström embedding alone, not rotated. Landmarks that repeat change nothing: their directions are cut."""
    w = kernel.gram(g)
    root = inv_sqrt(w, tau)
    return RepModel(kernel, g, root, np.eye(root.shape[1]), np.ones(root.shape[1]))


def rotated(base: RepModel, c: np.ndarray, f: float, k: int | None = None, total: float | None = None, info: dict | None = None) -> RepModel:
    values, q = eigh_down(c)
    k = choose_k(values, f, total) if k is None else min(k, len(values))
    return RepModel(base.kernel, base.landmarks, base.root, q[:, :k], values[:k], info or {})


def learn_block(x: np.ndarray, ids: np.ndarray, d: int | None = None, f: float = 0.95, gamma: float | None = None, energy: float = 1.0, method: str = "kshape", k: int | None = None, seed=0, eig: str = "exact", b: int | None = None, variance_base: str = "trace", gammas=tuner.GRID, rule: str = "vct", kernel: Kernel | None = None, **params) -> RepModel:
    """The pipeline on one block (experiments on bounded sets)."""
    d = d or default_count(len(x))
    kernel = kernel or Kernel("shift", {"energy": energy})
    g = choose_block(x, ids, d, method, kernel.with_(gamma=gamma or 5.0) if kernel.name == "shift" else kernel, seed, **params)
    if kernel.name == "shift":
        kernel = kernel.with_(gamma=gamma if gamma is not None else tuner.pick(tuner.scores(g, gammas, energy), rule))
    base = embedding_model(g, kernel)
    z = base.embed(x)
    if eig == "fd":
        s = FrequentDirections(b or max(2, -(-len(g) // 2)), z.shape[1]).add(z)
        return rotated(base, s.b.T @ s.b, f, k, s.total if variance_base == "trace" else None, {"shed": s.shed})
    return rotated(base, z.T @ z, f, k)


def learn_representation(
    x: DataFrame, d: int | None = None, f: float = 0.95, gammas=tuner.GRID, energy: float = 1.0, b: int | None = None, eig: str = "exact", variance_base: str = "trace",
    method: str = "kshape", gamma: float | None = None, rule: str = "vct", k: int | None = None, kernel: Kernel | None = None, seed=0, rows: int = SAMPLE_ROWS, rereadable: bool = False, **params,
) -> RepModel:
    """The whole pipeline on all rows of x.

    d: landmarks (two fifths of the rows up to 100 by default); f: part of the variance that k columns must exceed;
    eig: ``exact`` (d x d Gram) or ``fd`` (sketch of b rows, d/2 by default); variance_base: ``sketch`` or ``trace``;
    kernel: another one than the shift kernel is taken as it is, without a bandwidth search; rows: most series of the sample that
    dictionaries are chosen from, except shape clustering, which goes over all rows where there are more; rereadable: x is
    a stored table, which many passes may read.
    """
    ids, block = sample(x, rows + 1)
    more = len(block) > rows
    ids, block = ids[:rows], block[:rows]
    d = d or default_count(len(block))
    kernel = kernel or Kernel("shift", {"energy": energy})
    pool = slice(0, params.pop("pool", 1000)) if method in ("gibbs_dpp", "leverage") else slice(None)
    if method == "kshape" and more:  # a table that one block doesn't hold is clustered in the cluster, over all of its rows
        x = x if rereadable else stored(x.select("series_id", "values"), "series")
        g = kshape.fit(x, d, seed=seed, **params)
    else:
        g = choose_block(block[pool], ids[pool], d, method, kernel, seed, **params)
    info: dict = {"d": len(g), "rows": len(block)}
    if kernel.name == "shift":
        if gamma is None:
            table = tuner.select_gamma(x.sparkSession, g, gammas, energy).toPandas()
            gamma = tuner.pick(table, rule)
        kernel = kernel.with_(gamma=float(gamma))
        info["gamma"] = float(gamma)
    base = embedding_model(g, kernel)
    if eig == "fd":
        s = sketch_of(x, base, b or max(2, -(-len(g) // 2)))
        info |= {"shed": s.shed, "total": s.total, "n": s.count}
        return rotated(base, s.b.T @ s.b, f, k, s.total if variance_base == "trace" else None, info)
    c, n = gram_of(x, base)
    return rotated(base, c, f, k, None, info | {"n": n, "total": float(np.trace(c))})
