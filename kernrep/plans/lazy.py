"""A lazy plan of series operations with four rewrites that Catalyst can't make, because the work is inside of Arrow functions.

* normalise before embed becomes a part of the embedding's block function;
* a prefix of coordinates becomes fewer columns of the folded matrix;
* exact k-NN becomes bound scan and verification where a representation model is at hand;
* a prefix of a stored representation becomes a pruned read of its first columns.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import spectral
from ..operators import pairs, search
from ..operators.blocks import map_rows
from ..operators.representation import RepModel
from ..operators.series import znormalize


@dataclass(frozen=True)
class Node:
    child: Node | None = None

    def name(self) -> str:
        return type(self).__name__

    def lines(self, depth: int = 0) -> list[str]:
        return ["  " * depth + self.name(), *(self.child.lines(depth + 1) if self.child else [])]


@dataclass(frozen=True)
class Scan(Node):
    df: DataFrame | None = None


@dataclass(frozen=True)
class StoredColumns(Node):
    """A representation stored as columns z1..zk."""

    path: str = ""
    k: int = 0
    take: int | None = None

    def name(self) -> str:
        return f"StoredColumns {self.take or self.k} of {self.k}"


@dataclass(frozen=True)
class Normalize(Node):
    pass


@dataclass(frozen=True)
class Embed(Node):
    model: RepModel | None = None
    normalize: bool = False
    k: int | None = None

    def name(self) -> str:
        return f"Embed k={self.k or self.model.k}" + " normalising" * self.normalize


@dataclass(frozen=True)
class Prefix(Node):
    q: int = 0

    def name(self) -> str:
        return f"Prefix {self.q}"


@dataclass(frozen=True)
class KnnExact(Node):
    queries: DataFrame | None = None
    k: int = 1
    model: RepModel | None = None


@dataclass(frozen=True)
class BoundAndVerify(Node):
    queries: DataFrame | None = None
    k: int = 1
    model: RepModel | None = None


def optimize(n: Node) -> Node:
    """Apply the rules from the leaves up until none fits."""
    if n.child is not None:
        n = replace(n, child=optimize(n.child))
    c = n.child
    if isinstance(n, Embed) and isinstance(c, Normalize):
        return optimize(replace(n, normalize=True, child=c.child))
    if isinstance(n, Prefix) and isinstance(c, Embed):
        return optimize(replace(c, k=min(n.q, c.k or c.model.k)))
    if isinstance(n, Prefix) and isinstance(c, Prefix):
        return optimize(replace(c, q=min(n.q, c.q)))
    if isinstance(n, Prefix) and isinstance(c, StoredColumns):
        return replace(c, take=min(n.q, c.take or c.k))
    if isinstance(n, KnnExact) and n.model is not None:
        return BoundAndVerify(child=c, queries=n.queries, k=n.k, model=n.model)
    return n


def run(n: Node, spark=None) -> DataFrame:
    if isinstance(n, Scan):
        return n.df
    if isinstance(n, StoredColumns):
        cols = F.array(*(F.col(f"z{i}") for i in range(1, (n.take or n.k) + 1)))
        return spark.read.parquet(n.path).select("series_id", cols.alias("z"))
    below = run(n.child, spark)
    if isinstance(n, Normalize):
        return znormalize(below)
    if isinstance(n, Embed):
        ready = below.sparkSession.sparkContext.broadcast((n.model, n.model.kernel.prepare(n.model.landmarks)))
        flat, k = n.normalize, n.k

        def block(v):
            m, d = ready.value
            return {"z": m.project(spectral.znorm(v) if flat else v, d, k)}

        return map_rows(below, block, {"z": "array<double>"}, rows=512)
    if isinstance(n, Prefix):
        return below.withColumn("z", F.slice("z", 1, n.q))
    if isinstance(n, BoundAndVerify):
        return search.knn(n.queries, below, n.model, n.k).select("query_id", "series_id", "rank", "dist")
    if isinstance(n, KnnExact):
        return pairs.nearest(n.queries, below, pairs.measure("shift"), n.k).select("query_id", "series_id", "rank", "dist")
    raise TypeError(n.name())


def explain(n: Node, spark=None) -> str:
    """The plan before and after the rewrites."""
    return "\n".join(["== as written ==", *n.lines(), "== rewritten ==", *optimize(n).lines()])


def store_columns(rep: DataFrame, k: int, path: str) -> StoredColumns:
    """Write z as columns z1..zk, so that Parquet reads only a prefix's columns."""
    rep.select("series_id", *(F.col("z")[i - 1].alias(f"z{i}") for i in range(1, k + 1))).write.mode("overwrite").parquet(path)
    return StoredColumns(path=path, k=k)
