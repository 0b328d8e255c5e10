"""Moving between DataFrames of series and numpy blocks."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Most rows of a sample that may come to the driver to learn a dictionary from (documented bound; all rows are embedded).
SAMPLE_ROWS = 20_000


def matrix(column: pa.Array) -> np.ndarray:
    """A list column of equal lengths as a 2-D array, without going through Python objects."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False)
    if n and len(flat) % n:
        raise ValueError("series of unequal lengths can't be compared")
    return flat.reshape(n, -1) if n else np.zeros((0, 0))


def lists(x: np.ndarray) -> pa.Array:
    x = np.ascontiguousarray(x, dtype=np.float64)
    return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1, dtype=np.int32) * np.int32(x.shape[1])), pa.array(x.ravel()))


def map_rows(x: DataFrame, f: Callable[[np.ndarray], dict[str, np.ndarray]], made: dict[str, str], keep: tuple[str, ...] = ("series_id",), column: str = "values", rows: int = 4096) -> DataFrame:
    """keep, then the columns that f makes of blocks of at most ``rows`` series. made: name -> ``double``, ``int``, ``long`` or ``array<double>``."""
    inner = x.select(column, *keep)
    schema = ", ".join([*(f"`{c.name}` {c.dataType.simpleString()}" for c in inner.schema.fields[1:]), *(f"`{n}` {t}" for n, t in made.items())])
    names = [*keep, *made]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(0, len(b), rows):
                part = b.slice(i, rows)
                out = f(matrix(part.column(0)))
                cols = [lists(out[n]) if t.startswith("array") else pa.array(np.asarray(out[n], dtype={"double": float, "int": np.int32, "long": np.int64}[t])) for n, t in made.items()]
                yield pa.RecordBatch.from_arrays([*part.columns[1:], *cols], names=names)

    return inner.mapInArrow(run, schema)


def fold(x: DataFrame, f: Callable[[Iterator[np.ndarray]], list[bytes]], merge: Callable[[list[list[bytes]]], list[bytes]], column: str = "values", fan: int = 32, carry: tuple[str, ...] = ()) -> list[bytes] | None:
    """Partial results by partition, merged in levels of ``fan`` until few enough for the driver. A partial is a list of byte strings.

    Partials are merged in the order of their partition's number, so that the result doesn't depend on timing.
    """

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        n = TaskContext.get().partitionId()
        out = f((matrix(b.column(0)), *(b.column(i).to_numpy(zero_copy_only=False) for i in range(1, b.num_columns))) if carry else matrix(b.column(0)) for b in batches if len(b))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([out], pa.list_(pa.binary()))], names=["n", "parts"])

    parts = x.select(column, *carry).mapInArrow(first, "n long, parts array<binary>")

    def join(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        rows = [(n, p) for fr in frames for n, p in zip(fr["n"], fr["parts"])]
        if rows:
            rows.sort(key=lambda r: r[0])
            yield pd.DataFrame({"n": [rows[0][0]], "parts": [merge([list(p) for _, p in rows])]})

    # one level of merging in the cluster leaves at most ``fan`` rows, whatever the number of partitions
    level = parts.repartition(fan, F.col("n") % fan).mapInPandas(join, "n long, parts array<binary>")
    rows = sorted(level.collect(), key=lambda r: r["n"])
    return merge([[bytes(p) for p in r["parts"]] for r in rows]) if rows else None


def md5_order(seed: str | int | None = None) -> F.Column:
    """A random order of rows that SQL reproduces: md5 of the id (after seed and colon if there is a seed)."""
    sid = F.col("series_id").cast("string")
    return F.md5(sid if seed is None else F.concat(F.lit(f"{seed}:"), sid))


def sample(x: DataFrame, rows: int = SAMPLE_ROWS, seed: str | int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(ids, block) of the ``rows`` series of smallest md5; the bound is what comes to the driver."""
    t = x.select("series_id", "values").orderBy(md5_order(seed), "series_id").limit(rows).toArrow()
    return t.column(0).to_numpy(), matrix(t.column(1))


def bounded(x: DataFrame, rows: int, columns: tuple[str, ...] = ("series_id", "values")):
    """All of x on the driver, refused over ``rows`` rows (for methods that need a full Gram matrix)."""
    t = x.select(*columns).limit(rows + 1).toArrow()
    if len(t) > rows:
        raise ValueError(f"this method needs all pairs and takes at most {rows} series")
    return t.sort_by("series_id") if "series_id" in columns else t
