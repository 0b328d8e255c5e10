"""Fixed schemas, and checks of series before they reach a kernel."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SERIES = "series_id long, values array<double>, label int, split string"
SIMILARITY = "i int, j int, sim double"
REPRESENTATION = "series_id long, z array<double>, resid double"
NEIGHBOURS = "query_id long, series_id long, rank int, dist double, verified long"
RESULTS = "dataset string, method string, run int, score double, seconds double"


def bad_series(values: str = "values", m: int | None = None):
    """Condition of rows that no kernel takes: null, empty, null or non-finite points, another length than m."""
    v = F.col(values)
    fine = (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    fine = fine & (F.size(v) == m) if m is not None else fine
    return ~F.coalesce(fine, F.lit(False))


def validate_series(x: DataFrame, m: int | None = None, policy: str = "fail") -> DataFrame:
    """policy: ``fail`` raises with the number of bad rows, ``drop`` leaves them out, ``repair`` sets bad points to 0 (wrong lengths are dropped)."""
    if policy == "repair":
        fixed = F.transform("values", lambda p: F.when(p.isNotNull() & ~F.isnan(p) & (F.abs(p) < float("inf")), p).otherwise(0.0))
        x = x.withColumn("values", fixed)
        policy = "drop"
    bad = bad_series(m=m)
    if policy == "drop":
        return x.where(~bad)
    n = x.where(bad).count()
    if n:
        raise ValueError(f"{n} series have null, non-finite or missing points")
    return x
