"""DuckDB SQL of methods that need more than an expression: dynamic programming row by row, filter banks, leave-one-out.

Each returns text; views are given as SQL with (series_id, x).
"""

from __future__ import annotations

INF = "'inf'::DOUBLE"

#: One step makes row r + 1 of the table of prefixes (i, j) from row r. In a cell: a and b are the points, corner, above and before the neighbours.
_ROWS = """WITH RECURSIVE z AS MATERIALIZED ({z}), p AS (SELECT a.series_id AS i, b.series_id AS j, a.x AS x, b.x AS y FROM z a JOIN z b ON {on}),
  d(i, j, x, y, r, row) AS (SELECT i, j, x, y, 0, {first} FROM p UNION ALL
    SELECT i, j, x, y, r + 1, list_reduce(list_transform(range(1, {m} + 1), lambda c: [c::DOUBLE]), lambda acc, e: list_append(acc, {cell}), [{side}::DOUBLE]) FROM d WHERE r < {m})
  SELECT i, j, {out} AS sim FROM d WHERE r = {m}"""

A, B, J = "x[r + 1]", "y[e[1]::INT]", "e[1]::INT"
CORNER, ABOVE, BEFORE = "row[e[1]::INT]", "row[e[1]::INT + 1]", "acc[-1]"


def derivative_sql(z: str, m: int) -> str:
    """The view's slopes: at inner points the mean of the step behind and half the step across; ends repeat their neighbours."""
    k = f"least(greatest(c, 2), {m - 1})"
    return f"SELECT series_id, list_transform(range(1, {m + 1}), lambda c: ((x[{k}] - x[{k} - 1]) + (x[{k} + 1] - x[{k} - 1]) / 2) / 2) AS x FROM ({z})"


def elastic_sql(name: str, z: str, m: int, on: str = "true", window: int | None = None) -> str:
    """(i, j, sim) of an elastic measure with this engine's default parameters; window in points, for warping."""
    walls = f"list_concat([0.0::DOUBLE], list_transform(range(0, {m}), lambda c: {INF}))"
    first, side, out = walls, INF, f"row[{m + 1}]"
    squared = f"pow({A} - {B}, 2)"
    if name in ("ddtw", "wddtw"):
        z = derivative_sql(z, m)
    if name in ("dtw", "ddtw"):
        cell, out = f"{squared} + least({CORNER}, {ABOVE}, {BEFORE})", f"sqrt({out})"
    elif name in ("wdtw", "wddtw"):
        cell = f"{squared} / (1 + exp(-0.05 * (abs(r + 1 - {J}) - {m} / 2))) + least({CORNER}, {ABOVE}, {BEFORE})"
        out = f"sqrt({out})"
    elif name == "lcss":
        first, side = f"list_transform(range(0, {m + 1}), lambda c: 0.0::DOUBLE)", "0.0"
        cell = f"CASE WHEN abs(r + 1 - {J}) > {-(-m // 10)} THEN 0.0 WHEN abs({A} - {B}) <= 0.5 THEN {CORNER} + 1 ELSE greatest({ABOVE}, {BEFORE}) END"
        out = f"1 - {out} / {m}"
    elif name == "erp":
        first = f"list_transform(range(0, {m + 1}), lambda c: coalesce(list_sum(list_transform(y[1:c], lambda q: q * q)), 0.0))"
        side, out = "(row[1] + pow(x[r + 1], 2))", f"sqrt({out})"
        cell = f"least({CORNER} + {squared}, {ABOVE} + pow({A}, 2), {BEFORE} + pow({B}, 2))"
    elif name == "msm":

        def step(new: str, old: str, other: str) -> str:
            return f"CASE WHEN {new} BETWEEN least({old}, {other}) AND greatest({old}, {other}) THEN 0.5 ELSE 0.5 + least(abs({new} - {old}), abs({new} - {other})) END"

        up = f"CASE WHEN r > 0 THEN {ABOVE} + ({step(A, 'x[r]', B)}) ELSE {INF} END"
        left = f"CASE WHEN {J} > 1 THEN {BEFORE} + ({step(B, A, f'y[{J} - 1]')}) ELSE {INF} END"
        cell = f"least({CORNER} + abs({A} - {B}), {up}, {left})"
    elif name == "twe":
        a0, b0 = "CASE WHEN r > 0 THEN x[r] ELSE 0.0 END", f"CASE WHEN {J} > 1 THEN y[{J} - 1] ELSE 0.0 END"
        both = f"{squared} + pow(({a0}) - ({b0}), 2) + 0.002 * abs(r + 1 - {J})"
        cell = f"least({CORNER} + {both}, {ABOVE} + pow({A} - ({a0}), 2) + 1.001, {BEFORE} + pow({B} - ({b0}), 2) + 1.001)"
    else:
        raise ValueError(name)
    if window is not None:
        cell = f"CASE WHEN abs(r + 1 - {J}) <= {window} THEN {cell} ELSE {INF} END"
    return _ROWS.format(z=z, on=on, first=first, m=m, cell=cell, side=side, out=out)


def nearest_label_sql(pairs: str, labels: str) -> str:
    """(series_id, pred): the label of the nearest j of each i, ties to the smaller id. pairs: SQL with (i, j, sim); labels: SQL with (series_id, label)."""
    return f"""WITH s AS ({pairs}), l AS ({labels}), n AS (SELECT i, arg_min(j, struct_pack(d := round(sim, 9), j := j)) AS j FROM s GROUP BY i)
      SELECT i AS series_id, label AS pred FROM n JOIN l ON l.series_id = n.j"""


def wavelet_sql(z: str, m: int, low: list[float], k: int) -> str:
    """(series_id, values): the k coarsest coefficients of a periodic filter bank on series of m points, a power of two."""
    high = [c * (-1) ** t for t, c in enumerate(low[::-1])]
    inner, n, details = f"SELECT series_id, x AS a{m} FROM ({z})", m, []

    def bank(taps: list[float], n: int) -> str:
        total = " + ".join(f"({c!r}::DOUBLE) * a{n}[(2 * c + {t}) % {n} + 1]" for t, c in enumerate(taps))
        return f"list_transform(range(0, {n // 2}), lambda c: {total})"

    while n > 1:
        inner = f"SELECT *, {bank(low, n)} AS a{n // 2}, {bank(high, n)} AS d{n} FROM ({inner})"
        details.insert(0, f"d{n}")
        n //= 2
    parts = "a1"
    for d in details:
        parts = f"list_concat({parts}, {d})"
    return f'SELECT series_id, ({parts})[1:{k}] AS "values" FROM ({inner})'
