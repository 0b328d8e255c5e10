"""A choice of the queries against their DuckDB SQL on the smallest tables; all of them by ``ORACLES=all``."""

import math
import os

import duckdb
import pytest

from kernrep import methods, streams, surface
from kernrep.sources.tables import NAMES

SF = "/root/testdata/sf0.001"
QUERIES, SQL = surface.QUERIES | methods.QUERIES | streams.QUERIES, surface.SQL | methods.SQL | streams.SQL
SOME = [
    "shift_kernel_pairs", "shift_kernel_energy90", "sbd_pairs", "dtw_pairs", "alignment_kernel_pairs", "rep_full_rank_gram", "knn_rep_exact", "two_step_knn", "gamma_scores",
    "kshape_assign_step", "fd_gap_violations", "rep_lower_bound_violations", "keogh_lb_pairs", "reduce_sfa", "wilcoxon", "rand_index", "join_asof_prev_event", "join_range_bins",
    "elastic_msm", "elastic_erp", "elastic_twe", "nn1_cdtw5", "tune_window", "reduce_db4", "reduce_dft_select", "cliques", "range_search", "nn1_ed", "pruning_power_dft",
    "stream_nearest_landmark", "agg_approx_percentile", "win_rank_family", "agg_cube", "lateral_topn", "sort_global", "udtf_lags", "stream_session", "stream_embed",
]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in NAMES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else v + 0.0
    return tuple(map(plain, v)) if isinstance(v, (list, tuple)) else v


@pytest.mark.parametrize("name", sorted(SQL) if os.environ.get("ORACLES") == "all" else SOME)
def test_query_equals_sql(spark, duck, name):
    df = QUERIES[name](spark, SF)
    got = sorted((tuple(plain(r[c]) for c in sorted(df.columns)) for r in df.collect()), key=repr)
    r = duck.execute(SQL[name])
    names = [d[0] for d in r.description]
    assert sorted(names) == sorted(df.columns)
    want = sorted((tuple(plain(row[names.index(c)]) for c in sorted(names)) for row in r.fetchall()), key=repr)
    assert got == want
