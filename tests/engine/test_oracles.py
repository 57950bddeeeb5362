"""A few queries of each kind against DuckDB on the smallest tables; the driver runs them all."""

import os

import duckdb
import pytest

from arrivalcast.plans import QUERIES, SQL

DIR = "/root/testdata/sf0.001"
NAMES = ["src_query_log_cyclic", "tpl_dictionary_spiky", "tpl_batch_insert", "hist_hour", "param_bottomk", "param_spread", "hist_dense", "cl_trigger", "cl_retire", "m_cum_templates_evolving", "sim_pairs", "cl_centers", "cl_nearest", "cl_step2_evict", "cl_shares", "m_coverage_k", "fc_lag_frame", "fc_lr_lag1", "fc_kr", "fc_hybrid", "fc_to_hour_120", "ix_candidates", "ix_replay", "op_asof", "op_interval_join", "op_cube", "st_session", "udf_template"]


def plain(value):
    return None if value is None or value != value else round(value, 5) if isinstance(value, float) else value


@pytest.mark.skipif(not os.path.isdir(DIR), reason="needs the given tables")
@pytest.mark.parametrize("name", NAMES)
def test_query(spark, name):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for f in os.listdir(DIR):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{DIR}/{f}'")
    got, want = QUERIES[name](spark, DIR).toPandas(), con.execute(SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    rows = lambda p: sorted((tuple(str(plain(v)) for v in r) for r in p[sorted(p.columns)].astype(object).values.tolist()))
    assert rows(got) == rows(want)
