"""Registered queries against DuckDB on the smallest tables (a part of them; the driver runs all)."""

import duckdb
import pytest

from mvgraph import queries as Q

PART = ["next_edges", "copy_edges", "fk_edges", "degrees_next", "matvec_plain", "step_min", "step_or", "pagerank_next", "pagerank_web_uniform", "components_conv", "radius_conv", "sketch_bits_conv", "matmul_broadcast", "matmul_cost", "triangles_label", "block_stats", "snapshot_delta", "asof_snapshot", "interval_join", "session_windows", "topk_per_group"]


@pytest.mark.parametrize("name", PART)
def test_query(spark, sf, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = Q.queries()[name](spark, sf)
    cols = sorted(df.columns)
    key = lambda x: tuple((v is None, str(v)) for v in x)
    norm = lambda v: round(v, 6) + 0.0 if isinstance(v, float) else v
    got = sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=key)
    res = con.sql(Q.oracle_sql()[name])
    at = [res.columns.index(c) for c in cols]
    assert got == sorted((tuple(norm(x[i]) for i in at) for x in res.fetchall()), key=key)


def test_every_oracle_has_a_query():
    assert not Q.unused()
