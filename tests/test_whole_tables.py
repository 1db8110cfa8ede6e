"""Registered queries read whole tables, whatever their size."""

import duckdb
import numpy as np
import pytest

from tilejoin.plans import matrix_queries, registry


@pytest.fixture(scope="module")
def many_vectors(spark, tmp_path_factory):
    """More embeddings than the largest given table has."""
    d, n = str(tmp_path_factory.mktemp("vectors")), 2100
    values = np.random.default_rng(4).integers(-64, 64, (n, 64)) / 64
    spark.createDataFrame([(i, [float(x) for x in v]) for i, v in enumerate(values)], "vec_id bigint, embedding array<float>").coalesce(1).write.parquet(f"{d}/embeddings.parquet")
    return d, np.hstack([np.floor(values * 64) / 8, np.ones((n, 1))])


def test_matrices_hold_all_embeddings(spark, many_vectors):
    d, m = many_vectors
    got = {r["i"]: r["v"] for r in matrix_queries.QUERIES["colsum_blocks"](spark, d).collect()}
    assert got == dict(enumerate(m.sum(0)))
    assert matrix_queries.QUERIES["rowmean_blocks"](spark, d).count() == len(m)
    assert matrix_queries.QUERIES["matrix_norms"](spark, d).first()["nnz"] == np.count_nonzero(m)
    assert matrix_queries.QUERIES["udtf_row_splits"](spark, d).select("vec_id").distinct().count() == len(m)


def test_transpose_holds_all_rows(spark, many_vectors):
    d, m = many_vectors
    got = {(r["row_idx"], r["col_idx"]): r["v"] for r in matrix_queries.QUERIES["transpose_blocks"](spark, d).collect()}
    assert got == {(c, i): m[i, c] for i, c in np.argwhere(m).tolist()}


WHOLE = [
    "w6_m4", "w6_m4_early", "w6_m4_baseline", "w13_parallelism", "w7_s10_skew", "theta_ineq_blocks", "outer_left_blocks", "outer_right_blocks", "outer_full_blocks", "join_theta",
    "join_interval", "join_left", "join_right", "join_full", "ev_interval_join", "set_intersect_all", "set_except_all",
]


@pytest.mark.parametrize("name", WHOLE)
def test_query_over_whole_tables_equals_its_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("customer", "supplier", "part", "orders", "events", "labels"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df, want = registry.queries()[name](spark, sf), con.sql(registry.oracle_sql()[name])
    of = lambda rows: sorted((tuple(r) for r in rows), key=repr)
    assert of(df.collect()) == of(want.select(*df.columns).fetchall())
