"""Queries over the given tables against DuckDB, streams against batches, and the entry file."""

import glob
import os

import duckdb
import pytest

SF = "/root/testdata/sf0.001"
QUICK = ["w_q1_path_rank_type", "w_q2_target_marker", "keep_path_brackets", "keep_not_type_induced_edges", "flow_seeded", "layered_flow", "sampled_flow", "bounded_flow_radius_2", "template_a_index_then_path", "rewrites_agree", "graph_documents_summary", "graph_web_links", "stream_incremental_edges", "events_user_sessions", "rank_bm25"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return c


@pytest.mark.parametrize("name", QUICK)
def test_against_sql(spark, duck, name):
    from graphsieve import workloads

    got, want = workloads.QUERIES[name](spark, SF).toPandas(), duck.execute(workloads.ORACLES[name]).df()
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    same = lambda d: d[cols].astype(str).sort_values(cols).reset_index(drop=True)
    assert same(got).equals(same(want))


def test_session_ranks_break_ties_as_the_sql(spark, tmp_path):
    """Thirty users of one event each tie: text keys come in the order of text."""
    from graphsieve import workloads

    rows = duckdb.connect()
    rows.execute(f"COPY (SELECT i AS event_id, TIMESTAMP '2024-01-01' AS ts, i AS user_id, 'error' AS event_type, 1.0 AS value, '{{}}' AS props FROM range(1, 31) r(i)) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    rows.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    name = "session_flow_by_multiplicity"
    got = {tuple(r) for r in workloads.QUERIES[name](spark, str(tmp_path)).collect()}
    assert got == set(rows.execute(workloads.ORACLES[name]).fetchall()) and ("User", "9", max(r[2] for r in got if r[0] == "User")) not in got


def test_plans_rest_on_an_index_of_the_tables(spark):
    from graphsieve.workloads.experiments import plans_chosen

    first = lambda **how: {r["template"]: r["plan"] for r in plans_chosen(spark, SF, **how).collect()}["a"]
    assert "authority index lookup" in first() and "authority index lookup" not in first(word="nosuchword")


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 10
    assert set(e.oracle_sql()) <= set(e.queries()) and len(e.queries()) > 80


def test_filters_reach_the_scan(spark):
    from graphsieve.functions.conditions import attr, typ
    from graphsieve.operators.keep import keep_attribute, keep_type
    from graphsieve.workloads.common import commerce_graph

    g = commerce_graph(spark, SF)
    plan = keep_attribute(g, attr("p_size >= 40")).nodes._jdf.queryExecution().toString()
    assert "GreaterThanOrEqual(p_size,40)" in plan
    plan = keep_type(g, typ("Part")).nodes._jdf.queryExecution().toString()
    assert "PartitionFilters: [isnotnull(node_type" in plan


def test_vectors_have_their_true_nearest(spark):
    import numpy as np

    from graphsieve.sources.others import VECTOR_TYPES, vector_graph

    from pyspark.sql import functions as F

    rows = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet").withColumn("id", VECTOR_TYPES.number_id("Vector", F.col("vec_id"))).toPandas()
    want = set()
    for _, g in rows.groupby("label"):
        x = np.stack(g["embedding"]).astype(np.float64)
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        c, ids = x @ x.T, g["id"].to_numpy()
        np.fill_diagonal(c, -2)
        want |= {(ids[i], ids[j]) for i, r in enumerate(c) for j in np.argsort(-r)[:5] if r[j] > -2}
    for block in (2048, 20):
        got = [(r.src, r.dst) for r in vector_graph(spark, "/root/testdata/sf0.01", block=block).edges.collect()]
        assert len(got) == len(set(got)) == len(want) and len(want & set(got)) >= 0.999 * len(want)
