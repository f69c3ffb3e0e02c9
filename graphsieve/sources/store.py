"""Graphs as stored tables: written once in the shared scratch folder, read by every query of the session."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession

from graphsieve.functions.scratch import new_path
from graphsieve.graph import RankedGraph

_built: dict[tuple, tuple[str, str, str]] = {}


def forget(spark: SparkSession) -> None:
    """The session's graphs will be built anew."""
    for key in [k for k in _built if k[0] == spark.sparkContext.applicationId]:
        del _built[key]


def _read(spark: SparkSession, like: DataFrame, path: str, columns: list[str]) -> DataFrame:
    return spark.read.schema(like.schema).parquet(path).select(*columns)


def stored_graph(build: Callable[[SparkSession, str], RankedGraph], spark: SparkSession, sf_dir: str, **how) -> RankedGraph:
    """The graph that build makes of sf_dir's tables: nodes laid out by type, edges by edge type (both are pruned by filters on them), postings sorted by term."""
    key = (spark.sparkContext.applicationId, build.__module__, build.__qualname__, sf_dir, tuple(sorted(how.items())))
    g = build(spark, sf_dir, **how)
    if key not in _built:
        paths = tuple(new_path(spark) for _ in range(3))
        g.nodes.write.partitionBy("node_type").parquet(paths[0])
        g.base_edges.write.partitionBy("edge_type").parquet(paths[1])
        g.postings.repartition("term").sortWithinPartitions("term").write.parquet(paths[2])
        _built[key] = paths
    nodes, edges, postings = _built[key]
    return replace(
        g,
        nodes=_read(spark, g.nodes, nodes, ["node_id", "node_type", "natural_key"]),
        base_edges=_read(spark, g.base_edges, edges, ["src", "dst", "edge_type", "mult"]),
        postings=_read(spark, g.postings, postings, ["term", "node_id", "tf"]),
    )
