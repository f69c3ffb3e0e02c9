"""What registered queries share: rounded listings, and pieces of SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.graph import RankedGraph
from graphsieve.sources import commerce, documents, others, web
from graphsieve.sources.commerce import oracle_ctes
from graphsieve.sources.store import stored_graph

DIGITS = 6
#: Rounds of flow where a fixed number makes results comparable with SQL.
ROUNDS = 4


def commerce_graph(spark, sf_dir: str) -> RankedGraph:
    return stored_graph(commerce.commerce_graph, spark, sf_dir)


def document_graph(spark, sf_dir: str, quotes: bool = False) -> RankedGraph:
    return stored_graph(documents.document_graph, spark, sf_dir, quotes=quotes)


def web_graph(spark, sf_dir: str) -> RankedGraph:
    return stored_graph(web.web_graph, spark, sf_dir)


def session_graph(spark, sf_dir: str) -> RankedGraph:
    return stored_graph(others.session_graph, spark, sf_dir)


def dialogue_graph(spark, sf_dir: str) -> RankedGraph:
    return stored_graph(others.dialogue_graph, spark, sf_dir)


def vector_graph(spark, sf_dir: str) -> RankedGraph:
    return stored_graph(others.vector_graph, spark, sf_dir)


def listing(g: RankedGraph, scores: DataFrame, k: int | None = None) -> DataFrame:
    """(node_type, natural_key, score) of every scored node, rounded to DIGITS; k is the size of a top-k report, ties by id."""
    out = scores.select("node_id", F.round("score", DIGITS).alias("score")).join(g.nodes, "node_id")
    if k is not None:
        out = out.orderBy(F.desc("score"), "node_id").limit(k)
    return out.select("node_type", "natural_key", "score")


def members(g: RankedGraph) -> DataFrame:
    return g.nodes.select("node_type", "natural_key")


def sql_listing(ctes: str, scores: str, k: int | None = None, graph: str | None = None) -> str:
    """The same of a query of (node_id, score); graph: CTEs with n, the commerce graph's if not given."""
    tail = f"ORDER BY score DESC, node_id LIMIT {k}" if k is not None else ""
    return f"WITH {graph or oracle_ctes()}{', ' + ctes if ctes else ''}, fin AS (SELECT s.node_id, n.node_type, n.natural_key, round(s.score, {DIGITS}) AS score FROM ({scores}) s JOIN n ON n.node_id = s.node_id {tail}) SELECT node_type, natural_key, score FROM fin"


def sql_members(ids: str, ctes: str = "") -> str:
    return f"WITH {oracle_ctes()}{', ' + ctes if ctes else ''} SELECT node_type, natural_key FROM n WHERE node_id IN ({ids})"


def sql_has(term: str) -> str:
    return f"SELECT node_id FROM p WHERE term = '{term}'"


def sql_flow(seeds: str, rounds: int = ROUNDS, d: float = 0.85, edges: str = "e", name: str = "r", weights: str = "alpha / count(*) OVER (PARTITION BY src, edge_type)") -> str:
    """CTEs: a seed table (node_id, weight), weighted edges, and scores after each round; the last is {name}{rounds}."""
    out = [f"{name}_s AS ({seeds})", f"{name}_w AS MATERIALIZED (SELECT src, dst, {weights} AS w FROM {edges})", f"{name}0 AS (SELECT node_id, weight AS score FROM {name}_s)"]
    for i in range(rounds):
        out.append(f"{name}{i + 1} AS (SELECT node_id, sum(x) AS score FROM (SELECT w.dst AS node_id, {d} * r.score * w.w AS x FROM {name}{i} r JOIN {name}_w w ON r.node_id = w.src UNION ALL SELECT node_id, {1 - d} * weight FROM {name}_s) GROUP BY node_id)")
    return ", ".join(out)


def sql_even(ids: str) -> str:
    """Seeds of equal weight."""
    return f"SELECT node_id, 1.0 / count(*) OVER () AS weight FROM (SELECT DISTINCT node_id FROM ({ids}))"


def sql_over_max(table: str) -> str:
    return f"SELECT node_id, score / max(score) OVER () AS score FROM {table}"
