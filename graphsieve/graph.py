"""Ranked graphs: a typed data graph with scores.  Every operator takes one and gives one; nothing runs before an action."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.sources.schema import TypeGraph


@dataclass(frozen=True)
class RankedGraph:
    """nodes (node_id, node_type, natural_key), edges (src, dst, edge_type, mult), postings (term, node_id, tf), attrs by
    type (node_id and columns), scores (node_id, score) or None for unit scores.

    After keep filters `base_edges` still holds all edges and `loose` is true; `edges` then are the induced ones, which
    are joined only where an operator reads them.
    """

    types: TypeGraph
    nodes: DataFrame
    base_edges: DataFrame
    postings: DataFrame
    attrs: dict[str, DataFrame] = field(default_factory=dict)
    scores: DataFrame | None = None
    loose: bool = False
    whole: bool = True  # no keep filter has been applied
    live_types: frozenset | None = None

    @property
    def edges(self) -> DataFrame:
        if not self.loose:
            return self.base_edges
        found = self.base_edges
        if self.live_types is not None:
            found = found.filter(F.col("edge_type").isin(*self.types.within(self.live_types)))
        ids = self.nodes.select("node_id")
        return found.join(ids.withColumnRenamed("node_id", "src"), "src", "left_semi").join(ids.withColumnRenamed("node_id", "dst"), "dst", "left_semi")

    def restrict(self, kept: DataFrame, anti: bool = False, live_types: frozenset | None = None) -> RankedGraph:
        """The sub-graph of the nodes in kept (node_id), or of the others."""
        how = "left_anti" if anti else "left_semi"
        ids = kept.select("node_id")
        scores = None if self.scores is None else self.scores.join(ids, "node_id", how)
        types = live_types if self.live_types is None else self.live_types if live_types is None else self.live_types & live_types
        return replace(self, nodes=self.nodes.join(ids, "node_id", how), scores=scores, loose=True, whole=False, live_types=types)

    def filter_nodes(self, condition, live_types: frozenset | None = None) -> RankedGraph:
        """The same by a condition on the node columns, which reaches the scan of the nodes."""
        nodes = self.nodes.filter(condition)
        scores = None if self.scores is None else self.scores.join(nodes.select("node_id"), "node_id", "left_semi")
        types = live_types if self.live_types is None else self.live_types if live_types is None else self.live_types & live_types
        return replace(self, nodes=nodes, scores=scores, loose=True, whole=False, live_types=types)

    def settled(self, settle) -> RankedGraph:
        """The induced edges and nodes written once, for operators that read them again and again."""
        return replace(self, nodes=settle(self.nodes), base_edges=settle(self.edges), loose=False)

    def with_scores(self, scores: DataFrame | str) -> RankedGraph:
        if isinstance(scores, str):
            if scores == "unit":
                return replace(self, scores=None)
            if scores != "global":
                raise ValueError(f"scores are 'unit', 'global' or a table, not {scores!r}")
            from graphsieve.operators.flow import global_flow, max_normalised

            scores = max_normalised(global_flow(self).scores)
        return replace(self, scores=scores.select("node_id", F.col("score").cast("double").alias("score")))

    def scored(self) -> DataFrame:
        """nodes with score; 1 where there is none."""
        if self.scores is None:
            return self.nodes.withColumn("score", F.lit(1.0))
        return self.nodes.join(self.scores, "node_id", "left").withColumn("score", F.coalesce("score", F.lit(1.0)))

    def ranked(self) -> DataFrame:
        return self.scored().select("node_id", "node_type", "natural_key", "score")

    def top(self, k: int | None = None) -> DataFrame:
        """Nodes by falling score, ties by id; k is the size of a top-k report."""
        out = self.ranked().orderBy(F.desc("score"), F.asc("node_id"))
        return out if k is None else out.limit(k)

    def create_views(self, prefix: str) -> None:
        """Temporary views, for SQL around filters."""
        for name, df in (("nodes", self.ranked()), ("edges", self.edges), ("postings", self.postings)):
            df.createOrReplaceTempView(f"{prefix}_{name}")
