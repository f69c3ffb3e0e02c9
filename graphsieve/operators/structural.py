"""Rank functions by the shape around the seeds: path counts, least distance, keyword proximity."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.scratch import settle
from graphsieve.graph import RankedGraph


def term_nodes(g: RankedGraph, terms: list[str]) -> DataFrame:
    return g.postings.filter(F.col("term").isin(*terms)).select("term", "node_id").distinct().join(g.nodes.select("node_id"), "node_id", "left_semi")


def distances(g: RankedGraph, terms: list[str], max_hops: int) -> DataFrame:
    """(term, node_id, hops) from the nearest node that holds the term, along edges, all terms in one job; no further than max_hops."""
    edges = g.edges.select("src", "dst").distinct()
    ring = seen = settle(term_nodes(g, terms).withColumn("hops", F.lit(0)))
    for h in range(1, max_hops + 1):
        ahead = ring.select("term", F.col("node_id").alias("src")).join(edges, "src").select("term", F.col("dst").alias("node_id")).distinct()
        ring = settle(ahead.join(seen.select("term", "node_id"), ["term", "node_id"], "left_anti").withColumn("hops", F.lit(h)))
        if ring.isEmpty():
            break
        seen = seen.unionByName(ring)
    return seen


def walk_counts(g: RankedGraph, terms: list[str], max_len: int) -> DataFrame:
    """(term, node_id, walks): walks of 0 to max_len edges from nodes that hold the term."""
    edges = g.edges.select("src", "dst").distinct()
    now = term_nodes(g, terms).withColumn("walks", F.lit(1.0))
    total = now
    for _ in range(max_len):
        now = now.withColumnRenamed("node_id", "src").join(edges, "src").groupBy("term", F.col("dst").alias("node_id")).agg(F.sum("walks").alias("walks"))
        total = total.unionByName(now)
    return total.groupBy("term", "node_id").agg(F.sum("walks").alias("walks"))


@dataclass(frozen=True)
class PathCount:
    max_len: int = 3
    uses_graph: bool = True

    def term_scores(self, g: RankedGraph, terms: list[str]) -> DataFrame:
        counts = walk_counts(g, terms, self.max_len)
        top = counts.groupBy("term").agg(F.max("walks").alias("_hi"))
        return counts.join(F.broadcast(top), "term").select("term", "node_id", (F.col("walks") / F.col("_hi")).alias("score"))


@dataclass(frozen=True)
class MinDistance:
    max_hops: int = 3
    uses_graph: bool = True

    def term_scores(self, g: RankedGraph, terms: list[str]) -> DataFrame:
        return distances(g, terms, self.max_hops).select("term", "node_id", (1.0 / (1.0 + F.col("hops"))).alias("score"))


@dataclass(frozen=True)
class Proximity:
    """decay ** distance to each term; the terms of an OR add up in the expression."""

    decay: float = 0.5
    max_hops: int = 3
    uses_graph: bool = True

    def term_scores(self, g: RankedGraph, terms: list[str]) -> DataFrame:
        return distances(g, terms, self.max_hops).select("term", "node_id", F.pow(F.lit(self.decay), F.col("hops")).alias("score"))
