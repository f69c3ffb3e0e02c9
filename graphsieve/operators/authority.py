"""Precomputed authority: flow scores of many terms, kept above a threshold, and their lookup by a first rank filter."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.scratch import settle
from graphsieve.graph import RankedGraph
from graphsieve.operators.combine import EPSILON
from graphsieve.operators.flow import SeededFlow


def frequent_terms(g: RankedGraph, least: int) -> DataFrame:
    return g.postings.groupBy("term").agg(F.count(F.lit(1)).alias("df")).filter(F.col("df") >= least).select("term")


def build_authority_index(g: RankedGraph, terms: list[str], threshold: float = 1e-3, by: SeededFlow | None = None, batch: int = 64) -> DataFrame:
    """(term, node_id, score) of scores above threshold; terms go through the flow in batches, one job each."""
    if not g.whole:
        raise ValueError("an index is built on the whole graph")
    by, out = by or SeededFlow(), None
    for a in range(0, len(terms), batch):
        part = settle(by.term_scores(g, terms[a : a + batch]).filter(F.col("score") > threshold))
        out = part if out is None else out.unionByName(part)
    if out is None:
        raise ValueError("no terms to index")
    return out


def write_index(index: DataFrame, table: str, buckets: int = 64) -> None:
    """As a table bucketed and sorted by term, so that a lookup reads one bucket and in it few row groups."""
    index.write.bucketBy(buckets, "term").sortBy("term", "node_id").mode("overwrite").saveAsTable(table)


def inverted_index(g: RankedGraph, table: str, buckets: int = 64) -> None:
    """The postings in the same layout: the keyword index."""
    g.postings.write.bucketBy(buckets, "term").sortBy("term", "node_id").mode("overwrite").saveAsTable(table)


def combined_lookup(index: DataFrame, weights: dict[str, float]) -> DataFrame:
    """(node_id, score): flow is linear in its seeds, so a weighted mix of seed sets is the mix of their vectors."""
    mix = F.lit(0.0)
    for t, w in weights.items():
        mix = F.when(F.col("term") == t, F.col("score") * w).otherwise(mix)
    return index.filter(F.col("term").isin(*weights)).groupBy("node_id").agg(F.sum(mix).alias("score"))


@dataclass(frozen=True)
class IndexedFlow:
    """Rank by lookup.  Only for the first filter of a chain: any keep filter changes the graph and with it the scores."""

    index: DataFrame
    uses_graph: bool = True

    def term_scores(self, g: RankedGraph, terms: list[str]) -> DataFrame:
        if not g.whole:
            raise ValueError("the index holds scores of the whole graph; a keep filter came before")
        return self.index.filter(F.col("term").isin(*terms)).select("term", "node_id", F.greatest("score", F.lit(EPSILON)).alias("score"))
