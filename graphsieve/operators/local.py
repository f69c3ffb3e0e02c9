"""Rank functions that look at single nodes: containment, text relevance, and a user's own."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.graph import RankedGraph

K1, B = 1.2, 0.75


def ir_scores(g: RankedGraph, terms: list[str], kind: str = "bm25") -> DataFrame:
    """(term, node_id, score) over g's nodes that hold a term; frequencies, lengths and counts are those of g's nodes with words."""
    here = g.postings.join(g.nodes.select("node_id"), "node_id", "left_semi") if not g.whole else g.postings
    length = here.groupBy("node_id").agg(F.sum("tf").alias("len"))
    size = length.agg(F.count(F.lit(1)).alias("docs"), F.avg("len").alias("mean_len"))
    held = here.filter(F.col("term").isin(*terms))
    df = held.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    row = held.join(length, "node_id").join(F.broadcast(df), "term").join(F.broadcast(size))
    if kind == "bm25":
        idf = F.log(1 + (F.col("docs") - F.col("df") + 0.5) / (F.col("df") + 0.5))
        score = idf * F.col("tf") * (K1 + 1) / (F.col("tf") + K1 * (1 - B + B * F.col("len") / F.col("mean_len")))
    elif kind == "tfidf":
        score = F.col("tf") / F.col("len") * F.log(1 + F.col("docs") / F.col("df"))
    else:
        raise ValueError(f"kind must be bm25 or tfidf, not {kind!r}")
    return row.select("term", "node_id", score.alias("score"))


@dataclass(frozen=True)
class ContainsStep:
    """`hit` where the node holds the term, `miss` elsewhere.  Only hits are rows: an expression reads `floor` where a node has no score for a term."""

    hit: float = 1.0
    miss: float = 0.5
    uses_graph: bool = False

    @property
    def floor(self) -> float:
        return self.miss

    def term_scores(self, g: RankedGraph, terms: list[str]) -> DataFrame:
        return g.postings.filter(F.col("term").isin(*terms)).select("term", "node_id", F.lit(self.hit).alias("score"))


@dataclass(frozen=True)
class IRScore:
    kind: str = "bm25"
    uses_graph: bool = True  # counts are those of the graph given

    def term_scores(self, g: RankedGraph, terms: list[str]) -> DataFrame:
        from graphsieve.operators.flow import max_normalised

        return max_normalised(ir_scores(g, terms, self.kind))


@dataclass(frozen=True)
class Custom:
    """fn(graph, term) -> (node_id, score) with scores in (0, 1], whatever scores the graph comes with."""

    fn: Callable[[RankedGraph, str], DataFrame]
    uses_graph: bool = True

    def term_scores(self, g: RankedGraph, terms: list[str]) -> DataFrame:
        out = None
        for t in terms:
            part = self.fn(g, t).select(F.lit(t).alias("term"), "node_id", F.col("score").cast("double").alias("score"))
            out = part if out is None else out.unionByName(part)
        return out
