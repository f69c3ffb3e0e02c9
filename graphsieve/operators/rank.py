"""The rank operator: scores of an expression's terms in one job, put together along the expression."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.conditions import Attribute, Keywords
from graphsieve.graph import RankedGraph
from graphsieve.operators.combine import EPSILON, within_chain
from graphsieve.operators.flow import SeededFlow, max_normalised, seeded_flow, seeds_of_nodes


def expression_scores(g: RankedGraph, expr: Keywords, by, epsilon: float = EPSILON) -> DataFrame:
    """(node_id, score) for every node of g, never 0: OR adds, AND multiplies, NOT takes from 1."""
    words = expr.words
    by_term = by.term_scores(g, words)
    wide = by_term.groupBy("node_id").agg(*(F.max(F.when(F.col("term") == w, F.col("score"))).alias(f"s{i}") for i, w in enumerate(words)))
    # a node without a score for a term gets the ranker's own value for that, or the floor, not 0
    floor = F.lit(float(getattr(by, "floor", epsilon)))
    of = lambda w: F.coalesce(F.col(f"s{words.index(w)}"), floor)
    return g.nodes.select("node_id").join(wide, "node_id", "left").select("node_id", F.greatest(F.lit(epsilon), expr.tree.score(of)).alias("score"))


def rank_scores(g: RankedGraph, cond: Keywords | Attribute, by, epsilon: float = EPSILON, merge: bool = False) -> DataFrame:
    """What a rank filter scores g's nodes; the empty expression is the global flow, an attribute seeds a flow at its nodes with their incoming scores."""
    if isinstance(cond, Attribute):
        from graphsieve.operators.keep import ids_with_attribute

        flow = by if isinstance(by, SeededFlow) else SeededFlow()
        seeds = seeds_of_nodes(g.scored().join(ids_with_attribute(g, cond), "node_id", "left_semi"), weight="score")
        found = max_normalised(seeded_flow(g, seeds, **flow.how()).scores)
    elif cond.tree is None or merge:
        found = (by if isinstance(by, SeededFlow) else SeededFlow()).whole_scores(g, cond)
    else:
        return expression_scores(g, cond, by, epsilon)
    return g.nodes.select("node_id").join(found.select("node_id", "score"), "node_id", "left").select("node_id", F.greatest(F.lit(epsilon), F.coalesce("score", F.lit(epsilon))).alias("score"))


def rank(g: RankedGraph, cond: Keywords | Attribute, by, f="product", epsilon: float = EPSILON, merge: bool = False) -> RankedGraph:
    return within_chain(g, rank_scores(g, cond, by, epsilon, merge), f)
