"""Combining scores, normalising them, and the floor that keeps rank filters from pruning."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsieve.graph import RankedGraph

EPSILON = 1e-9


@dataclass(frozen=True)
class WeightedSum:
    first: float
    second: float

    def __call__(self, a: Column, b: Column) -> Column:
        return self.first * a + self.second * b


COMBINERS: dict[str, Callable[[Column, Column], Column]] = {
    "product": lambda a, b: a * b,
    "sum": lambda a, b: a + b,
    "min": F.least,
    "max": F.greatest,
    "mean": lambda a, b: (a + b) / 2,
}
NEUTRAL = {"product": 1.0, "sum": 0.0, "min": float("inf"), "max": 0.0}


def combiner(f) -> Callable[[Column, Column], Column]:
    if callable(f):
        return f
    if f not in COMBINERS:
        raise ValueError(f"no combiner {f!r}; there are {sorted(COMBINERS)}")
    return COMBINERS[f]


def combine_scores(a: DataFrame, b: DataFrame, f, missing: str = "zero") -> DataFrame:
    """(node_id, score) over the union of two score tables; scores of 0 or less go.  missing: 'zero', or 'neutral' for f's neutral element."""
    if missing not in ("zero", "neutral") or missing == "neutral" and f not in NEUTRAL:
        raise ValueError(f"missing={missing!r} does not go with {f!r}")
    gap = F.lit(0.0 if missing == "zero" else NEUTRAL[f])
    x, y = a.select("node_id", F.col("score").alias("x")), b.select("node_id", F.col("score").alias("y"))
    out = x.join(y, "node_id", "full_outer").select("node_id", combiner(f)(F.coalesce("x", gap), F.coalesce("y", gap)).alias("score"))
    return out.filter("score > 0")


def combine(g1: RankedGraph, g2: RankedGraph, f, missing: str = "zero") -> RankedGraph:
    """Node-wise f over the union of two graphs of one type graph; edges of either with both ends kept."""
    scores = combine_scores(g1.scored(), g2.scored(), f, missing)
    nodes = g1.nodes.unionByName(g2.nodes).distinct().join(scores, "node_id", "left_semi")
    return replace(g1, nodes=nodes, base_edges=g1.edges.unionByName(g2.edges).distinct(), loose=True, live_types=None, whole=g1.whole and g2.whole, scores=scores)


def within_chain(g: RankedGraph, ranked: DataFrame, f) -> RankedGraph:
    """g with its scores combined with a rank filter's; both have g's nodes, so the graph stays as it is."""
    both = g.scored().select("node_id", F.col("score").alias("x")).join(ranked.select("node_id", F.col("score").alias("y")), "node_id", "left")
    return replace(g, scores=both.select("node_id", combiner(f)(F.col("x"), F.coalesce("y", F.lit(EPSILON))).alias("score")))


def normalised(scores: DataFrame, norm: str = "max", epsilon: float = EPSILON) -> DataFrame:
    """Scores into [0, 1] by one global aggregate of one row: 'max', 'sum', or 'minmax' with a floor of epsilon."""
    if norm not in ("max", "sum", "minmax"):
        raise ValueError(f"norm must be max, sum or minmax, not {norm!r}")
    total = scores.agg(F.max("score").alias("_hi"), F.min("score").alias("_lo"), F.sum("score").alias("_sum"))
    new = {
        "max": F.when(F.col("_hi") > 0, F.col("score") / F.col("_hi")).otherwise(F.col("score")),
        "sum": F.when(F.col("_sum") > 0, F.col("score") / F.col("_sum")).otherwise(F.col("score")),
        "minmax": F.when(F.col("_hi") > F.col("_lo"), F.greatest(F.lit(epsilon), (F.col("score") - F.col("_lo")) / (F.col("_hi") - F.col("_lo")))).otherwise(F.lit(1.0)),
    }[norm]
    return scores.join(F.broadcast(total)).select("node_id", new.alias("score"))
