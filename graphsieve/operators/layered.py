"""Authority flow on layered graphs: exact, by one pass of joins, and sampled, as a Bayesian network of visits."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.conditions import Keywords
from graphsieve.functions.scratch import settle, settle_counted
from graphsieve.functions.text import unit_hash
from graphsieve.graph import RankedGraph
from graphsieve.operators.flow import merged, seeds_of_terms
from graphsieve.operators.keep import ids_with_keywords
from graphsieve.operators.paths import LayeredGraph, layered_table


def layer_seeds(lg: LayeredGraph, g: RankedGraph, expr: Keywords | None, kind: str = "uniform", layer: int | str = 0) -> DataFrame:
    """(layer, node_id, weight), weights summing to 1: nodes of the first layer, or of every layer ('any'), that satisfy the expression; all of the first layer without one."""
    placed = lg.layers if layer == "any" else lg.layers.filter(F.col("layer") == layer)
    if expr is None or expr.tree is None:
        chosen = placed.withColumn("weight", F.lit(1.0))
    elif kind == "ir":
        chosen = placed.join(merged([seeds_of_terms(g, expr.words, "ir")]).select("node_id", "weight"), "node_id")
    else:
        chosen = placed.join(ids_with_keywords(g, expr), "node_id", "left_semi").withColumn("weight", F.lit(1.0))
    total = chosen.agg(F.sum("weight").alias("_all"))
    return chosen.join(F.broadcast(total)).select("layer", "node_id", (F.col("weight") / F.col("_all")).alias("weight"))


def layered_flow(lg: LayeredGraph, seeds: DataFrame) -> DataFrame:
    """(node_id, score) of the last layer: seed weights carried along every edge by its rate; depth - 1 joins and aggregates in one plan."""
    now = seeds.filter("layer = 0").select("node_id", F.col("weight").alias("score"))
    for i in range(lg.depth - 1):
        moved = now.withColumnRenamed("node_id", "src").join(lg.step(i, None), "src").select(F.col("dst").alias("node_id"), (F.col("score") * F.col("rate")).alias("score"))
        entered = seeds.filter(F.col("layer") == i + 1).select("node_id", F.col("weight").alias("score"))
        now = moved.unionByName(entered).groupBy("node_id").agg(F.sum("score").alias("score"))
    return now


def layered_flow_of_queries(lg: LayeredGraph, seeds: DataFrame) -> DataFrame:
    """(query, node_id, score): the same for many queries in one job; seeds (query, node_id, weight) lie on the first layer."""
    now = seeds.select("query", "node_id", F.col("weight").alias("score"))
    for i in range(lg.depth - 1):
        now = now.withColumnRenamed("node_id", "src").join(lg.step(i, None), "src").groupBy("query", F.col("dst").alias("node_id")).agg(F.sum(F.col("score") * F.col("rate")).alias("score"))
    return now


def conjunctive_seeds(lg: LayeredGraph, g: RankedGraph, queries: dict[str, list[str]]) -> DataFrame:
    """(query, node_id, weight): first-layer nodes that hold all words of a query, in one pass over the postings of all their words."""
    spark = g.nodes.sparkSession
    words = sorted({w for ws in queries.values() for w in ws})
    held = g.postings.filter(F.col("term").isin(*words)).join(lg.first(), "node_id", "left_semi").groupBy("node_id").agg(F.collect_set("term").alias("have"))
    asked = F.broadcast(spark.createDataFrame(list(queries.items()), "query string, want array<string>"))
    hit = held.join(asked, F.size(F.array_except("want", "have")) == 0).select("query", "node_id")
    total = hit.groupBy("query").agg(F.count(F.lit(1)).alias("_all"))
    return hit.join(F.broadcast(total), "query").select("query", "node_id", (F.lit(1.0) / F.col("_all")).alias("weight"))


def leading_to(lg: LayeredGraph, targets: DataFrame) -> LayeredGraph:
    """The part of a layered graph from which targets (node_id of the last layer) are reached."""
    ahead, parts, layers = targets.select("node_id"), [], []
    layers.append(ahead.select(F.lit(lg.depth - 1).alias("layer"), "node_id"))
    for i in range(lg.depth - 2, -1, -1):
        own = lg.step(i, None).join(ahead.withColumnRenamed("node_id", "dst"), "dst", "left_semi").select(F.lit(i).alias("layer"), "src", "dst", "rate")
        parts.append(own)
        ahead = own.select(F.col("src").alias("node_id")).distinct()
        layers.append(ahead.select(F.lit(i).alias("layer"), "node_id"))
    return layered_table(settle(reduce(DataFrame.unionByName, layers).distinct()), settle(reduce(DataFrame.unionByName, parts)), lg.depth)


@dataclass(frozen=True)
class Sampled:
    """Visits (sample, layer, node_id) of all samples, values (sample, node_id, p) of last-layer nodes: their conditional probability in each sample."""

    visits: DataFrame
    values: DataFrame
    clamped: DataFrame
    lg: LayeredGraph
    samples: int
    scale: float

    def estimate(self, upto: int | None = None) -> DataFrame:
        """(node_id, score): mean over the samples; a sample that does not reach a node counts as 0."""
        m = self.samples if upto is None else upto
        return self.values.filter(F.col("sample") <= m).groupBy("node_id").agg((F.sum("p") / F.lit(float(m * self.scale))).alias("score"))

    def frequency(self) -> DataFrame:
        """(node_id, score): how often last-layer nodes were visited themselves."""
        last = self.visits.filter(F.col("layer") == self.lg.depth - 1)
        return last.groupBy("node_id").agg((F.count(F.lit(1)) / F.lit(float(self.samples * self.scale))).alias("score"))

    def union_graph(self) -> LayeredGraph:
        """Nodes visited in any sample, and the edges between them."""
        nodes = self.visits.select("layer", "node_id").distinct()
        a, b = nodes.withColumnRenamed("node_id", "src"), nodes.select((F.col("layer") - 1).alias("layer"), F.col("node_id").alias("dst"))
        return layered_table(nodes, self.lg.edges.join(a, ["layer", "src"], "left_semi").join(b, ["layer", "dst"], "left_semi").select("layer", "src", "dst", "rate"), self.lg.depth)

    def progress(self) -> DataFrame:
        """(i, node_id, score) after each i = 1..samples, from the one table of values."""
        steps = self.values.sparkSession.range(1, self.samples + 1).select(F.col("id").cast("int").alias("i"))
        return self.values.join(F.broadcast(steps), F.col("sample") <= F.col("i")).groupBy("i", "node_id").agg((F.sum("p") / (F.col("i") * F.lit(float(self.scale)))).alias("score"))


def seed_scale(seeds: DataFrame) -> float:
    """The factor that makes the best seed certain to be visited: first-layer probabilities are scores of at most 1."""
    top = seeds.filter("layer = 0").agg(F.max("weight")).first()[0]
    return 1.0 / top if top else 1.0


def unclamped_scale(seeds: DataFrame, lg: LayeredGraph) -> float:
    """A factor at which no probability can be above 1: the best seed times the largest sum of rates into a node of each layer, where that is above 1.  One aggregate for each layer."""
    bound = 1.0 / seed_scale(seeds)
    for i in range(lg.depth - 1):
        into = lg.step(i, None).groupBy("dst").agg(F.sum("rate").alias("r")).agg(F.max("r")).first()[0]
        bound *= max(1.0, into or 0.0)
    return 1.0 / bound


def sampled_flow(lg: LayeredGraph, seeds: DataFrame, samples: int, seed: int = 42, scale: float | str = "auto", prune_to: DataFrame | None = None) -> Sampled:
    """All samples in one job, layer by layer: a node is visited when its uniform number is below the summed rates of its visited parents, at most 1.

    Only edges of visited nodes are read.  The uniform numbers are hashes of (seed, sample, layer, node), so a lost
    task draws the same again.  scale multiplies the seeds and divides the estimates: a number, 'auto' (seed_scale)
    or 'unclamped' (unclamped_scale).  prune_to keeps only what leads to those last-layer nodes.
    """
    lg = leading_to(lg, prune_to) if prune_to is not None else lg
    if scale == "auto":
        c = seed_scale(seeds)
    else:
        c = unclamped_scale(seeds, lg) if scale == "unclamped" else float(scale)
    first = seeds.filter("layer = 0").select(F.lit("").alias("query"), "node_id", F.least(F.lit(1.0), F.col("weight") * c).alias("p"))
    if prune_to is not None:
        first = first.join(lg.first(), "node_id", "left_semi")
    visits, values, clamped = direct_samples(lg, first, samples, seed)
    return Sampled(visits.drop("query"), values.drop("query"), clamped.drop("query"), lg, samples, c)


def direct_samples(lg: LayeredGraph, first: DataFrame, samples: int, seed: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Visits (query, sample, layer, node_id), values (query, sample, node_id, p) of the last layer, and the visits whose sum of rates was above 1, for many queries in one job; first: (query, node_id, p)."""
    spark = lg.layers.sparkSession
    runs = F.broadcast(spark.range(1, samples + 1).select(F.col("id").cast("int").alias("sample")))
    u = unit_hash(seed, F.col("sample"), F.col("layer"), F.col("node_id"))
    # a layer's visits are settled: the next layer, and what is asked about visits, read them again; those of the first
    # layer are each seed once for every sample, which files hardly show
    values = first.join(runs).select("query", "sample", F.lit(0).alias("layer"), "node_id", "p")
    on = settle_counted(values.filter(u < F.col("p")))
    visits, clamped = [on.select("query", "sample", "layer", "node_id")], []
    for i in range(1, lg.depth):
        out = lg.step(i - 1, on.select("node_id").distinct())
        reach = on.select("query", "sample", F.col("node_id").alias("src")).join(out, "src").groupBy("query", "sample", F.col("dst").alias("node_id")).agg(F.sum("rate").alias("raw"))
        values = settle_counted(reach.select("query", "sample", F.lit(i).alias("layer"), "node_id", "raw", F.least(F.lit(1.0), "raw").alias("p")))
        clamped.append(values.filter("raw > 1").select("query", "sample", "layer", "node_id"))
        on = values.filter(u < F.col("p"))
        visits.append(on.select("query", "sample", "layer", "node_id"))
    none = visits[0].filter("false")
    return reduce(DataFrame.unionByName, visits), values.select("query", "sample", "node_id", "p"), reduce(DataFrame.unionByName, clamped, none)


def union_flow(s: Sampled, seeds: DataFrame) -> DataFrame:
    """Exact layered flow on the union of the samples."""
    return layered_flow(s.union_graph(), seeds.join(s.visits.select("layer", "node_id").distinct(), ["layer", "node_id"], "left_semi"))


def node_sample_flow(lg: LayeredGraph, seeds: DataFrame, share: float, seed: int = 42) -> DataFrame:
    """Ablation: exact flow on uniformly chosen edges, divided by the chance that all edges of a walk are chosen."""
    kept = lg.edges.filter(unit_hash(seed, F.col("layer"), F.col("src"), F.col("dst")) < share)
    flow = layered_flow(layered_table(lg.layers, kept, lg.depth), seeds)
    return flow.select("node_id", (F.col("score") / F.lit(share ** (lg.depth - 1))).alias("score"))


def samples_needed(error: float, confidence: float, mean: float | None = None) -> int:
    """Samples for an error of at most `error` with at least `confidence`: additive, or relative to a least mean."""
    if not 0 < error or not 0 < confidence < 1:
        raise ValueError("error must be above 0 and confidence between 0 and 1")
    tail = math.log(2 / (1 - confidence))
    return math.ceil(tail / (2 * error**2) if mean is None else 3 * tail / (error**2 * mean))
