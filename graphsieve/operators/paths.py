"""Path expressions: nodes on matching walks by forward and backward semi-joins, and the layered graph of a fixed path.

No walk is ever a row: a step keeps the set of nodes that some walk reaches (forward) and that some walk leaves to the
end (backward).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.conditions import Attribute, Path, Step
from graphsieve.functions.scratch import settle, settle_counted
from graphsieve.graph import RankedGraph
from graphsieve.operators.keep import ids_with_attribute, ids_with_keywords


def matches(g: RankedGraph, step: Step) -> DataFrame:
    """(node_id) of the nodes that a step allows."""
    unknown = (step.types or frozenset()) - set(g.types.nodes)
    if unknown:
        raise ValueError(f"no such node types: {sorted(unknown)}")
    ids = (g.nodes if step.types is None else g.nodes.filter(F.col("node_type").isin(*sorted(step.types)))).select("node_id")
    for c in step.conditions:
        ids = ids.join(ids_with_attribute(g, c) if isinstance(c, Attribute) else ids_with_keywords(g, c), "node_id", "left_semi")
    return ids


def succeeded(ids: DataFrame, edges: DataFrame, back: bool = False) -> DataFrame:
    """(node_id) one edge further (or before)."""
    a, b = ("dst", "src") if back else ("src", "dst")
    return edges.join(ids.select(F.col("node_id").alias(a)), a, "left_semi").select(F.col(b).alias("node_id")).distinct()


def reached(ids: DataFrame, edges: DataFrame, back: bool = False, max_hops: int | None = None) -> DataFrame:
    """(node_id) over one or more edges, breadth first; each ring is looked for among nodes not seen before."""
    seen, ring, hops = None, ids, 0
    while max_hops is None or hops < max_hops:
        ring = succeeded(ring, edges, back)
        if seen is not None:
            ring = ring.join(seen, "node_id", "left_anti")
        ring = settle(ring)
        if ring.isEmpty():
            break
        seen = ring if seen is None else seen.unionByName(ring)
        hops += 1
    return ids.filter("false") if seen is None else seen


def allowed_edges(g: RankedGraph, a: Step, b: Step) -> DataFrame:
    """Edges between the types of two steps; a pair of steps without such an edge type gives none."""
    every = frozenset(g.types.nodes)
    names = [e.name for e in g.types.edges if e.src in (a.types or every) and e.dst in (b.types or every)]
    return g.edges.filter(F.col("edge_type").isin(*names)) if names else g.edges.filter("false")


def step_members(g: RankedGraph, p: Path, max_hops: int | None = None, settled: bool = False) -> tuple[list[DataFrame], list[DataFrame]]:
    """Nodes of each step on matching walks, and for each far step the nodes between.  settled: each step's set is written once, for callers that read it again."""
    edges = [None, *(g.edges if b.far else allowed_edges(g, a, b) for a, b in zip(p.steps, p.steps[1:], strict=False))]
    ahead = [matches(g, p.steps[0])]
    for s, e in zip(p.steps[1:], edges[1:], strict=True):
        wave = reached(ahead[-1], e, max_hops=max_hops) if s.far else succeeded(ahead[-1], e)
        ahead.append(settle_counted(wave.join(matches(g, s), "node_id", "left_semi")) if settled else wave.join(matches(g, s), "node_id", "left_semi"))
    members, between = [ahead[-1]], []
    for i in range(len(p.steps) - 1, 0, -1):
        if p.steps[i].far:
            before = reached(members[0], edges[i], back=True, max_hops=max_hops)
            between.append(reached(ahead[i - 1], edges[i], max_hops=max_hops).join(before, "node_id", "left_semi"))
        else:
            before = succeeded(members[0], edges[i], back=True)
        now = ahead[i - 1].join(before, "node_id", "left_semi")
        members.insert(0, settle_counted(now) if settled else now)
    return members, between


def path_members(g: RankedGraph, p: Path, max_hops: int | None = None) -> DataFrame:
    members, between = step_members(g, p, max_hops)
    chosen = [members[i] for i in p.targets] or members + between
    return reduce(DataFrame.unionByName, chosen).distinct()


def path_index(g: RankedGraph, p: Path) -> DataFrame:
    """(step, node_id) of a fixed path, to be stored and given to keep_path as its index."""
    members, _ = step_members(g, p)
    return reduce(DataFrame.unionByName, [m.select(F.lit(i).alias("step"), "node_id") for i, m in enumerate(members)])


@dataclass(frozen=True)
class LayeredGraph:
    """layers (layer, node_id), and step(i, sources): edges (src, dst, rate) from layer i to the next, of all its nodes or of sources (node_id) alone, which is all that is then read."""

    layers: DataFrame
    step: Callable[[int, DataFrame | None], DataFrame]
    depth: int

    @property
    def edges(self) -> DataFrame:
        """(layer, src, dst, rate) of all layers."""
        parts = [self.step(i, None).select(F.lit(i).alias("layer"), "src", "dst", "rate") for i in range(self.depth - 1)]
        if not parts:
            return self.layers.select("layer", F.col("node_id").alias("src"), F.col("node_id").alias("dst"), F.lit(0.0).alias("rate")).filter("false")
        return reduce(DataFrame.unionByName, parts)

    def first(self) -> DataFrame:
        return self.layers.filter("layer = 0").select("node_id")

    def last(self) -> DataFrame:
        return self.layers.filter(F.col("layer") == self.depth - 1).select("node_id")

    def settled(self) -> LayeredGraph:
        """With its edges written once, for callers that go over them many times."""
        return layered_table(self.layers, settle_counted(self.edges), self.depth)


def layered_table(layers: DataFrame, edges: DataFrame, depth: int) -> LayeredGraph:
    """The layered graph of a table of edges (layer, src, dst, rate)."""

    def step(i: int, sources: DataFrame | None) -> DataFrame:
        own = edges.filter(F.col("layer") == i).select("src", "dst", "rate")
        return own if sources is None else own.join(sources.select(F.col("node_id").alias("src")), "src", "left_semi")

    return LayeredGraph(layers, step, depth)


def unroll(g: RankedGraph, p: Path, rates: dict[str, float] | None = None) -> LayeredGraph:
    """The layered graph of a fixed path.  An edge's rate is its type's rate over the number of the source's edges of that type in g.

    The steps' nodes are settled; edges are weighed when a layer is asked for, by the degrees of the sources asked
    for, and only edges of the types that the two steps allow are read.
    """
    from graphsieve.operators.flow import weighted_edges

    if not p.fixed:
        raise ValueError("a layered graph needs a path without //")
    members, _ = step_members(g, p, settled=True)
    layers = reduce(DataFrame.unionByName, [m.select(F.lit(i).alias("layer"), "node_id") for i, m in enumerate(members)])

    def step(i: int, sources: DataFrame | None) -> DataFrame:
        own = allowed_edges(g, p.steps[i], p.steps[i + 1])
        own = own.join((members[i] if sources is None else sources).select(F.col("node_id").alias("src")), "src", "left_semi")
        weighted = weighted_edges(replace(g, base_edges=own, loose=False), rates)
        kept = weighted.join(members[i + 1].withColumnRenamed("node_id", "dst"), "dst", "left_semi")
        return kept.groupBy("src", "dst").agg(F.sum("w").alias("rate"))

    return LayeredGraph(layers, step, len(p.steps))
