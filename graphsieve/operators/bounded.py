"""Radius-bounded flow: seeded flow on what lies within M steps of the seeds, for growing M, each started from the last.

Only edges that leave a node inside are ever touched: each step scans for the edges of the nodes that are new, weighs
them by those nodes' own degrees and keeps them.  So a radius costs what lies inside it.  Many queries, each with a
graph of its own, are one job: then every table is keyed by term, and `kept` says which nodes a term's graph has.

`all_radii` is for comparing radii: a fixed number of rounds for every radius and query at once, queries of the same
graph beside each other as columns of one row, so that an edge is read once a round whatever the number of queries.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce
from operator import or_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.scratch import settle
from graphsieve.graph import RankedGraph
from graphsieve.operators.flow import DAMPING, iterate, place, Placed


@dataclass(frozen=True)
class RadiusAnswer:
    radius: int | None
    scores: DataFrame
    inside: DataFrame
    edges: DataFrame
    rounds: int
    seconds: float  # since the first answer was asked for
    closed: bool  # no new node was found: the closure of the seeds
    touched: int  # edges that have been looked at

    def sizes(self) -> tuple[int, int]:
        return self.inside.count(), self.edges.count()

    def sizes_by_term(self) -> DataFrame:
        """(term, nodes, edges) of the sub-graphs, where each term has its own."""
        n = self.inside.groupBy("term").agg(F.count(F.lit(1)).alias("nodes"))
        return n.join(self.edges.groupBy("term").agg(F.count(F.lit(1)).alias("edges")), "term", "left").withColumn("edges", F.coalesce("edges", F.lit(0)))


def bounded_flow(
    g: RankedGraph,
    seeds: DataFrame,
    max_radius: int | None = None,
    first: int = 1,
    full_degree: bool = True,
    warm: bool = True,
    stop: Callable[[RadiusAnswer, RadiusAnswer | None], bool] | None = None,
    rates: dict[str, float] | None = None,
    by_mult: bool = False,
    kept: DataFrame | None = None,
    **how,
) -> Iterator[RadiusAnswer]:
    """Answers for M = first, first + 1, ... until max_radius, until no node is new, or until stop(answer, last answer) is true.

    M = 1 is the graph induced on the seeds; each further step adds the nodes one edge beyond.  full_degree: an edge
    gets the weight that it has in g; else rates are shared among the edges inside the radius alone.  kept (term,
    node_id): each term has its own graph, g's nodes in kept, and degrees are those in it.  Terms whose closure is
    reached keep their scores; the answers go on while any term finds new nodes.
    """
    began, spark = time.time(), g.nodes.sparkSession
    own = ["term"] if kept is not None else []
    alpha = F.broadcast(spark.createDataFrame(sorted(g.types.rates(rates).items()), "edge_type string, alpha double"))
    one = F.col("mult") if by_mult else F.lit(1)
    seeds = settle(seeds.select("term", "node_id", "weight"))
    inside = ring = settle(seeds.select(*own, "node_id").distinct())
    fresh: list[DataFrame] = []
    last, radius = None, 1
    while True:
        out = g.edges.join(ring.withColumnRenamed("node_id", "src"), "src", "inner" if own else "left_semi")
        if kept is not None:
            out = out.join(kept.select("term", F.col("node_id").alias("dst")), ["term", "dst"], "left_semi")
        out = out.join(alpha, "edge_type").withColumn("mult", one)
        if full_degree:  # all edges of the nodes that are new are here, so degrees are too
            out = settle(out)
            total = out.groupBy(*own, "src", "edge_type").agg(F.sum("mult").alias("out"))
            out = out.join(total, [*own, "src", "edge_type"]).withColumn("w", F.col("alpha") * F.col("mult") / F.col("out"))
        fresh.append(settle(out.select(*own, "src", "dst", *(["w"] if full_degree else ["edge_type", "alpha", "mult"]))))
        ahead = fresh[-1].select(*own, F.col("dst").alias("node_id")).distinct().join(inside, [*own, "node_id"], "left_anti")
        if radius >= first or radius == max_radius:
            touching = fresh[0]
            for f in fresh[1:]:
                touching = touching.unionByName(f)
            sub = touching.join(inside.withColumnRenamed("node_id", "dst"), [*own, "dst"], "left_semi")
            if not full_degree:
                total = sub.groupBy(*own, "src", "edge_type").agg(F.sum("mult").alias("out"))
                sub = sub.join(total, [*own, "src", "edge_type"]).withColumn("w", F.col("alpha") * F.col("mult") / F.col("out"))
            sub = settle(sub.select(*own, "src", "dst", "w"))
            placed = place(sub)
            try:
                found = iterate(placed, seeds, init=last.scores if warm and last is not None else None, **how)
            finally:
                placed.release()
            wanted = max_radius is None or radius < max_radius
            ahead = settle(ahead) if wanted else ahead
            closed = ahead.isEmpty()
            answer = RadiusAnswer(radius, found.scores, inside, sub, found.rounds, time.time() - began, closed, touching.count())
            yield answer
            if closed or not wanted or stop is not None and stop(answer, last):
                return
            last = answer
        else:
            ahead = settle(ahead)
            if ahead.isEmpty():  # the closure lies below the first radius asked for
                first = radius
                fresh.pop()
                continue
        ring, radius = ahead, radius + 1
        inside = settle(inside.unionByName(ring))


def rho_below(theta: float, k: int) -> Callable[[RadiusAnswer, RadiusAnswer | None], bool]:
    """Stop when the top k of two radii in a row differ by a rank distance below theta."""

    def stop(now: RadiusAnswer, before: RadiusAnswer | None) -> bool:
        from graphsieve.measures import topk_rho

        return before is not None and topk_rho(now.scores, before.scores, k) < theta

    return stop


def fixed_radius(g: RankedGraph, seeds: DataFrame, radius: int, **how) -> DataFrame:
    """(term, node_id, score) for one M alone, without the answers for smaller ones."""
    return next(bounded_flow(g, seeds, radius, first=radius, **how)).scores


def marked_flow(placed: Placed, seeds: DataFrame, inside: DataFrame, **how) -> DataFrame:
    """(term, node_id, score) of the flow among marked nodes (node_id), without making their sub-graph: edges placed once for the whole graph serve every set of marks."""
    return iterate(placed, seeds, within=inside.select("node_id").distinct(), **how).scores


# every radius at once


def ring_by_ring(placed: Placed, state: DataFrame, slots: int, level: int) -> DataFrame:
    """state (graph, node_id, l0, i0, l1, i1, ...) with the levels above `level` found, breadth first to the closure: l is the least radius that holds the node, i the number of edges that lead to it from the level before."""
    kept = [c for c in state.columns if c not in ("graph", "node_id")]
    while True:
        ring = state.filter(reduce(or_, (F.col(f"l{s}") == level for s in range(slots))))
        if ring.isEmpty():
            return state
        out, on = placed.spread(ring.select("graph", F.col("node_id").alias("src"), *(F.when(F.col(f"l{s}") == level, 1).alias(f"n{s}") for s in range(slots))))
        moved = out.join(placed.edges, on).groupBy("graph", F.col("dst").alias("node_id")).agg(*(F.count(f"n{s}").alias(f"n{s}") for s in range(slots)))
        both = moved.unionByName(state, allowMissingColumns=True).groupBy("graph", "node_id").agg(*(F.max(c).alias(c) for c in kept), *(F.max(f"n{s}").alias(f"n{s}") for s in range(slots)))
        state, level = settle(both.withColumns(_levels(slots, level + 1)).select("graph", "node_id", *kept)), level + 1


def _levels(slots: int, level: int) -> dict:
    """Nodes met for the first time (no level, n edges lead to them) get this level; the two columns of a slot change together."""
    new = {}
    for s in range(slots):
        first = F.col(f"l{s}").isNull() & (F.col(f"n{s}") > 0)
        new |= {f"l{s}": F.when(first, level).otherwise(F.col(f"l{s}")), f"i{s}": F.when(first, F.col(f"n{s}")).otherwise(F.col(f"i{s}"))}
    return new


def seed_state(seeds: DataFrame, slots: int) -> DataFrame:
    """(graph, node_id, w0, l0, i0, ...) of seeds (graph, slot, node_id, weight): seeds are level 1."""
    wide = seeds.groupBy("graph", "node_id").agg(*(F.max(F.when(F.col("slot") == s, F.col("weight"))).alias(f"w{s}") for s in range(slots)))
    has = lambda s, v: F.when(F.col(f"w{s}").isNotNull(), v)
    return settle(wide.select("*", *(has(s, 1).alias(f"l{s}") for s in range(slots)), *(has(s, F.lit(0).cast("long")).alias(f"i{s}") for s in range(slots))))


def all_radii(placed: Placed, seeds: DataFrame, slots: int, radii: tuple[int, ...], rounds: int, d: float = DAMPING) -> DataFrame:
    """(graph, node_id, l0, i0, x0, y1_0, y2_0, ...): for each query, a slot of its graph, the level and edges in (see ring_by_ring), the score of the flow on the whole graph, and within each radius, after as many rounds.

    After r rounds a flow from the seeds has reached r steps, which is level r + 1.  So r - 1 rounds within radius r are
    those of the whole graph, and the radius' own begin with the r-th; a radius above the rounds has the whole flow's scores.
    Seeds (graph, slot, node_id, weight); placed has the weights of whole graphs, keyed by graph.
    """
    state = seed_state(seeds, slots)
    state = state.withColumns({f"x{s}": F.col(f"w{s}") for s in range(slots)})
    every, started = range(slots), []
    for r in range(1, rounds + 1):
        flows = [f"x{s}" for s in every] + [f"y{m}_{s}" for m in started for s in every]
        out, on = placed.spread(state.select("graph", F.col("node_id").alias("src"), *flows).filter(reduce(or_, (F.col(f"x{s}").isNotNull() for s in every))))
        moved = out.join(placed.edges, on).select("graph", F.col("dst").alias("node_id"), *((d * F.col(c) * F.col("w")).alias(c) for c in flows))
        held = [f"{c}{s}" for c in "wli" for s in every]
        both = moved.unionByName(state.select("graph", "node_id", *held), allowMissingColumns=True)
        got = both.groupBy("graph", "node_id").agg(*(F.max(c).alias(c) for c in held), *(F.sum(c).alias(c) for c in flows), *(F.count(f"x{s}").alias(f"n{s}") for s in every))
        again = lambda c, s: F.when(F.col(f"w{s}").isNull(), F.col(c)).otherwise(F.coalesce(F.col(c), F.lit(0.0)) + (1 - d) * F.col(f"w{s}"))
        inside = lambda m, s, c: F.when(F.col(f"l{s}") <= m, c)
        got = got.withColumns({f"x{s}": again(f"x{s}", s) for s in every} | {f"y{m}_{s}": inside(m, s, again(f"y{m}_{s}", s)) for m in started for s in every} | _levels(slots, r + 1))
        if r in radii:
            got = got.withColumns({f"y{r}_{s}": inside(r, s, F.col(f"x{s}")) for s in every})
            started = [*started, r]
        state = settle(got.drop(*(f"n{s}" for s in every)))
    state = ring_by_ring(placed, state, slots, rounds + 1)
    return state.withColumns({f"y{m}_{s}": F.col(f"x{s}") for m in radii if m > rounds for s in every})


def level_sizes(state: DataFrame, degrees: DataFrame, slots: int) -> dict[tuple, dict[int, tuple[int, int, int]]]:
    """{(graph, slot): {level: (nodes, edges that leave them, edges that lead to them from the level before)}}; degrees (graph, src, deg)."""
    each = F.explode(F.array(*(F.struct(F.lit(s).alias("slot"), F.col(f"l{s}").alias("level"), F.col(f"i{s}").alias("into")) for s in range(slots)))).alias("e")
    rows = state.join(degrees.withColumnRenamed("src", "node_id"), ["graph", "node_id"], "left").select("graph", F.coalesce("deg", F.lit(0)).alias("deg"), each).filter("e.level is not null")
    out: dict = {}
    for r in rows.groupBy("graph", "e.slot", "e.level").agg(F.count(F.lit(1)).alias("nodes"), F.sum("deg").alias("out"), F.sum("e.into").alias("into")).collect():
        out.setdefault((r["graph"], r["slot"]), {})[r["level"]] = (r["nodes"], r["out"], r["into"])
    return out


def sizes_within(levels: dict[int, tuple[int, int, int]], radius: int) -> tuple[int, int, int]:
    """(nodes, edges among them, edges looked at) of a radius: what leaves its nodes, without the edges to the next level."""
    nodes, out = (sum(v[i] for m, v in levels.items() if m <= radius) for i in (0, 1))
    return nodes, out - levels.get(radius + 1, (0, 0, 0))[2], out
