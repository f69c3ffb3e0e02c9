"""Authority flow: the fixpoint of a walk that follows weighted edges with probability d and else restarts at the seeds.

Several terms are one job: seeds and scores are keyed by (term, node_id).  Weighted edges are placed once, by source,
so that a round moves scores and contributions and never edges; a source of very many edges is cut into salted shares,
and its score goes to each.  Every round's sums are partial before the shuffle, which hot targets need.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.conditions import Keywords
from graphsieve.functions.scratch import settle
from graphsieve.graph import RankedGraph
from graphsieve.operators.keep import ids_with_keywords
from graphsieve.operators.local import ir_scores

DAMPING, TOLERANCE = 0.85, 1e-4
#: A source with more edges than this is cut into shares of about as many.
HUB = 1_000_000
#: Hubs up to this many are broadcast; there is at most one for each HUB edges.
BROADCAST_HUBS = 1_000_000


@dataclass(frozen=True)
class FlowResult:
    scores: DataFrame
    rounds: int
    gaps: list[float] = field(default_factory=list)


def weighted_edges(g: RankedGraph, rates: dict[str, float] | None = None, by_mult: bool = False, degree_of: RankedGraph | None = None) -> DataFrame:
    """(src, dst, edge_type, w): the type's rate shared among the source's edges of that type, evenly or by multiplicity.

    degree_of: the graph whose out-degrees count, g itself if not given.
    """
    spark = g.nodes.sparkSession
    table = F.broadcast(spark.createDataFrame(sorted(g.types.rates(rates).items()), "edge_type string, alpha double"))
    one = F.col("mult") if by_mult else F.lit(1)
    out = (degree_of or g).edges.groupBy("src", "edge_type").agg(F.sum(one).alias("out"))
    return g.edges.join(out, ["src", "edge_type"]).join(table, "edge_type").select("src", "dst", "edge_type", (F.col("alpha") * one / F.col("out")).alias("w"))


def shares(seeds: DataFrame) -> DataFrame:
    """Seed weights (term, node_id, weight) that sum to 1 for each term."""
    total = seeds.groupBy("term").agg(F.sum("weight").alias("_all"))
    return seeds.join(F.broadcast(total), "term").select("term", "node_id", (F.col("weight") / F.col("_all")).alias("weight"))


def seeds_of_terms(g: RankedGraph, terms: list[str], kind: str = "uniform") -> DataFrame:
    """(term, node_id, weight): nodes of g that hold a term, with weight 1 or their text score."""
    held = g.postings.filter(F.col("term").isin(*terms)).join(g.nodes.select("node_id"), "node_id", "left_semi")
    if kind == "uniform":
        return shares(held.select("term", "node_id", F.lit(1.0).alias("weight")).distinct())
    if kind == "ir":
        return shares(ir_scores(g, terms).select("term", "node_id", F.col("score").alias("weight")))
    if kind == "incoming":
        return shares(held.select("term", "node_id").distinct().join(g.scored().select("node_id", F.col("score").alias("weight")), "node_id"))
    raise ValueError(f"seeds are uniform, ir or incoming, not {kind!r}")


def seeds_of_nodes(ids: DataFrame, term: str = "", weight=None) -> DataFrame:
    w = F.lit(1.0) if weight is None else F.col(weight)
    return shares(ids.select(F.lit(term).alias("term"), "node_id", w.cast("double").alias("weight")))


def merged(seed_sets: list[DataFrame], term: str = "") -> DataFrame:
    """One seed set from several: weights of a node are added."""
    both = reduce(DataFrame.unionByName, seed_sets)
    return shares(both.groupBy("node_id").agg(F.sum("weight").alias("weight")).select(F.lit(term).alias("term"), "node_id", "weight"))


@dataclass(frozen=True)
class Placed:
    """Weighted edges (src, share, dst, w), partitioned by (src, share) and held; hubs (src, shares) of the sources with more than one share, or None.  With a column term, edges are those of one term's graph."""

    edges: DataFrame
    hubs: DataFrame | None
    own: list[str]

    def release(self) -> None:
        self.edges.unpersist()

    def spread(self, scores: DataFrame) -> tuple[DataFrame, list[str]]:
        """scores (own, src, ...) as the edges lie, a hub's row once for each share, and the columns to join on."""
        on = [*self.own, "src"]
        if self.hubs is None:
            return scores, on
        return scores.join(self.hubs, on, "left").withColumn("share", F.explode(F.sequence(F.lit(0), F.coalesce(F.col("shares") - 1, F.lit(0))))).drop("shares"), [*on, "share"]


def place(weighted: DataFrame, hub: int = HUB) -> Placed:
    """weighted (src, dst, w, and term where graphs differ by term) partitioned for rounds.  weighted is read twice: give a stored table."""
    own = ["term"] if "term" in weighted.columns else []
    parts = int(weighted.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    hubs = weighted.groupBy(*own, "src").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > hub).select(*own, "src", F.ceil(F.col("n") / hub).cast("int").alias("shares"))
    many = hubs.count()
    if not many:
        return Placed(weighted.select(*own, "src", F.lit(0).alias("share"), "dst", "w").repartition(parts, *own, "src").persist(), None, own)
    hubs = settle(hubs)
    hubs = F.broadcast(hubs) if many <= BROADCAST_HUBS else hubs
    shared = weighted.join(hubs, [*own, "src"], "left").select(*own, "src", F.coalesce(F.pmod(F.xxhash64("dst"), F.col("shares")).cast("int"), F.lit(0)).alias("share"), "dst", "w")
    return Placed(shared.repartition(parts, *own, "src", "share").persist(), hubs, own)


def place_graphs(weighted: DataFrame, hub: int = HUB) -> tuple[Placed, DataFrame]:
    """Edges (graph, src, dst, w) of many graphs placed once, read once where no source is a hub, and the degrees (graph, src, deg)."""
    parts, own = int(weighted.sparkSession.conf.get("spark.sql.shuffle.partitions")), ["graph"]
    flat = weighted.select("graph", "src", F.lit(0).alias("share"), "dst", "w").repartition(parts, "graph", "src").persist()
    deg = settle(flat.groupBy("graph", "src").agg(F.count(F.lit(1)).alias("deg")))
    hubs = deg.filter(F.col("deg") > hub).select("graph", "src", F.ceil(F.col("deg") / hub).cast("int").alias("shares"))
    many = hubs.count()
    if not many:
        return Placed(flat, None, own), deg
    hubs = F.broadcast(settle(hubs)) if many <= BROADCAST_HUBS else settle(hubs)
    shared = flat.drop("share").join(hubs, ["graph", "src"], "left").select("graph", "src", F.coalesce(F.pmod(F.xxhash64("dst"), F.col("shares")).cast("int"), F.lit(0)).alias("share"), "dst", "w")
    dealt = shared.repartition(parts, "graph", "src", "share").persist()
    dealt.count()
    flat.unpersist()
    return Placed(dealt, hubs, own), deg


def one_round(scores: DataFrame, placed: Placed | DataFrame, seeds: DataFrame, d: float, within: DataFrame | None = None) -> DataFrame:
    edges, own = (placed.edges, placed.own) if isinstance(placed, Placed) else (placed, ["term"] if "term" in placed.columns else [])
    out, on = scores.select("term", F.col("node_id").alias("src"), "score"), [*own, "src"]
    if isinstance(placed, Placed):
        out, on = placed.spread(out)
    moved = out.join(edges, on).select("term", F.col("dst").alias("node_id"), (d * F.col("score") * F.col("w")).alias("score"))
    if within is not None:
        moved = moved.groupBy("term", "node_id").agg(F.sum("score").alias("score")).join(within, [c for c in ("term", "node_id") if c in within.columns], "left_semi")
    restart = seeds.select("term", "node_id", ((1 - d) * F.col("weight")).alias("score"))
    return moved.unionByName(restart).groupBy("term", "node_id").agg(F.sum("score").alias("score"))


def iterate(weighted: Placed | DataFrame, seeds: DataFrame, d: float = DAMPING, tol: float = TOLERANCE, max_rounds: int = 100, fixed: int | None = None, init: DataFrame | None = None, cut_every: int = 1, within: DataFrame | None = None) -> FlowResult:
    """Rounds until the largest change is below tol, or a fixed number of rounds; the scores are a written table.

    Lineage is cut, and the change looked at, every cut_every rounds.  init warm-starts from earlier scores.  within
    (node_id): the nodes that flow may reach, seeds among them; the edges may then be those of a larger graph.
    """
    scores = init if init is not None else seeds.select("term", "node_id", F.col("weight").alias("score"))
    if fixed is not None:
        for n in range(1, fixed + 1):
            scores = one_round(scores, weighted, seeds, d, within)
            if n % 4 == 0 or n == fixed:
                scores = settle(scores)
        return FlowResult(scores, fixed)
    rounds, gaps = 0, []
    while rounds < max_rounds:
        before = scores
        for _ in range(cut_every - 1):
            before = one_round(before, weighted, seeds, d, within)
        before = settle(before) if cut_every > 1 else before
        scores = settle(one_round(before, weighted, seeds, d, within))
        rounds += cut_every
        both = scores.join(before.withColumnRenamed("score", "old"), ["term", "node_id"], "full_outer")
        gap = both.agg(F.max(F.abs(F.coalesce("score", F.lit(0.0)) - F.coalesce("old", F.lit(0.0)))).alias("gap")).first()["gap"]
        gaps.append(float(gap or 0.0))
        if gaps[-1] < tol:
            break
    return FlowResult(scores, rounds, gaps)


def iterate_each(placed: Placed, seeds: DataFrame, terms: list, d: float = DAMPING, tol: float = TOLERANCE, max_rounds: int = 100, init: DataFrame | None = None, cut_every: int = 2, within: DataFrame | None = None) -> tuple[DataFrame, dict]:
    """(scores, rounds of each term): as iterate, for terms that each stop when they themselves have converged; one written table for every cut_every rounds."""
    scores = init if init is not None else seeds.select("term", "node_id", F.col("weight").alias("score"))
    live, done, rounds, n = list(terms), [], {}, 0
    while live:
        own = seeds.filter(F.col("term").isin(live))
        before = scores
        for _ in range(cut_every - 1):
            before = one_round(before, placed, own, d, within)
        now = one_round(before, placed, own, d, within)
        both = settle(now.join(before.withColumnRenamed("score", "old"), ["term", "node_id"], "full_outer"))
        n += cut_every
        gap = F.max(F.abs(F.coalesce("score", F.lit(0.0)) - F.coalesce("old", F.lit(0.0))))
        gaps = dict(both.groupBy("term").agg(gap).collect())
        over = [t for t in live if gaps.get(t, 0.0) < tol or n >= max_rounds]
        found = both.filter("score is not null").select("term", "node_id", "score")
        if over:
            done.append(found.filter(F.col("term").isin(over)))
            rounds |= dict.fromkeys(over, n)
            live = [t for t in live if t not in over]
        scores = found.filter(F.col("term").isin(live)) if over else found
    return reduce(DataFrame.unionByName, done), rounds


def seeded_flow(g: RankedGraph, seeds: DataFrame, rates: dict[str, float] | None = None, by_mult: bool = False, degree_of: RankedGraph | None = None, **how) -> FlowResult:
    placed = place(settle(weighted_edges(g, rates, by_mult, degree_of).select("src", "dst", "w")))
    try:
        return iterate(placed, settle(seeds), **how)
    finally:
        placed.release()


def global_flow(g: RankedGraph, **how) -> FlowResult:
    """Restart everywhere: a node's score whatever the query."""
    return seeded_flow(g, seeds_of_nodes(g.nodes), **how)


def max_normalised(scores: DataFrame) -> DataFrame:
    """Scores of each term over the term's largest."""
    top = scores.groupBy("term").agg(F.max("score").alias("_hi"))
    return scores.join(F.broadcast(top), "term").select("term", "node_id", (F.col("score") / F.col("_hi")).alias("score"))


@dataclass(frozen=True)
class SeededFlow:
    """A rank function: term scores by authority flow, over each term's largest.

    seeds: 'uniform', 'ir' or 'incoming'; merge gives one flow for the whole expression, from the nodes that satisfy it.
    """

    d: float = DAMPING
    tol: float = TOLERANCE
    rates: tuple = ()
    seeds: str = "uniform"
    fixed: int | None = None
    cut_every: int = 4
    uses_graph: bool = True

    def how(self) -> dict:
        return {"d": self.d, "tol": self.tol, "fixed": self.fixed, "cut_every": self.cut_every, "rates": dict(self.rates)}

    def term_scores(self, g: RankedGraph, terms: list[str]) -> DataFrame:
        return max_normalised(seeded_flow(g, seeds_of_terms(g, terms, self.seeds), **self.how()).scores)

    def whole_scores(self, g: RankedGraph, expr: Keywords | None) -> DataFrame:
        """One flow: from everywhere for the empty expression, else from the nodes that satisfy it."""
        if expr is None or expr.tree is None:
            seeds = seeds_of_nodes(g.nodes)
        elif self.seeds == "incoming":
            seeds = seeds_of_nodes(g.scored().join(ids_with_keywords(g, expr), "node_id", "left_semi"), weight="score")
        elif self.seeds == "ir":
            seeds = merged([seeds_of_terms(g, expr.words, "ir")])
        else:
            seeds = seeds_of_nodes(g.nodes.join(ids_with_keywords(g, expr), "node_id", "left_semi"))
        return max_normalised(seeded_flow(g, seeds, **self.how()).scores)
