"""Physical operators: which implementation runs each operator, and why; execution."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.conditions import Attribute, Keywords, Types
from graphsieve.graph import RankedGraph
from graphsieve.operators.authority import IndexedFlow
from graphsieve.operators.bounded import bounded_flow
from graphsieve.operators.combine import EPSILON, normalised, within_chain
from graphsieve.operators.flow import SeededFlow, max_normalised, merged, seeded_flow, seeds_of_nodes, seeds_of_terms
from graphsieve.operators.keep import ids_with_keywords, keep_attribute, keep_keywords, keep_path, keep_type
from graphsieve.operators.layered import layer_seeds, sampled_flow
from graphsieve.operators.paths import unroll
from graphsieve.operators.rank import rank_scores
from graphsieve.plans.logical import Algebra, Combine, Keep, MergedRank, PathRank, Rank, rewrite, to_algebra


@dataclass(frozen=True)
class Catalogue:
    """What has been precomputed: keyword postings, attribute tables, path members, authority scores.

    An attribute index is used only for conditions that leave at most `cut_off` of the rows (by `shares`, if known).
    """

    keywords: DataFrame | None = None
    attributes: dict[str, DataFrame] | None = None
    paths: dict | None = None
    authority: DataFrame | None = None
    authority_terms: frozenset = frozenset()
    shares: dict | None = None
    cut_off: float = 0.2


@dataclass(frozen=True)
class Step:
    op: object
    how: str
    why: str


@dataclass(frozen=True)
class PhysicalPlan:
    steps: tuple[Step, ...]
    algebra: Algebra
    catalogue: Catalogue
    samples: int = 7
    radius: int | None = 2
    exact: bool = False


def keep_choice(op: Keep, c: Catalogue) -> tuple[str, str]:
    if isinstance(op.cond, Keywords):
        return ("index lookup", "a keyword index is there") if c.keywords is not None else ("on the fly", "no keyword index")
    if isinstance(op.cond, Types):
        return "table scan", "nodes are laid out by type"
    if isinstance(op.cond, Attribute):
        if c.attributes is None or not any(op.cond.name in t.columns for t in c.attributes.values()):
            return "on the fly", "no attribute index"
        share = (c.shares or {}).get(op.cond)
        if share is not None and share > c.cut_off:
            return "on the fly", f"the condition leaves {share:.0%} of the rows"
        return "index lookup", "an attribute index is there"
    return ("index lookup", "the path's members are stored") if op.cond in (c.paths or {}) else ("on the fly", "no index of this path")


def choose(alg: Algebra, c: Catalogue, exact: bool) -> tuple[Step, ...]:
    out = []
    for i, op in enumerate(alg.ops):
        if isinstance(op, Keep):
            out.append(Step(op, *keep_choice(op, c)))
        elif isinstance(op, PathRank):
            out.append(Step(op, "graph sampling", "a path keep before a keyword rank"))
        elif isinstance(op, MergedRank):
            out.append(Step(op, "one flow" if exact else "one radius-bounded flow", "seeds were merged"))
        elif isinstance(op, Combine):
            out.append(Step(op, "on the fly", "the only way"))
        else:
            flow = op.by is None or isinstance(op.by, SeededFlow)
            if flow and i == 0 and isinstance(op.cond, Keywords) and op.cond.tree is not None and c.authority is not None and set(op.cond.words) <= c.authority_terms:
                out.append(Step(op, "authority index lookup", "the first filter, and its terms are indexed"))
            elif flow and not exact and isinstance(op.cond, Keywords) and op.cond.tree is not None:
                out.append(Step(op, "radius-bounded flow", "authority flow without an index"))
            elif flow:
                out.append(Step(op, "exact flow", "asked for" if exact else "the walk restarts everywhere or at scored nodes"))
            else:
                out.append(Step(op, type(op.by).__name__, "the filter names its function"))
    return tuple(out)


def estimates(g: RankedGraph, known: dict | None = None):
    """Guesses of what a keep filter leaves, where no statistic is known: shares of types by count of types, less for more keywords."""

    def selectivity(op: Keep) -> float:
        if known and op in known:
            return known[op]
        if isinstance(op.cond, Types):
            share = len(op.cond.names) / len(g.types.nodes)
        elif isinstance(op.cond, Attribute):
            share = 0.1 if op.cond.sign == "=" else 0.3
        else:
            share = 0.05 * len(op.cond.words)
        return 1 - share if op.negate else share

    return selectivity


def measured_selectivity(g: RankedGraph, keeps: list[Keep]) -> dict:
    """The share of nodes that each keep filter leaves, counted."""
    total = max(1, g.nodes.count())
    return {k: apply_keep(g, k, "on the fly", Catalogue()).nodes.count() / total for k in keeps}


def rank_cost(op: Rank) -> float:
    return 1.0 if not getattr(op.by, "uses_graph", True) else 2.0 if op.by is not None and not isinstance(op.by, SeededFlow) else 3.0


def plan(chain, g: RankedGraph, catalogue: Catalogue | None = None, known: dict | None = None, merge: bool = False, exact: bool = False, samples: int = 7, radius: int | None = 2) -> PhysicalPlan:
    from graphsieve.plans.chain import validate

    validate(chain.filters, g.types)
    c = catalogue or Catalogue()
    alg = rewrite(to_algebra(chain.filters), estimates(g, known), rank_cost, chain.normalise, merge, exact)
    return PhysicalPlan(choose(alg, c, exact), alg, c, samples, radius, exact)


def as_written(chain, g: RankedGraph) -> PhysicalPlan:
    from graphsieve.plans.chain import validate

    validate(chain.filters, g.types)
    alg = to_algebra(chain.filters)
    return PhysicalPlan(choose(alg, Catalogue(), True), alg, Catalogue(), exact=True)


def apply_keep(g: RankedGraph, op: Keep, how: str, c: Catalogue) -> RankedGraph:
    looked = how == "index lookup"
    if isinstance(op.cond, Keywords):
        return keep_keywords(g, op.cond, op.negate, c.keywords if looked else None)
    if isinstance(op.cond, Types):
        return keep_type(g, op.cond, op.negate)
    if isinstance(op.cond, Attribute):
        return keep_attribute(g, op.cond, op.negate, c.attributes if looked else None)
    return keep_path(g, op.cond, op.negate, index=c.paths[op.cond] if looked else None)


def path_rank(g: RankedGraph, op: PathRank, samples: int) -> tuple[RankedGraph, DataFrame]:
    """The graph of the path's nodes, and sampled scores of its last step over the largest, by the rates and seeds that the rank filter names; other nodes get the floor."""
    by = op.by or SeededFlow()
    lg = unroll(g, op.path, dict(by.rates))
    found = sampled_flow(lg, layer_seeds(lg, g, op.cond, by.seeds), samples).estimate()
    top = found.agg(F.max("score").alias("_hi"))
    wanted = lg.layers.filter(F.col("layer").isin(*op.path.targets)) if op.path.targets else lg.layers
    return g.restrict(wanted.select("node_id").distinct()), found.join(F.broadcast(top)).select("node_id", F.try_divide("score", "_hi").alias("score"))


def within_radius(g: RankedGraph, seeds: DataFrame, by: SeededFlow, radius: int | None) -> DataFrame:
    """(term, node_id, score) of the bounded flow by the rates, damping and rounds that a rank filter names; all that a growing radius would give on the way is left out."""
    how = by.how()
    last = None
    for last in bounded_flow(g, seeds, max_radius=radius, first=radius or 1, rates=how.pop("rates"), warm=by.fixed is None, **how):
        pass
    return max_normalised(last.scores)


def bounded_scores(g: RankedGraph, op: Rank, radius: int | None) -> DataFrame:
    """Term scores from what lies within the radius of the term's nodes, put together along the expression."""
    by = op.by or SeededFlow()

    @dataclass(frozen=True)
    class Within:
        uses_graph: bool = True

        def term_scores(self, graph: RankedGraph, terms: list[str]) -> DataFrame:
            return within_radius(graph, seeds_of_terms(graph, terms, by.seeds), by, radius)

    return rank_scores(g, op.cond, Within())


def execute(p: PhysicalPlan, g: RankedGraph, chain) -> RankedGraph:
    if not (isinstance(chain.initial, str) and chain.initial == "unit"):
        g = g.with_scores(chain.initial)
    ranked = None
    for s in p.steps:
        op = s.op
        if isinstance(op, Keep):
            g = apply_keep(g, op, s.how, p.catalogue)
        elif isinstance(op, PathRank):
            g, found = path_rank(g, op, p.samples)
            ranked = g.nodes.select("node_id").join(found, "node_id", "left").select("node_id", F.greatest(F.lit(EPSILON), F.coalesce("score", F.lit(EPSILON))).alias("score"))
        elif isinstance(op, MergedRank):
            by = op.by or SeededFlow()
            seeds = merged([seeds_of_nodes(g.nodes.join(ids_with_keywords(g, c), "node_id", "left_semi")) if by.seeds == "uniform" else seeds_of_terms(g, c.words, by.seeds) for c in op.conds])
            found = max_normalised(seeded_flow(g, seeds, **by.how()).scores) if s.how == "one flow" else within_radius(g, seeds, by, p.radius)
            ranked = g.nodes.select("node_id").join(found.select("node_id", "score"), "node_id", "left").select("node_id", F.greatest(F.lit(EPSILON), F.coalesce("score", F.lit(EPSILON))).alias("score"))
        elif isinstance(op, Rank):
            if s.how == "authority index lookup":
                ranked = rank_scores(g, op.cond, IndexedFlow(p.catalogue.authority))
            elif s.how == "radius-bounded flow":
                ranked = bounded_scores(g, op, p.radius)
            else:
                ranked = rank_scores(g, op.cond, op.by or SeededFlow())
        else:
            g = within_chain(g, ranked, op.f)
            if chain.normalise == "per_filter":
                g = replace(g, scores=normalised(g.scores, chain.norm))
    if chain.normalise == "final" and g.scores is not None:
        g = replace(g, scores=normalised(g.scores, chain.norm))
    return g


def explain_chain(chain, g: RankedGraph, **options) -> str:
    """The algebra as written, the rules applied, and the physical operator of each step with its reason."""
    p = plan(chain, g, **options)
    name = lambda op: f"{type(op).__name__}({', '.join(str(v) for v in vars(op).values() if v not in (None, False))})"
    lines = ["written:", *(f"  {name(o)}" for o in to_algebra(chain.filters).ops), f"rules: {', '.join(p.algebra.applied) or 'none'}", "chosen:"]
    return "\n".join([*lines, *(f"  {name(s.op)}: {s.how} ({s.why})" for s in p.steps)])
