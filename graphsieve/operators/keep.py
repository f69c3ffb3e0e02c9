"""Keep filters: by keywords, attribute, type and path; negation; on the fly or by index."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.conditions import Attribute, Keywords, Path, Types, truth
from graphsieve.functions.scratch import settle
from graphsieve.graph import RankedGraph


def ids_with_keywords(g: RankedGraph, expr: Keywords, postings: DataFrame | None = None) -> DataFrame:
    """(node_id) of the nodes that satisfy the tree, in one pass over the postings of its words.

    postings may be an index of the same columns; only the words' rows are read from it.
    """
    if expr.tree is None:
        return g.nodes.select("node_id")
    words = expr.words
    held = (g.postings if postings is None else postings).filter(F.col("term").isin(*words))
    has = held.groupBy("node_id").agg(*(F.max((F.col("term") == w).cast("int")).alias(f"w{i}") for i, w in enumerate(words)))
    tree = expr.tree.holds(lambda w: F.coalesce(F.col(f"w{words.index(w)}"), F.lit(0)) == 1)
    if not truth(expr.tree, dict.fromkeys(words, False)):
        return has.filter(tree).select("node_id")
    # nodes without any of the words satisfy it too
    return g.nodes.select("node_id").join(has, "node_id", "left").filter(tree).select("node_id")


def ids_with_attribute(g: RankedGraph, cond: Attribute, attrs: dict[str, DataFrame] | None = None) -> DataFrame:
    """(node_id) over all types that have the attribute; the comparison reaches each type's scan."""
    tables = [t for t in (attrs or g.attrs).values() if cond.name in t.columns]
    if not tables:
        raise ValueError(f"no node type has an attribute {cond.name!r}")
    return reduce(DataFrame.unionByName, [t.filter(cond.holds(F.col(cond.name))).select("node_id") for t in tables])


def keep_keywords(g: RankedGraph, expr: Keywords, negate: bool = False, index: DataFrame | None = None) -> RankedGraph:
    return g.restrict(ids_with_keywords(g, expr, index), anti=negate)


def keep_attribute(g: RankedGraph, cond: Attribute, negate: bool = False, index: dict[str, DataFrame] | None = None) -> RankedGraph:
    return g.restrict(ids_with_attribute(g, cond, index), anti=negate)


def keep_type(g: RankedGraph, cond: Types, negate: bool = False) -> RankedGraph:
    unknown = cond.names - set(g.types.nodes)
    if unknown:
        raise ValueError(f"no such node types: {sorted(unknown)}")
    live = frozenset(g.types.nodes) - cond.names if negate else cond.names
    return g.filter_nodes(F.col("node_type").isin(*sorted(live)), live)


def keep_path(g: RankedGraph, cond: Path, negate: bool = False, max_hops: int | None = None, index: DataFrame | None = None) -> RankedGraph:
    """Nodes on a matching walk, or its marked steps' nodes, with induced edges.  index: stored (step, node_id) of this path."""
    from graphsieve.operators.paths import path_members

    if index is not None:
        marked = cond.targets
        ids = (index.filter(F.col("step").isin(*marked)) if marked else index).select("node_id").distinct()
    else:
        ids = settle(path_members(g, cond, max_hops))
    return g.restrict(ids, anti=negate)
