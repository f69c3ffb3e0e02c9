"""Filter chains: an ordered list of keep and rank filters, checked, written as text or by calls, and run over a graph."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame

from graphsieve.functions.conditions import RESERVED, Attribute, ConditionError, Keywords, Path, Types, attr, kw, path, typ
from graphsieve.graph import RankedGraph
from graphsieve.sources.schema import TypeGraph

Condition = Keywords | Attribute | Types | Path


@dataclass(frozen=True)
class Filter:
    """One condition, kept or ranked by; negated only where it keeps."""

    cond: Condition
    negate: bool = False
    soft: bool = False
    by: object | None = None
    f: object = "product"


def keep(cond: Condition, negate: bool = False) -> Filter:
    return Filter(cond, negate)


def rank(cond: Condition, by: object | None = None, combine: object = "product") -> Filter:
    return Filter(cond, soft=True, by=by, f=combine)


class ChainError(ValueError):
    """A chain that has no meaning; `place` is the filter's number, from 0."""

    def __init__(self, place: int, why: str):
        super().__init__(f"filter {place}: {why}")
        self.place = place


def validate(filters: Iterable[Filter], types: TypeGraph | None = None) -> None:
    for i, r in enumerate(filters):
        if not isinstance(r.cond, Keywords | Attribute | Types | Path):
            raise ChainError(i, f"a filter has exactly one condition, not {type(r.cond).__name__}")
        if r.soft and r.negate:
            raise ChainError(i, "a rank filter is not negated")
        if r.soft and isinstance(r.cond, Path | Types):
            raise ChainError(i, "a rank filter has keywords or an attribute as its condition")
        if not r.soft and isinstance(r.cond, Keywords) and r.cond.tree is None:
            raise ChainError(i, "only a rank filter may have no keywords")
        if isinstance(r.cond, Attribute) and r.cond.name.lower() in RESERVED:
            raise ChainError(i, f"{r.cond.name!r} is a reserved word")
        if types is not None:
            named = r.cond.names if isinstance(r.cond, Types) else frozenset().union(*(s.types or frozenset() for s in r.cond.steps)) if isinstance(r.cond, Path) else frozenset()
            if unknown := named - set(types.nodes):
                raise ChainError(i, f"no such node types: {sorted(unknown)}")


@dataclass(frozen=True)
class FilterChain:
    """normalise: 'final' (once, at the end), 'per_filter' (after each rank filter) or 'none'."""

    filters: tuple[Filter, ...]
    k: int | None = None
    normalise: str = "final"
    norm: str = "max"
    initial: object = "unit"

    def then(self, *more: Filter) -> FilterChain:
        return replace(self, filters=(*self.filters, *more))

    def run(self, g: RankedGraph, **options) -> RankedGraph:
        """Optimised and executed; options go to the planner."""
        from graphsieve.plans.physical import execute, plan

        return execute(plan(self, g, **options), g, self)

    def run_as_written(self, g: RankedGraph) -> RankedGraph:
        """Filter by filter, without any rewriting, index or approximation: what the chain means."""
        from graphsieve.plans.physical import execute
        from graphsieve.plans.physical import as_written

        return execute(as_written(self, g), g, self)

    def top(self, g: RankedGraph, **options) -> DataFrame:
        return self.run(g, **options).top(self.k)


def chain(*filters: Filter, k: int | None = None, **how) -> FilterChain:
    validate(filters)
    return FilterChain(tuple(filters), k, **how)


def simple(keeps: Iterable[Filter], ranking: Filter, order: str = "keep_first", k: int | None = None) -> FilterChain:
    """The form for newcomers: a set of keep filters and one rank filter, in either order."""
    keeps = list(keeps)
    if any(r.soft for r in keeps) or not ranking.soft:
        raise ValueError("keep filters and one rank filter are wanted")
    if order not in ("keep_first", "rank_first"):
        raise ValueError(f"order must be keep_first or rank_first, not {order!r}")
    return chain(*([*keeps, ranking] if order == "keep_first" else [ranking, *keeps]), k=k)


def parse_chain(text: str, rankers: dict[str, object] | None = None, **how) -> FilterChain:
    """`keep path Part/Order | rank kw red & widget by flow with sum | keep not type Part | top 10`.

    Conditions begin with kw, attr, type or path; `by` names a ranker, `with` a combiner.  A bar inside brackets or
    parentheses, or doubled, is an OR and does not end a filter.
    """
    parts, depth, now, i = [], 0, "", 0
    while i < len(text):
        c = text[i]
        depth += (c in "([") - (c in ")]")
        if c == "|" and depth == 0:
            if text[i + 1 : i + 2] == "|":
                now, i = now + "|", i + 2
                continue
            parts.append(now)
            now = ""
        else:
            now += c
        i += 1
    parts.append(now)
    filters, k = [], None
    readers = {"kw": kw, "attr": attr, "path": path, "type": lambda s: typ([x.strip() for x in s.split(",")])}
    for n, part in enumerate(p.strip() for p in parts):
        word, _, rest = part.partition(" ")
        if word == "top":
            k = int(rest)
            continue
        if word not in ("keep", "rank"):
            raise ConditionError(f"filter {n} begins with keep, rank or top, not {word!r}")
        negate = rest.startswith("not ")
        rest = rest[4:] if negate else rest
        by, f = None, "product"
        if word == "rank":
            if " with " in rest:
                rest, _, f = rest.rpartition(" with ")
            if " by " in rest:
                rest, _, name = rest.rpartition(" by ")
                if name.strip() not in (rankers or {}):
                    raise ConditionError(f"filter {n}: no ranker {name.strip()!r}")
                by = rankers[name.strip()]
        kind, _, body = rest.partition(" ")
        if kind not in readers:
            raise ConditionError(f"filter {n}: a condition begins with one of {sorted(readers)}, not {kind!r}")
        filters.append(Filter(readers[kind](body), negate, word == "rank", by, f.strip() if isinstance(f, str) else f))
    return chain(*filters, k=k, **how)
