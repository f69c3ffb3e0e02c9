"""Conditions of filters: keyword expressions, attribute comparisons, type sets and typed paths, with their parsers.

Keyword expression   red & !(widget | gear)
Attribute condition  p_size >= 10      url ~ *.net*      o_orderstatus in F,O      p_size between 3,9
Path                 Part[kw:red]/*/@Customer[attr:c_acctbal > 0]//Order     (@ marks the targets)
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

RESERVED = ("path", "keywords", "type")


class ConditionError(ValueError):
    """A condition that cannot be read, with the place where reading stopped."""


# keyword trees


@dataclass(frozen=True)
class Term:
    word: str

    def terms(self) -> Iterator[str]:
        yield self.word

    def holds(self, has: Callable[[str], Column]) -> Column:
        return has(self.word)

    def score(self, of: Callable[[str], Column]) -> Column:
        return of(self.word)


@dataclass(frozen=True)
class Not:
    one: object

    def terms(self):
        return self.one.terms()

    def holds(self, has):
        return ~self.one.holds(has)

    def score(self, of):
        return F.lit(1.0) - self.one.score(of)


@dataclass(frozen=True)
class And:
    parts: tuple

    def terms(self):
        for p in self.parts:
            yield from p.terms()

    def holds(self, has):
        out = self.parts[0].holds(has)
        for p in self.parts[1:]:
            out = out & p.holds(has)
        return out

    def score(self, of):
        out = self.parts[0].score(of)
        for p in self.parts[1:]:
            out = out * p.score(of)
        return out


@dataclass(frozen=True)
class Or:
    parts: tuple

    def terms(self):
        for p in self.parts:
            yield from p.terms()

    def holds(self, has):
        out = self.parts[0].holds(has)
        for p in self.parts[1:]:
            out = out | p.holds(has)
        return out

    def score(self, of):
        out = self.parts[0].score(of)
        for p in self.parts[1:]:
            out = out + p.score(of)
        return out


@dataclass(frozen=True)
class Keywords:
    """tree is None for the empty keyword set, which stands for the global flow."""

    tree: object | None

    @property
    def words(self) -> list[str]:
        return list(dict.fromkeys(self.tree.terms())) if self.tree is not None else []


def truth(tree, has: dict[str, bool]) -> bool:
    """A tree's value for given truths of its words."""
    if isinstance(tree, Term):
        return has[tree.word]
    if isinstance(tree, Not):
        return not truth(tree.one, has)
    return (all if isinstance(tree, And) else any)(truth(p, has) for p in tree.parts)


def kw(text: str) -> Keywords:
    marks = re.findall(r"[&|!()]|[^\s&|!()]+", text)
    at = 0

    def peek() -> str | None:
        return marks[at] if at < len(marks) else None

    def take() -> str:
        nonlocal at
        if at >= len(marks):
            raise ConditionError(f"keyword expression ends early: {text!r}")
        at += 1
        return marks[at - 1]

    def several(sign: str, part, kind):
        parts = [part()]
        while peek() == sign:
            take()
            parts.append(part())
        return parts[0] if len(parts) == 1 else kind(tuple(parts))

    def unit():
        t = take()
        if t == "!":
            return Not(unit())
        if t == "(":
            inside = either()
            if take() != ")":
                raise ConditionError(f"missing ) in {text!r}")
            return inside
        if t in "&|)":
            raise ConditionError(f"unexpected {t!r} in {text!r}")
        return Term(t.lower())

    def either():
        return several("|", lambda: several("&", unit, And), Or)

    if not marks:
        return Keywords(None)
    tree = either()
    if at < len(marks):
        raise ConditionError(f"unexpected {marks[at]!r} in {text!r}")
    return Keywords(tree)


# attributes and types


@dataclass(frozen=True)
class Attribute:
    name: str
    sign: str
    value: object

    def holds(self, c: Column) -> Column:
        """The comparison, for use in a filter: a null value satisfies none of them, and nothing hides it from the scan."""
        v = self.value
        tests = {
            "=": lambda: c == v,
            "!=": lambda: c != v,
            "<": lambda: c < v,
            "<=": lambda: c <= v,
            ">": lambda: c > v,
            ">=": lambda: c >= v,
            "in": lambda: c.isin(list(v)),
            "between": lambda: c.between(*v),
            "~": lambda: c.like(like_of(v)),
            "!~": lambda: ~c.like(like_of(v)),
        }
        return tests[self.sign]()


def like_of(wild: str) -> str:
    return re.sub(r"([%_\\])", r"\\\1", wild).replace("*", "%").replace("?", "_")


def constant(text: str) -> object:
    text = text.strip()
    if re.fullmatch(r'".*"|\'.*\'', text):
        return text[1:-1]
    for kind in (int, float):
        try:
            return kind(text)
        except ValueError:
            continue
    return text


def attr(name: str, sign: str | None = None, value: object = None) -> Attribute:
    """attr('p_size', '>=', 10) or attr('p_size >= 10')."""
    if sign is None:
        m = re.fullmatch(r"\s*(\w+)\s*(!=|<=|>=|!~|=|<|>|~|\bin\b|\bbetween\b)\s*(.+?)\s*", name)
        if not m:
            raise ConditionError(f"not an attribute condition: {name!r}")
        name, sign, raw = m.groups()
        value = tuple(constant(x) for x in raw.split(",")) if sign in ("in", "between") else raw if sign in ("~", "!~") else constant(raw)
    if sign == "between" and len(value) != 2:
        raise ConditionError("between needs two values")
    return Attribute(name, sign, tuple(value) if isinstance(value, list) else value)


@dataclass(frozen=True)
class Types:
    names: frozenset


def typ(names) -> Types:
    return Types(frozenset([names] if isinstance(names, str) else names))


# paths


@dataclass(frozen=True)
class Step:
    types: frozenset | None  # None: any type
    conditions: tuple = ()
    target: bool = False
    far: bool = False  # reached over one or more edges, not exactly one


@dataclass(frozen=True)
class Path:
    steps: tuple

    @property
    def fixed(self) -> bool:
        return not any(s.far for s in self.steps)

    @property
    def targets(self) -> list[int]:
        return [i for i, s in enumerate(self.steps) if s.target]


def path(text: str) -> Path:
    at, steps, far = 0, [], False
    one = re.compile(r"\s*(@?)\s*(\*|\w+(?:\|\w+)*)\s*((?:\[[^\]]*\])*)\s*")
    while True:
        m = one.match(text, at)
        if not m:
            raise ConditionError(f"no step at place {at} of path {text!r}")
        conditions = []
        for inside in re.findall(r"\[([^\]]*)\]", m[3]):
            kind, _, body = inside.partition(":")
            if kind.strip() not in ("kw", "attr"):
                raise ConditionError(f"a bracket begins with kw: or attr:, not {inside!r}")
            conditions.append(kw(body) if kind.strip() == "kw" else attr(body))
        steps.append(Step(None if m[2] == "*" else frozenset(m[2].split("|")), tuple(conditions), bool(m[1]), far))
        at = m.end()
        if at == len(text):
            return Path(tuple(steps))
        if text[at] != "/":
            raise ConditionError(f"expected / at place {at} of path {text!r}")
        far = text[at : at + 2] == "//"
        at += 2 if far else 1
