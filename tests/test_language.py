"""Conditions, chains, rewriting and choice of operators: driver-side, but for a toy graph where a plan runs."""

import pytest

from graphsieve.functions.conditions import And, ConditionError, Keywords, Not, Or, Term, attr, kw, like_of, path, typ
from graphsieve.operators.flow import SeededFlow
from graphsieve.operators.local import ContainsStep
from graphsieve.plans import logical as lo
from graphsieve.plans.chain import ChainError, FilterChain, chain, keep, parse_chain, rank, simple, validate
from graphsieve.plans.physical import Catalogue, choose, explain_chain
from graphsieve.operators.layered import samples_needed
from toy import TYPES, toy


def test_keyword_trees():
    assert kw("red & !(widget | gear)").tree == And((Term("red"), Not(Or((Term("widget"), Term("gear"))))))
    assert kw("a | b & c").tree == Or((Term("a"), And((Term("b"), Term("c")))))
    assert kw("").tree is None and kw("RED").words == ["red"]
    for bad in ("a &", "(a", "a b", ")", "& a"):
        with pytest.raises(ConditionError):
            kw(bad)


def test_attributes_and_paths():
    assert attr("p_size >= 10") == attr("p_size", ">=", 10)
    assert attr("x in a,b").value == ("a", "b") and attr("x between 1,2.5").value == (1, 2.5)
    assert like_of("*.net?x_%") == r"%.net_x\_\%"
    p = path("Part[kw:red][attr:p_size > 3]/*/@Customer//Order|Part")
    assert [s.types for s in p.steps] == [frozenset({"Part"}), None, frozenset({"Customer"}), frozenset({"Order", "Part"})]
    assert [s.far for s in p.steps] == [False, False, False, True] and p.targets == [2] and not p.fixed and len(p.steps[0].conditions) == 2
    for bad in ("", "A/", "A[x:y]/B", "A\\B"):
        with pytest.raises(ConditionError):
            path(bad)
    with pytest.raises(ConditionError):
        attr("no sign here")


def test_what_is_not_a_chain():
    for i, bad in enumerate([rank(path("A/B")), rank(typ("A")), lo.replace(rank(kw("x")), negate=True), keep(kw("")), keep(attr("type = 1"))]):
        with pytest.raises(ChainError) as e:
            validate([keep(kw("fine")), bad])
        assert e.value.place == 1, i
    with pytest.raises(ChainError):
        validate([keep(typ("Nowhere"))], TYPES)
    with pytest.raises(ValueError):
        simple([keep(kw("a"))], keep(kw("b")))


def test_text_form():
    c = parse_chain("keep path Part/Order | rank kw red || blue by step with sum | keep not type Part | top 10", {"step": ContainsStep()})
    assert c.k == 10 and [f.soft for f in c.filters] == [False, True, False] and c.filters[2].negate
    assert c.filters[1].f == "sum" and c.filters[1].by == ContainsStep() and c.filters[1].cond == kw("red | blue")
    for bad in ("drop type A", "keep color red", "rank kw a by nobody"):
        with pytest.raises(ConditionError):
            parse_chain(bad)


def ops(*filters, **how):
    return lo.rewrite(lo.to_algebra(chain(*filters).filters), lambda k: len(str(k)), lambda r: 1.0, **how)


def test_rules():
    a, b, p = keep(kw("a")), keep(typ({"X"})), keep(path("X/Y"))
    assert ops(a, b, a).ops == ops(a, b).ops and len(ops(a, b, a).ops) == 2
    assert [type(o.cond) for o in ops(p, a, p).ops] == [type(p.cond), type(a.cond), type(p.cond)]  # path keeps stay
    fused = ops(a, keep(kw("b"), negate=True)).ops
    assert len(fused) == 1 and set(fused[0].cond.tree.parts) == {Term("a"), Not(Term("b"))}
    one, two = rank(kw("a"), ContainsStep(), "sum"), rank(kw("b"), SeededFlow(), "sum")
    cost = lambda r: 1.0 if isinstance(r.by, ContainsStep) else 2.0
    order = lambda n: [o.cond.words[0] for o in lo.order_ranks(lo.to_algebra((two, one)), cost, n).ops[::2]]
    assert order("final") == ["a", "b"] and order("per_filter") == ["b", "a"]  # sums change places only if normalised once
    mixed = lo.order_ranks(lo.to_algebra((two, rank(kw("a"), ContainsStep(), "product"))), cost, "final")
    assert mixed.applied == ()
    assert isinstance(ops(p, rank(kw("a"))).ops[0], lo.PathRank) and isinstance(ops(p, rank(kw("a")), exact=True).ops[0], lo.Keep)
    far = keep(path("X//Y"))
    assert isinstance(ops(far, rank(kw("a"))).ops[0], lo.Keep)
    assert isinstance(ops(rank(kw("a")), rank(kw("b")), merge=True).ops[0], lo.MergedRank)
    assert lo.simplified(kw("!!a & (a & b)").tree) == And((Term("a"), Term("b")))
    pulled = ops(rank(kw("a"), ContainsStep()), b)
    assert isinstance(pulled.ops[0], lo.Keep)


def test_every_row_of_the_choice():
    c = Catalogue(keywords="k", attributes={"X": type("T", (), {"columns": ["n"]})()}, paths={path("X/Y"): "p"}, authority="a", authority_terms=frozenset({"w"}), shares={attr("n > 1"): 0.9})
    how = lambda *f, cat=c, exact=False: [s.how for s in choose(lo.rewrite(lo.to_algebra(f), lambda k: 0, lambda r: 0, exact=exact), cat, exact)]
    none = Catalogue()
    assert how(keep(kw("w"))) == ["index lookup"] and how(keep(kw("w")), cat=none) == ["on the fly"]
    assert how(keep(path("X/Y"))) == ["index lookup"] and how(keep(path("X/Z"))) == ["on the fly"]
    assert how(keep(typ("X"))) == ["table scan"]
    assert how(keep(attr("n = 1"))) == ["index lookup"] and how(keep(attr("n > 1"))) == ["on the fly"] and how(keep(attr("m = 1"))) == ["on the fly"]
    assert how(rank(kw("w"))) == ["authority index lookup", "on the fly"]
    assert how(keep(kw("x")), rank(kw("w"))) == ["index lookup", "radius-bounded flow", "on the fly"]  # no index after a keep
    assert how(rank(kw("v")))[0] == "radius-bounded flow" and how(rank(kw("v")), exact=True)[0] == "exact flow"
    assert how(keep(path("X/Y")), rank(kw("w")))[0] == "graph sampling"
    assert how(rank(kw("w"), ContainsStep()))[0] == "ContainsStep"


def test_explained(spark):
    text = explain_chain(chain(keep(path("A/B")), rank(kw("red"))), toy(spark))
    assert "graph sampling" in text and "fuse_path_rank" in text and text.startswith("written:")


def test_sample_sizes():
    assert samples_needed(0.1, 0.95) == 185 and samples_needed(0.1, 0.95, 0.1) == 11067
    with pytest.raises(ValueError):
        samples_needed(0, 0.5)


def test_chain_is_a_value():
    assert FilterChain((keep(kw("a")),)).then(rank(kw("b"))).filters[1].soft
