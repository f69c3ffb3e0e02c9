"""Keep and rank operators, flow and its approximations, measures, against numpy and by hand on a toy graph."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphsieve.functions.conditions import attr, kw, path, typ
from graphsieve.measures import golden, golden_by, golden_pr, rho_by, selectivity, topk_rho
from graphsieve.operators.authority import build_authority_index
from graphsieve.operators.bounded import bounded_flow, fixed_radius, marked_flow, rho_below
from graphsieve.operators.combine import WeightedSum, combine, combine_scores, normalised
from graphsieve.operators.flow import SeededFlow, global_flow, iterate, merged, place, seeded_flow, seeds_of_nodes, seeds_of_terms, weighted_edges
from graphsieve.operators.keep import keep_attribute, keep_keywords, keep_path, keep_type
from graphsieve.operators.layered import layer_seeds, layered_flow, sampled_flow, seed_scale, unclamped_scale
from graphsieve.operators.local import ContainsStep, Custom, IRScore
from graphsieve.operators.paths import unroll
from graphsieve.operators.temporal import as_of
from graphsieve.operators.structural import MinDistance, PathCount, Proximity
from graphsieve.plans.chain import chain, keep, rank
from graphsieve.plans.physical import Catalogue
from graphsieve.sources.schema import collisions, conforms
from toy import EDGES, NODES, TYPES, WORDS, fixpoint, matrix, toy


#: Near the fixpoint, with few looks at the change.
EXACT = {"tol": 1e-5, "cut_every": 3}


@pytest.fixture(scope="module")
def g(spark):
    return toy(spark)


def ids(graph):
    return sorted(r.node_id for r in graph.nodes.collect())


def values(df):
    return {r.node_id: r.score for r in df.collect()}


def test_conformance(spark, g):
    assert conforms(TYPES, g.nodes, g.base_edges).count() == 0 and collisions(g.nodes).count() == 0
    bad = g.base_edges.unionByName(spark.createDataFrame([(1, 7, "A-B", 1), (1, 99, "A-B", 1), (1, 4, "X", 1)], g.base_edges.schema))
    strange = g.nodes.unionByName(spark.createDataFrame([(50, "Z", "z"), (1, "B", "n1")], g.nodes.schema))
    assert {r.problem for r in conforms(TYPES, strange, bad).collect()} == {"undeclared node type", "two types", "ends of other types", "edge without end", "undeclared edge type"}


def test_keywords(g):
    has = {i: set(w.split()) for i, w in WORDS.items()}
    for text, test in {"red": lambda s: "red" in s, "red & small": lambda s: {"red", "small"} <= s, "!red": lambda s: "red" not in s, "blue | small & !red": lambda s: "blue" in s or "small" in s and "red" not in s, "gone": lambda s: False}.items():
        want = sorted(i for i in NODES if test(has.get(i, set())))
        assert ids(keep_keywords(g, kw(text))) == want
        assert ids(keep_keywords(g, kw(text), negate=True)) == sorted(set(NODES) - set(want))


def test_induced_edges_and_other_keeps(g):
    kept = keep_keywords(g, kw("red"))
    inside = set(ids(kept))
    assert sorted((r.src, r.dst) for r in kept.edges.collect()) == sorted((a, b) for a, b, _ in EDGES if a in inside and b in inside)
    assert ids(keep_type(g, typ("B"), negate=True)) == [1, 2, 3, 7, 8, 9]
    assert {r.edge_type for r in keep_type(g, typ({"A", "B"})).edges.collect()} == {"A-B", "B-A"}
    assert ids(keep_attribute(g, attr("size > 10"))) == [2, 3] and ids(keep_attribute(g, attr("name ~ x*"))) == [1, 3]
    assert ids(keep_attribute(g, attr("name != x"))) == [3]  # a null satisfies nothing
    with pytest.raises(ValueError):
        keep_attribute(g, attr("nowhere = 1"))
    with pytest.raises(ValueError):
        keep_type(g, typ("Nowhere"))


def walks(p_types, fits=lambda i, n: True):
    out = [[n] for n, t in NODES.items() if t == p_types[0] and fits(0, n)]
    for k, t in enumerate(p_types[1:], 1):
        out = [w + [b] for w in out for a, b, _ in EDGES if a == w[-1] and NODES[b] == t and fits(k, b)]
    return out


def test_paths(g):
    assert ids(keep_path(g, path("A/B/C"))) == sorted({n for w in walks("ABC") for n in w})
    assert ids(keep_path(g, path("@A/B/C"))) == sorted({w[0] for w in walks("ABC")})
    red = walks("ABC", lambda i, n: i or "red" in WORDS.get(n, "").split())
    assert ids(keep_path(g, path("A[kw:red]/*/@C"))) == sorted({w[2] for w in red})
    assert ids(keep_path(g, path("C/A/B/C"))) == sorted({n for w in walks("CABC") for n in w})  # a type twice
    assert ids(keep_path(g, path("A/C"))) == []
    assert ids(keep_path(g, path("A[attr:size = 10]"))) == [1]
    # far: everything on a walk from 2 to a C
    assert ids(keep_path(g, path("A[attr:size = 20]//C"))) == [1, 2, 4, 5, 7, 8]
    # keeping first restricts what a later path sees; the other way round keeps at least as much
    first = set(ids(keep_path(keep_keywords(g, kw("red")), path("A/B/C"))))
    last = set(ids(keep_keywords(keep_path(g, path("A/B/C")), kw("red"))))
    assert first <= last


def test_worked_example(g):
    c = chain(keep(path("A/B/C")), rank(kw("red"), ContainsStep(), "sum"), keep(typ("C")))
    assert values(c.run(g).ranked()) == {7: 1.0, 8: 0.75}
    assert values(c.run_as_written(g).ranked()) == {7: 1.0, 8: 0.75}


def test_combine(spark, g):
    a = spark.createDataFrame([(1, 0.5), (2, 0.2)], "node_id long, score double")
    b = spark.createDataFrame([(1, 0.4), (3, 0.9)], "node_id long, score double")
    assert values(combine_scores(a, b, "product")) == {1: 0.2}
    assert values(combine_scores(a, b, "product", "neutral")) == {1: 0.2, 2: 0.2, 3: 0.9}
    assert values(combine_scores(a, b, "max")) == {1: 0.5, 2: 0.2, 3: 0.9}
    assert values(combine_scores(a, b, WeightedSum(1, 0.5))) == pytest.approx({1: 0.7, 2: 0.2, 3: 0.45})
    both = combine(keep_type(g, typ({"A", "B"})), keep_type(g, typ({"B", "C"})), "sum")
    assert ids(both) == sorted(NODES) and both.edges.count() == 8  # those of either side
    assert values(both.ranked())[4] == 2.0 and values(both.ranked())[1] == 1.0
    with pytest.raises(ValueError):
        combine_scores(a, b, "mean", "neutral")
    assert sum(values(normalised(a, "sum")).values()) == pytest.approx(1)
    assert values(normalised(a, "minmax")) == {1: 1.0, 2: 1e-9}


def test_ranks_do_not_prune_and_order_rules(g):
    for by in (ContainsStep(), IRScore(), PathCount(2), MinDistance(2), Proximity(), SeededFlow(), Custom(lambda gr, t: gr.nodes.limit(1).select("node_id", F.lit(0.5).alias("score")))):
        out = chain(rank(kw("red & !blue"), by)).run(g, exact=True)
        got = values(out.ranked())
        assert set(got) == set(NODES) and all(0 < s <= 1 for s in got.values()), by
    one, two = (lambda f: rank(kw("red"), ContainsStep(1, 0.5), f)), (lambda f: rank(kw("blue"), ContainsStep(0.5, 1), f))
    run = lambda c: values(c.run_as_written(g).ranked())
    for f in ("product", "sum", "min", "max"):
        assert run(chain(one(f), two(f))) == pytest.approx(run(chain(two(f), one(f))))
    sums = [run(chain(*c, normalise="per_filter")) for c in ((one("sum"), two("sum")), (two("sum"), one("sum")))]
    assert sums[0] != pytest.approx(sums[1])  # why the rule is off there
    products = [run(chain(*c, normalise="per_filter")) for c in ((one("product"), two("product")), (two("product"), one("product")))]
    assert products[0] == pytest.approx(products[1])


def test_structural(g):
    hops = {r.node_id: r.score for r in MinDistance(3).term_scores(g, ["blue"]).collect()}
    assert hops == pytest.approx({2: 1, 3: 1, 9: 1, 5: 1 / 2, 7: 1 / 3, 8: 1 / 3, 1: 1 / 4})
    near = {r.node_id: r.score for r in Proximity(0.5, 3).term_scores(g, ["blue"]).collect()}
    assert near == pytest.approx({n: 0.5 ** (1 / s - 1) for n, s in hops.items()})
    m = (matrix() > 0).astype(float)
    v = np.zeros(10)
    v[[2, 3, 9]] = 1
    total = v + m @ v + m @ m @ v
    got = {r.node_id: r.score for r in PathCount(2).term_scores(g, ["blue"]).collect()}
    assert got == pytest.approx({i: x / total.max() for i, x in enumerate(total) if x})


def test_flow_is_the_fixpoint_and_linear(g):
    red = {1: 1, 3: 1, 4: 1, 7: 1}
    found = seeded_flow(g, seeds_of_terms(g, ["red", "blue"]), tol=1e-9)
    for term, seeds in (("red", red), ("blue", {2: 1, 3: 1, 9: 1})):
        want = fixpoint(seeds)
        got = values(found.scores.filter(F.col("term") == term))
        assert got == pytest.approx({i: want[i] for i in range(1, 10) if want[i] > 0}, abs=2e-4)
        assert sum(got.values()) <= 1 + 1e-9
    assert found.rounds > 1 and found.gaps[-1] < 1e-9
    world = fixpoint(dict.fromkeys(NODES, 1))
    assert values(global_flow(g, tol=1e-9).scores) == pytest.approx({i: world[i] for i in NODES}, abs=2e-4)
    both = merged([seeds_of_terms(g, ["red"]), seeds_of_terms(g, ["blue"])])
    mix = values(seeded_flow(g, both, tol=1e-10).scores)
    want = (fixpoint(red) + fixpoint({2: 1, 3: 1, 9: 1})) / 2
    assert mix == pytest.approx({i: want[i] for i in NODES if want[i] > 0}, abs=2e-4)
    few = seeded_flow(g, seeds_of_terms(g, ["red"]), tol=1e-9, cut_every=5)
    assert values(few.scores) == pytest.approx(values(found.scores.filter("term = 'red'")), abs=2e-4)


def test_radius(g):
    seeds = seeds_of_terms(g, ["small"])
    answers = list(bounded_flow(g, seeds, **EXACT))
    sizes = [a.sizes() for a in answers]
    assert sizes == sorted(sizes) and answers[-1].closed
    want = fixpoint({1: 1, 5: 1})
    assert values(answers[-1].scores) == pytest.approx({i: want[i] for i in NODES if want[i] > 0}, abs=2e-4)  # the closure has it all
    assert sizes[0] == (2, 1) and [a.touched for a in answers] == sorted(a.touched for a in answers)
    first = fixpoint({1: 1, 5: 1}, inside={1, 5})
    assert values(answers[0].scores) == pytest.approx({i: first[i] for i in (1, 5)}, abs=2e-4)
    own = next(bounded_flow(g, seeds, first=99, full_degree=False, **EXACT))  # the closure has all of its nodes' edges
    assert values(own.scores) == pytest.approx(values(answers[-1].scores), abs=2e-4)
    assert len(list(bounded_flow(g, seeds, stop=rho_below(2.0, 3)))) == 2
    assert values(next(bounded_flow(g, seeds, first=99, **EXACT)).scores) == pytest.approx(values(answers[-1].scores), abs=2e-4)
    assert values(fixed_radius(g, seeds, 2, **EXACT)) == pytest.approx(values(answers[1].scores), abs=2e-4)


def test_marked_nodes_give_the_bounded_flow(g):
    seeds = seeds_of_terms(g, ["small"])
    placed = place(weighted_edges(g).select("src", "dst", "w"))
    for a in bounded_flow(g, seeds, max_radius=3, warm=False, fixed=5):
        assert values(marked_flow(placed, seeds, a.inside, fixed=5)) == pytest.approx(values(a.scores), abs=2e-4)


def test_many_graphs_in_one_bounded_flow(spark, g):
    """Each term's nodes are its own graph: the answers are those of the graphs one by one."""
    parts = {"red": [1, 2, 3, 4, 5, 7], "blue": [2, 3, 5, 8, 9]}
    kept = spark.createDataFrame([(t, n) for t, ns in parts.items() for n in ns], "term string, node_id long")
    seeds, alone = None, {}
    for t in parts:
        sub = g.restrict(kept.filter(F.col("term") == t))
        one = seeds_of_terms(sub, [t])
        alone[t] = list(bounded_flow(sub, one, warm=False, fixed=5))
        seeds = one if seeds is None else seeds.unionByName(one)
    together = list(bounded_flow(g, seeds, kept=kept, warm=False, fixed=5))
    for i, a in enumerate(together):
        size = {r.term: (r.nodes, r.edges) for r in a.sizes_by_term().collect()}
        for t, answers in alone.items():
            want = answers[min(i, len(answers) - 1)]
            assert values(a.scores.filter(F.col("term") == t)) == pytest.approx(values(want.scores), abs=2e-4) and size[t] == want.sizes()


def test_hubs_are_shared_out(g):
    seeds = seeds_of_terms(g, ["red"])
    edges = weighted_edges(g).select("src", "dst", "w")
    one, many = place(edges), place(edges, hub=1)
    assert one.hubs is None and many.hubs is not None
    assert values(iterate(many, seeds, fixed=5).scores) == pytest.approx(values(iterate(one, seeds, fixed=5).scores), abs=2e-4)


def test_a_planned_chain_keeps_the_functions_of_its_filters(g):
    slow = SeededFlow(**EXACT, rates=(("A-B", 0.01),))
    c = chain(keep(typ({"A", "B"})), rank(kw("red"), slow))
    plain = chain(keep(typ({"A", "B"})), rank(kw("red"), SeededFlow(**EXACT)))
    want = values(c.run_as_written(g).ranked())
    assert want != pytest.approx(values(plain.run_as_written(g).ranked()))
    assert values(c.run(g, radius=None).ranked()) == pytest.approx(want, abs=2e-4)
    both = chain(rank(kw("red"), slow), rank(kw("blue"), slow))
    assert values(both.run(g, merge=True, radius=None).ranked()) == pytest.approx(values(both.run(g, merge=True, exact=True).ranked()), abs=2e-4)
    on_path = chain(keep(path("A/B/@C")), rank(kw("red"), SeededFlow(rates=(("B-C", 0.0),))))
    assert max(values(on_path.run(g, samples=50).ranked()).values()) == pytest.approx(min(values(on_path.run(g, samples=50).ranked()).values()))


def test_layers_exact_and_sampled(g):
    lg = unroll(g, path("A/B/C"))
    seeds = layer_seeds(lg, g, kw("red"))
    start = values(seeds.select("node_id", F.col("weight").alias("score")))
    assert start == {1: 1.0}  # 3 leads to no B
    v = np.zeros(10)
    v[1] = 1
    m = matrix()
    step1 = np.array([x if NODES.get(i) == "B" else 0 for i, x in enumerate(m @ v)])
    want = {i: x for i, x in enumerate(m @ step1) if NODES.get(i) == "C" and x}
    exact = values(layered_flow(lg, seeds))
    assert exact == pytest.approx(want)
    s = sampled_flow(lg, seeds, 3000)
    est = values(s.estimate())
    for n, x in exact.items():
        assert abs(est[n] - x) < 4 * math.sqrt(x / 3000) + 1e-9
    assert values(s.estimate(3000)) == est and set(values(sampled_flow(lg, seeds, 3000).estimate())) == set(est)
    assert abs(values(s.frequency())[7] - exact[7]) < 0.05
    assert unclamped_scale(seeds, lg) <= seed_scale(seeds) == 1.0
    safe = sampled_flow(lg, seeds, 5, scale="unclamped")
    assert safe.clamped.isEmpty()
    union = s.union_graph()
    assert union.edges.count() <= lg.edges.count()
    with pytest.raises(ValueError):
        unroll(g, path("A//C"))


def test_index_only_on_the_whole_graph(g):
    index = build_authority_index(g, ["red", "blue"], 0.0, SeededFlow(**EXACT))
    cat = Catalogue(authority=index, authority_terms=frozenset({"red", "blue"}))
    c = chain(rank(kw("red | blue"), SeededFlow(**EXACT)), keep(typ("A")))
    assert values(c.run(g, catalogue=cat).ranked()) == pytest.approx(values(c.run(g, exact=True).ranked()), abs=2e-4)
    after = chain(keep(typ({"A", "B"})), rank(kw("red"), SeededFlow(**EXACT)))
    assert values(after.run(g, catalogue=cat, radius=None).ranked()) == pytest.approx(values(after.run(g, exact=True).ranked()), abs=1e-5)
    with pytest.raises(ValueError):
        build_authority_index(keep_type(g, typ("A")), ["red"])


def test_path_then_rank_is_sampled(g):
    c = chain(keep(path("A/B/@C")), rank(kw("red")))
    out = values(c.run(g, samples=500).ranked())
    assert set(out) == {7, 8} and out[7] == 1.0 and 0 < out[8] < 1


def test_scores_and_views(spark, g):
    assert [r.node_id for r in g.with_scores(spark.createDataFrame([(9, 2.0)], "node_id long, score double")).top(2).collect()] == [9, 1]
    assert values(g.with_scores("global").ranked())[1] > 0
    g.create_views("toy")
    assert spark.sql("SELECT count(*) AS n FROM toy_edges e JOIN toy_nodes n ON e.src = n.node_id").first().n == len(EDGES)
    assert seeds_of_nodes(g.nodes).count() == 9


def test_rank_distance(spark):
    t = lambda d: spark.createDataFrame(list(d.items()), "node_id long, score double")
    a = {1: 0.9, 2: 0.8, 3: 0.7}
    assert topk_rho(t(a), t(a), 3) == 0
    assert topk_rho(t(a), t({4: 0.9, 5: 0.8, 6: 0.7}), 3) == pytest.approx(1)
    assert topk_rho(t(a), t({1: 0.7, 2: 0.8, 3: 0.9}), 3) == pytest.approx(math.sqrt(8 / 28))
    tied = {1: 0.5, 2: 0.5, 3: 0.1}
    assert topk_rho(t(tied), t({1: 0.5, 2: 0.4, 3: 0.1}), 3) == pytest.approx(math.sqrt(0.5 / 28))
    assert topk_rho(t(a), t(tied), 3) == topk_rho(t(tied), t(a), 3)


def test_golden(spark):
    t = lambda d: spark.createDataFrame(list(d.items()), "node_id long, score double")
    r = golden_pr(t({1: 1.0, 2: 0.8, 3: 0.1}), t({1: 0.5, 3: 0.4, 2: 0.1})).first()
    assert (r.golden, r.retrieved, r.common, r.precision, r.recall) == (2, 2, 1, 0.5, 0.5)
    r = golden_pr(t({1: 1.0, 2: 0.8}), t({1: 0.5, 3: 0.1}), by="topk").first()
    assert (r.retrieved, r.common) == (2, 1)


def test_selectivity(g):
    r = selectivity(g, keep_type(g, typ({"A", "B"}))).first()
    assert (r.nodes, r.nodes_left, r.edges, r.edges_left, r.edge_pct) == (9, 6, 10, 5, 50.0)


def test_measures_by_query_are_those_of_each_query(spark):
    import random

    rng = random.Random(4)
    exact = [(q, n, rng.randint(1, 12) / 4) for q in "ab" for n in range(30)]
    approx = [(q, i, n, rng.randint(1, 12) / 4) for q in "ab" for i in (1, 2) for n in rng.sample(range(40), 25)]
    e = spark.createDataFrame(exact, "query string, node_id long, score double")
    a = spark.createDataFrame(approx, "query string, i int, node_id long, score double")
    rho = {(r.query, r.i, r.k): r.rho for r in rho_by(e, a, ["query"], ["i"], [5, 20]).collect()}
    gold = {(r.query, r.node_id) for r in golden_by(e, ["query"]).collect()}
    for q in "ab":
        mine = e.filter(F.col("query") == q)
        assert {(q, r.node_id) for r in golden(mine).collect()} == {g_ for g_ in gold if g_[0] == q}
        for i in (1, 2):
            for k in (5, 20):
                assert rho[q, i, k] == pytest.approx(topk_rho(mine, a.filter((F.col("query") == q) & (F.col("i") == i)), k))


def test_as_of_takes_the_last_row_before(spark):
    left = spark.createDataFrame([(1, 5, "a"), (1, 1, "b"), (2, 9, "c"), (1, 7, None)], "k int, t int, x string")
    right = spark.createDataFrame([(1, 2, 20), (1, 5, 50), (1, 5, 51), (2, 10, 90)], "k int, t int, v int")
    got = {(r.k, r.t, r.x): r.found for r in as_of(left, right, "k", "t", "v", "found").collect()}
    assert got == {(1, 5, "a"): 51, (1, 1, "b"): None, (2, 9, "c"): None, (1, 7, None): 51}


def small_graphs(spark, n=40):
    """A random typed graph and two of its parts as kept (graph, node_id); seeds of two queries each."""
    import random

    from graphsieve.graph import RankedGraph
    from graphsieve.sources.commerce import TYPES

    r = random.Random(5)
    edges = sorted({(r.randrange(n), r.randrange(n), r.choice(["Nation-Customer", "Customer-Order", "Order-Part"])) for _ in range(60)})
    g = RankedGraph(TYPES, spark.createDataFrame([(i, "Part", str(i)) for i in range(n)], "node_id long, node_type string, natural_key string"), spark.createDataFrame([(*e, 1) for e in edges], "src long, dst long, edge_type string, mult long"), spark.createDataFrame([], "term string, node_id long, tf long"))
    kept = [(0, i) for i in range(n)] + [(1, i) for i in range(n) if i % 5]
    seeds = [(0, 0, 1), (0, 0, 7), (0, 1, 3), (1, 0, 1), (1, 1, 3), (1, 1, 9)]
    size = {k: sum((a, b) == k for a, b, _ in seeds) for k in {(a, b) for a, b, _ in seeds}}
    return g, spark.createDataFrame(kept, "graph int, node_id long"), spark.createDataFrame([(*s, 1.0 / size[s[:2]]) for s in seeds], "graph int, slot int, node_id long, weight double")


@pytest.mark.parametrize(("hub", "rounds", "radius"), [(10**6, 4, 2), (2, 2, 3)])
def test_all_radii_at_once_are_those_of_bounded_flow(spark, hub, rounds, radius):
    from graphsieve.operators.bounded import all_radii, bounded_flow, level_sizes, sizes_within
    from graphsieve.operators.flow import place_graphs
    from graphsieve.workloads.studies import edges_of_graphs

    g, kept, seeds = small_graphs(spark)
    placed, degrees = place_graphs(edges_of_graphs(g, kept), hub)
    assert (placed.hubs is None) == (hub > 2)
    state = all_radii(placed, seeds, 2, (radius,), rounds)
    levels, found = level_sizes(state, degrees, 2), state.collect()
    placed.release()
    name = F.concat_ws("/", "graph", "slot").alias("term")
    mine = kept.join(F.broadcast(spark.createDataFrame([(0,), (1,)], "slot int"))).select(name, "node_id")
    a = next(bounded_flow(g, seeds.select(name, "node_id", "weight"), first=radius, max_radius=radius, kept=mine, fixed=rounds))
    got = {(f"{r['graph']}/{s}", r["node_id"]): r[f"y{radius}_{s}"] for r in found for s in (0, 1)}
    assert {k: v for k, v in got.items() if v is not None} == pytest.approx({(r["term"], r["node_id"]): r["score"] for r in a.scores.collect()})
    assert {f"{i}/{s}": sizes_within(v, radius)[:2] for (i, s), v in levels.items()} == {r["term"]: (r["nodes"], r["edges"]) for r in a.sizes_by_term().collect()}


def test_terms_that_stop_for_themselves_have_the_scores_and_rounds_of_their_own_runs(spark):
    from graphsieve.operators.flow import iterate, iterate_each
    from graphsieve.workloads.studies import edges_of_graphs

    g, kept, seeds = small_graphs(spark)
    edges = edges_of_graphs(g, kept).withColumnRenamed("graph", "term").persist()
    seeds = seeds.filter("slot = 0").select(F.col("graph").alias("term"), "node_id", "weight").persist()
    got, rounds = iterate_each(edges, seeds, [0, 1, 2], cut_every=2, tol=0.05)
    assert rounds[2] == 2 and got.filter("term = 2").isEmpty()
    for t in (0, 1):
        want = iterate(edges.filter(F.col("term") == t), seeds.filter(F.col("term") == t), cut_every=2, tol=0.05)
        assert rounds[t] == want.rounds
        assert {r["node_id"]: r["score"] for r in got.filter(F.col("term") == t).collect()} == pytest.approx({r["node_id"]: r["score"] for r in want.scores.collect()})


def test_tables_of_many_rows_in_small_files_are_not_broadcast(spark, monkeypatch):
    import os

    from graphsieve.functions.scratch import settle_counted
    from graphsieve.operators import layered
    from graphsieve.operators.paths import layered_table

    held = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    ids = spark.range(3000).withColumnRenamed("id", "node_id")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    try:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "100k")
        many = settle_counted(ids.join(spark.range(20)).select("node_id", F.lit("q").alias("query")).orderBy("node_id"))
        few, none = settle_counted(ids.limit(50)), settle_counted(ids.filter("node_id < 0"))
        other = spark.range(10**6).withColumnRenamed("id", "node_id")
        assert sum(os.path.getsize(f.removeprefix("file://")) for f in many.inputFiles()) < 100_000
        assert "Broadcast" not in plan(other.join(many.filter("query > ''"), "node_id"))
        assert "BroadcastHashJoin" in plan(other.join(few, "node_id")) and none.count() == 0
        # the visits of a first layer: each seed once for every sample
        lg = layered_table(ids.limit(0).select(F.lit(0).alias("layer"), "node_id"), other.select(F.lit(0).alias("layer"), F.col("node_id").alias("src"), (F.col("node_id") % 7).alias("dst"), F.lit(0.5).alias("rate")), 2)
        first = ids.select(F.lit("q").alias("query"), "node_id", F.lit(1.0).alias("p"))
        plans = []
        monkeypatch.setattr(layered, "settle_counted", lambda df: plans.append(plan(df)) or settle_counted(df))
        visits, values, _ = layered.direct_samples(lg, first, 7, 1)
        assert len(plans) == 2 and "Broadcast" not in plans[1]
        assert visits.filter("layer = 0").count() == 21000 and values.count() == 49
        assert values.agg(F.min("p")).first()[0] == 1.0
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", held)
