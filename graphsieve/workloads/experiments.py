"""The experiment workloads: path keep before rank (sampling), keep before rank (radius), rank first (index), their measures."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsieve.functions.conditions import kw, path, typ
from graphsieve.measures import golden, over_max, selectivity
from graphsieve.operators.authority import build_authority_index
from graphsieve.operators.flow import SeededFlow, global_flow, max_normalised
from graphsieve.operators.keep import ids_with_keywords, keep_keywords, keep_path, keep_type
from graphsieve.operators.layered import conjunctive_seeds, layer_seeds, layered_flow, layered_flow_of_queries
from graphsieve.operators.paths import unroll
from graphsieve.plans.chain import chain, keep, rank
from graphsieve.plans.physical import Catalogue, explain_chain
from graphsieve.workloads.common import commerce_graph, listing, ROUNDS, sql_even, sql_flow, sql_has, sql_listing, sql_over_max
from graphsieve.workloads.studies import PART_WORDS

def template_a(spark, d):
    """Rank first, by the index; then keep by path."""
    g = commerce_graph(spark, d)
    index = build_authority_index(g, ["widget"], 1e-3, SeededFlow(fixed=ROUNDS))
    c = chain(rank(kw("widget"), combine="product"), keep(path("Part/Order")), k=20)
    out = c.run(g, catalogue=Catalogue(authority=index, authority_terms=frozenset(["widget"])))
    return listing(out, out.scores, 20)


def template_b(spark, d):
    """Keep by path, then rank: one sampled operator."""
    g = commerce_graph(spark, d)
    out = chain(keep(path("Part/*/@Customer")), rank(kw("red & widget"))).run(g)
    return listing(out, out.scores, 20)


def planned_overlay(spark, d):
    """A planned chain whose rank filter has rates of its own: bounded flow up to the closure gives what the chain means."""
    g = commerce_graph(spark, d)
    own = SeededFlow(fixed=ROUNDS, rates=(("Order-Customer", 0.1), ("Order-Supplier", 0.6)))
    out = chain(keep(typ("Part"), negate=True), rank(kw("urgent"), own)).run(g, radius=64)
    return listing(out, out.scores)


def template_c(spark, d):
    """Keep not parts, rank by a word: radius-bounded flow."""
    g = commerce_graph(spark, d)
    out = chain(keep(typ("Part"), negate=True), rank(kw("urgent"), SeededFlow(fixed=3))).run(g, radius=2)
    return listing(out, out.scores, 20)


def golden_of(words):
    def run(spark, d):
        g = commerce_graph(spark, d)
        lg = unroll(g, path("Part/Order/Customer"))
        exact = over_max(layered_flow(lg, layer_seeds(lg, g, kw(words))))
        return listing(g, exact.join(golden(exact), "node_id", "left_semi"), None)

    return run


def template_b_sizes(spark, d):
    """Selectivity of the path, and the seeds of each keyword filter."""
    g = commerce_graph(spark, d)
    kept = keep_path(g, path("Part/Order/Customer"))
    sel = selectivity(g, kept)
    return sel.withColumn("seeds", F.lit(kept.nodes.join(ids_with_keywords(kept, kw("red")), "node_id", "left_semi").count()))


def seed_sizes(spark, d):
    """How many parts satisfy each of the thirty keyword filters."""
    g = keep_type(commerce_graph(spark, d), typ("Part"))
    parts = [ids_with_keywords(g, kw(w)).agg(F.lit(w).alias("query"), F.count(F.lit(1)).alias("seeds")) for w in PART_WORDS]
    return reduce(DataFrame.unionByName, parts)


def thirty_queries(spark, d):
    """(query, seeds, targets, golden) of the thirty keyword filters after the path, by exact layered flow in one job."""
    g = commerce_graph(spark, d)
    lg = unroll(g, path("Part/Order/Customer"))
    seeds = conjunctive_seeds(lg, g, {w: [x.strip() for x in w.split("&")] for w in PART_WORDS})
    flow = layered_flow_of_queries(lg, seeds)
    top = flow.groupBy("query").agg(F.max("score").alias("_hi"), F.count(F.lit(1)).alias("targets"))
    good = flow.join(F.broadcast(top), "query").filter(F.round(F.col("score") / F.col("_hi"), 9) >= 0.7).groupBy("query").agg(F.count(F.lit(1)).alias("golden"))
    return seeds.groupBy("query").agg(F.count(F.lit(1)).alias("seeds")).join(top.drop("_hi"), "query", "left").join(good, "query", "left")


def fixed_final_rank(spark, d):
    """One fixed ranking at the end: the global flow of the unfiltered graph, on what the filters left."""
    g = commerce_graph(spark, d)
    kept = keep_keywords(g, kw("red & widget"))
    return listing(kept, max_normalised(global_flow(g, fixed=ROUNDS).scores).select("node_id", "score"), 20)


def keep_only(spark, d):
    """Progressive filtering without a rank: all scores are equal."""
    g = commerce_graph(spark, d)
    out = chain(keep(typ("Part")), keep(kw("red")), keep(kw("widget"))).run(g)
    return out.ranked().select("node_type", "natural_key", "score")


def rewrites_agree(spark, d):
    """(rule, differing nodes): chains as written against the rewritten ones."""
    from graphsieve.operators.local import ContainsStep

    g = commerce_graph(spark, d)
    step, low = ContainsStep(), ContainsStep(1.0, 0.2)
    chains = {
        "commute_keeps": chain(rank(kw("red"), step), keep(kw("economy")), keep(typ("Part")), rank(kw("widget"), low)),
        "repeat_keep": chain(keep(kw("red")), keep(typ("Part")), keep(kw("red")), rank(kw("widget"), low)),
        "commute_ranks_sum": chain(keep(typ("Part")), rank(kw("red"), step, "sum"), rank(kw("widget"), low, "sum")),
        "negated": chain(keep(kw("red"), negate=True), keep(typ("Part")), keep(kw("red"), negate=True), rank(kw("widget"), low)),
    }
    parts = []
    for name, c in chains.items():
        a, b = c.run_as_written(g).ranked(), c.run(g).ranked()
        both = a.select("node_id", F.round("score", 9).alias("x")).join(b.select("node_id", F.round("score", 9).alias("y")), "node_id", "full_outer")
        parts.append(both.agg(F.lit(name).alias("rule"), F.count(F.when(~F.col("x").eqNullSafe(F.col("y")), 1)).alias("differing")))
    return reduce(DataFrame.unionByName, parts)


def plans_chosen(spark, d, word="red"):
    """(template, plan): what the planner chooses for the three templates, with an authority index built of the tables; a word that no node holds is not indexed."""
    g = commerce_graph(spark, d)
    index = build_authority_index(g, [word], 1e-3, SeededFlow(fixed=ROUNDS))
    cat = Catalogue(authority=index, authority_terms=frozenset(r["term"] for r in index.select("term").distinct().collect()), keywords=g.postings)
    rows = [(n, explain_chain(c, g, catalogue=cat)) for n, c in {"a": chain(rank(kw(word)), keep(path("Part/Order"))), "b": chain(keep(path("Part/Order")), rank(kw(word))), "c": chain(keep(kw(word)), rank(kw("widget")))}.items()]
    return spark.createDataFrame(rows, "template string, plan string")


QUERIES = {
    "template_a_index_then_path": template_a,
    "template_b_path_then_rank": template_b,
    "template_c_keep_then_rank": template_c,
    "chain_own_rates_planned": planned_overlay,
    "measure_golden_targets": golden_of("anvil"),
    "measure_selectivity_and_seeds": template_b_sizes,
    "measure_seed_sizes": seed_sizes,
    "experiment_template_b_thirty": thirty_queries,
    "baseline_fixed_final_rank": fixed_final_rank,
    "baseline_keep_only": keep_only,
    "rewrites_agree": rewrites_agree,
    "plans_chosen": plans_chosen,
}


def _sql_seeds(words: str) -> str:
    ids = " INTERSECT ".join(f"SELECT node_id FROM p WHERE term = '{w.strip()}'" for w in words.split("&"))
    return f"SELECT '{words}' AS query, count(*) AS seeds FROM ({ids})"


from graphsieve.workloads.ranks import _SAMPLED, sql_layered, sql_with  # noqa: E402

_KEPT = "kn AS (SELECT node_id FROM n WHERE node_type <> 'Part'), ke AS MATERIALIZED (SELECT * FROM e WHERE src IN (SELECT node_id FROM kn) AND dst IN (SELECT node_id FROM kn))"
_FLOORED = "SELECT kn.node_id, coalesce(greatest(score, 1e-9), 1e-9) AS score FROM kn LEFT JOIN norm USING (node_id)"
_URGENT = sql_even("SELECT node_id FROM p WHERE term = 'urgent' INTERSECT SELECT node_id FROM kn")
_AUTO = _SAMPLED.replace("term = 'red'", "term = 'red' INTERSECT SELECT node_id FROM p WHERE term = 'widget'").replace("least(1.0, weight * 100.0)", "1.0")

_ANVIL = sql_even("SELECT node_id FROM lp INTERSECT SELECT node_id FROM p WHERE term = 'anvil'")
ORACLES = {
    "template_a_index_then_path": sql_listing(
        sql_flow(sql_even(sql_has("widget"))) + f", norm AS ({sql_over_max(f'r{ROUNDS}')}), ix AS (SELECT node_id, greatest(score, 1e-9) AS score FROM norm WHERE score > 1e-3), onp AS (SELECT src AS node_id FROM e WHERE edge_type = 'Part-Order' UNION SELECT dst FROM e WHERE edge_type = 'Part-Order'), raw AS (SELECT node_id, coalesce(score, 1e-9) AS score FROM onp LEFT JOIN ix USING (node_id))",
        "SELECT node_id, score / max(score) OVER () AS score FROM raw",
        20,
    ),
    "measure_golden_targets": sql_listing(sql_layered(_ANVIL), "SELECT * FROM (SELECT node_id, score / max(score) OVER () AS score FROM y2) WHERE round(score, 9) >= 0.7", None),
    "measure_selectivity_and_seeds": sql_with(
        "kn AS (SELECT node_id FROM n WHERE (node_type IN ('Part') AND node_id IN (SELECT src FROM e WHERE edge_type = 'Part-Order')) OR (node_type = 'Order' AND node_id IN (SELECT dst FROM e WHERE edge_type = 'Part-Order')) OR (node_type = 'Customer' AND node_id IN (SELECT dst FROM e WHERE edge_type = 'Order-Customer' AND src IN (SELECT dst FROM e WHERE edge_type = 'Part-Order')))), c AS (SELECT (SELECT count(*) FROM n) AS nodes, (SELECT count(*) FROM kn) AS nodes_left, (SELECT count(*) FROM e) AS edges, (SELECT count(*) FROM e WHERE src IN (SELECT node_id FROM kn) AND dst IN (SELECT node_id FROM kn)) AS edges_left)",
        "SELECT nodes, nodes_left, edges, edges_left, round(100 * nodes_left / nodes, 4) AS node_pct, round(100 * edges_left / edges, 4) AS edge_pct, CAST((SELECT count(*) FROM kn WHERE node_id IN (SELECT node_id FROM p WHERE term = 'red')) AS INTEGER) AS seeds FROM c",
    ),
    "measure_seed_sizes": sql_with("z AS (SELECT 1)", " UNION ALL ".join(map(_sql_seeds, PART_WORDS))),
    "baseline_fixed_final_rank": sql_listing(sql_flow(sql_even("SELECT node_id FROM n")) + f", norm AS ({sql_over_max(f'r{ROUNDS}')})", f"SELECT * FROM norm WHERE node_id IN (({sql_has('red')}) INTERSECT ({sql_has('widget')}))", 20),
    "template_b_path_then_rank": sql_listing(
        _AUTO + ", top AS (SELECT node_id, sum(least(1.0, raw)) AS s FROM c2 GROUP BY 1), kn AS (SELECT DISTINCT dst AS node_id FROM l2), norm AS (SELECT node_id, s / max(s) OVER () AS score FROM top)",
        _FLOORED,
        20,
    ),
    "template_c_keep_then_rank": sql_listing(
        f"{_KEPT}, kw AS (SELECT src, dst, alpha / count(*) OVER (PARTITION BY src, edge_type) AS w FROM ke), q1 AS ({sql_has('urgent')}), q2 AS (SELECT node_id FROM q1 UNION SELECT dst FROM ke WHERE src IN (SELECT node_id FROM q1)), sub AS (SELECT * FROM kw WHERE src IN (SELECT node_id FROM q2) AND dst IN (SELECT node_id FROM q2)), "
        + sql_flow(_URGENT, rounds=3, edges="sub", weights="w")
        + f", norm AS ({sql_over_max('r3')})",
        _FLOORED,
        20,
    ),
    "chain_own_rates_planned": sql_listing(
        f"{_KEPT}, " + sql_flow(_URGENT, edges="ke", weights="(CASE edge_type WHEN 'Order-Customer' THEN 0.1 WHEN 'Order-Supplier' THEN 0.6 ELSE alpha END) / count(*) OVER (PARTITION BY src, edge_type)") + f", norm AS ({sql_over_max(f'r{ROUNDS}')})", _FLOORED
    ),
    "baseline_keep_only": sql_listing("", f"SELECT node_id, 1.0 AS score FROM n WHERE node_type = 'Part' AND node_id IN (({sql_has('red')}) INTERSECT ({sql_has('widget')}))", None),
    "rewrites_agree": "SELECT unnest(['commute_keeps', 'repeat_keep', 'commute_ranks_sum', 'negated']) AS rule, CAST(0 AS BIGINT) AS differing",
    "experiment_template_b_thirty": sql_with(
        sql_layered(sql_even("SELECT node_id FROM lp"))
        + f", q AS (SELECT unnest({PART_WORDS!r}) AS query), want AS (SELECT query, unnest(string_split(query, ' & ')) AS term FROM q), hit AS (SELECT w.query, p.node_id FROM want w JOIN p USING (term) WHERE node_id IN (SELECT node_id FROM lp) GROUP BY 1, 2 HAVING count(*) = (SELECT count(*) FROM want x WHERE x.query = w.query)), sw AS (SELECT query, node_id, 1.0 / count(*) OVER (PARTITION BY query) AS weight FROM hit), a1 AS (SELECT query, dst, sum(weight * w) AS s FROM sw JOIN l1 ON src = node_id GROUP BY 1, 2), a2 AS (SELECT query, l2.dst, sum(s * w) AS s FROM a1 JOIN l2 ON src = a1.dst GROUP BY 1, 2), t AS (SELECT query, count(*) AS targets, count(*) FILTER (WHERE round(s / hi, 9) >= 0.7) AS golden FROM (SELECT *, max(s) OVER (PARTITION BY query) AS hi FROM a2) GROUP BY 1)",
        "SELECT s.query, seeds, targets, golden FROM (SELECT query, count(*) AS seeds FROM sw GROUP BY 1) s LEFT JOIN t ON t.query = s.query",
    ),
}
