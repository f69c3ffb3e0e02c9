"""Rank functions over the commerce graph: text relevance, structure, authority flow exact, layered, sampled and bounded."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from graphsieve.functions.conditions import attr, kw, path, typ
from graphsieve.operators.authority import build_authority_index, combined_lookup, inverted_index, write_index
from graphsieve.operators.bounded import fixed_radius
from graphsieve.operators.flow import SeededFlow, global_flow, max_normalised, merged, seeded_flow, seeds_of_nodes, seeds_of_terms
from graphsieve.operators.keep import ids_with_attribute, keep_keywords, keep_type
from graphsieve.operators.layered import layer_seeds, layered_flow, leading_to, node_sample_flow, sampled_flow, union_flow
from graphsieve.operators.local import Custom, ir_scores
from graphsieve.operators.paths import unroll
from graphsieve.operators.structural import MinDistance, PathCount, Proximity
from graphsieve.measures import targets_reached
from graphsieve.sources.commerce import oracle_ctes
from graphsieve.workloads.common import commerce_graph, listing, ROUNDS, sql_even, sql_flow, sql_has, sql_listing, sql_over_max

PATH = "Part/Order/Customer"
SAMPLES, SEED, SCALE = 7, 42, 100.0


def one_term(scores):
    return scores.select("node_id", "score")


def by_term(ranker, term="red"):
    def run(spark, d):
        g = commerce_graph(spark, d)
        return listing(g, one_term(ranker.term_scores(g, [term])))

    return run


def flow_of(make_seeds, **how):
    def run(spark, d):
        g = commerce_graph(spark, d)
        return listing(g, one_term(max_normalised(seeded_flow(g, make_seeds(g), fixed=ROUNDS, **how).scores)))

    return run


def ir(kind):
    def run(spark, d):
        g = keep_type(commerce_graph(spark, d), typ({"Part", "Order"}))
        return listing(g, one_term(ir_scores(g, ["red"], kind)))

    return run


def incoming_flow(spark, d):
    """Seeds: parts of the largest size, weighted by incoming scores that make red parts twice as good."""
    g = commerce_graph(spark, d)
    red = g.postings.filter("term = 'red'").select("node_id", F.lit(1.0).alias("hit")).distinct()
    g = g.with_scores(g.nodes.join(red, "node_id", "left").select("node_id", F.coalesce("hit", F.lit(0.5)).alias("score")))
    seeds = seeds_of_nodes(g.scored().join(ids_with_attribute(g, attr("p_size >= 45")), "node_id", "left_semi"), weight="score")
    return listing(g, one_term(max_normalised(seeded_flow(g, seeds, fixed=ROUNDS).scores)))


def layered(expr):
    def run(spark, d):
        g = commerce_graph(spark, d)
        lg = unroll(g, path(PATH))
        return listing(g, layered_flow(lg, layer_seeds(lg, g, expr)))

    return run


def layered_anywhere(spark, d):
    """Seeds in every layer of the path that hold one of the words."""
    g = commerce_graph(spark, d)
    lg = unroll(g, path(PATH))
    return listing(g, layered_flow(lg, layer_seeds(lg, g, kw("red | urgent | building"), layer="any")))


def red_samples(spark, d, prune=False):
    g = commerce_graph(spark, d)
    lg = unroll(g, path(PATH))
    seeds = layer_seeds(lg, g, kw("red"))
    to = layered_flow(lg, seeds).orderBy(F.desc(F.round("score", 9)), "node_id").limit(20) if prune else None
    return g, lg, seeds, sampled_flow(lg, seeds, SAMPLES, SEED, SCALE, to)


def sampled(spark, d):
    g, _, _, s = red_samples(spark, d)
    return listing(g, s.estimate(), None)


def sampled_progress(spark, d):
    _, _, _, s = red_samples(spark, d)
    return s.progress().groupBy("i").agg(F.count(F.lit(1)).alias("targets"), F.round(F.sum("score"), 6).alias("total"))


def sampled_reach(spark, d):
    _, _, _, s = red_samples(spark, d)
    return targets_reached(s.values, [1, 2, 3, 5, 7])


def sampled_frequency(spark, d):
    g, _, _, s = red_samples(spark, d)
    return listing(g, s.frequency(), None)


def sampled_union(spark, d):
    _, _, _, s = red_samples(spark, d)
    u = s.union_graph()
    return u.edges.groupBy("layer").agg(F.count(F.lit(1)).alias("n_edges"))


def sampled_union_flow(spark, d):
    g, _, seeds, s = red_samples(spark, d)
    return listing(g, union_flow(s, seeds), None)


def sampled_pruned(spark, d):
    g, _, _, s = red_samples(spark, d, prune=True)
    return listing(g, s.estimate(), None)


def sampled_clamped(spark, d):
    _, _, _, s = red_samples(spark, d)
    return s.clamped.agg(F.count(F.lit(1)).alias("n_clamped"))


def edge_sampling(spark, d):
    g = commerce_graph(spark, d)
    lg = unroll(g, path(PATH))
    return listing(g, node_sample_flow(lg, layer_seeds(lg, g, kw("red")), 0.25), None)


def pruned_layers(spark, d):
    g = commerce_graph(spark, d)
    lg = unroll(g, path(PATH))
    to = layered_flow(lg, layer_seeds(lg, g, kw("red"))).orderBy(F.desc(F.round("score", 9)), "node_id").limit(20)
    return leading_to(lg, to).edges.groupBy("layer").agg(F.count(F.lit(1)).alias("n_edges"))


def radius(m):
    def run(spark, d):
        g = commerce_graph(spark, d)
        return listing(g, one_term(max_normalised(fixed_radius(g, seeds_of_terms(g, ["red"]), m, fixed=ROUNDS))))

    return run


def index_lookup(spark, d):
    """Scores of two terms above a threshold, mixed two to one."""
    g = commerce_graph(spark, d)
    index = build_authority_index(g, ["red", "widget"], 0.01, SeededFlow(fixed=ROUNDS))
    return listing(g, combined_lookup(index, {"red": 2.0, "widget": 1.0}))


def bucketed_lookup(spark, d):
    """The same from tables bucketed by term: seeds by the keyword index, their mix by the authority index."""
    g = commerce_graph(spark, d)
    name = uuid.uuid4().hex
    inverted_index(g, f"keywords_{name}", 4)
    write_index(build_authority_index(g, ["red", "widget"], 0.01, SeededFlow(fixed=ROUNDS)), f"authority_{name}", 4)
    index = spark.table(f"authority_{name}")
    held = keep_keywords(g, kw("red | widget"), index=spark.table(f"keywords_{name}"))
    return listing(held, combined_lookup(index, {"red": 2.0, "widget": 1.0}))


def own_function(spark, d):
    """A user's own rank function: how many parts an order has, over the largest number."""

    def many(g, term):
        n = g.edges.filter("edge_type = 'Order-Part'").groupBy(F.col("src").alias("node_id")).agg(F.count(F.lit(1)).alias("n"))
        top = n.agg(F.max("n").alias("hi"))
        return n.join(F.broadcast(top)).select("node_id", (F.col("n") / F.col("hi")).alias("score"))

    g = commerce_graph(spark, d)
    return listing(g, one_term(Custom(many).term_scores(g, ["any"])))


def global_scores(spark, d):
    g = commerce_graph(spark, d)
    return listing(g, one_term(max_normalised(global_flow(g, fixed=ROUNDS).scores)))


def two_terms(spark, d):
    """Two terms in one job."""
    g = commerce_graph(spark, d)
    found = max_normalised(seeded_flow(g, seeds_of_terms(g, ["red", "urgent"]), fixed=ROUNDS).scores)
    return found.groupBy("term").agg(F.count(F.lit(1)).alias("nodes"), F.round(F.sum("score"), 4).alias("total"))


QUERIES = {
    "rank_bm25": ir("bm25"),
    "rank_tfidf": ir("tfidf"),
    "rank_path_count": by_term(PathCount(2)),
    "rank_min_distance": by_term(MinDistance(2)),
    "rank_proximity": by_term(Proximity(0.5, 2)),
    "rank_custom": own_function,
    "flow_seeded": flow_of(lambda g: seeds_of_terms(g, ["red"])),
    "flow_two_terms_one_job": two_terms,
    "flow_weighted_seeds": flow_of(lambda g: seeds_of_terms(g, ["red"], "ir")),
    "flow_global": global_scores,
    "flow_incoming_seeds": incoming_flow,
    "flow_merged_seeds": flow_of(lambda g: merged([seeds_of_terms(g, ["red"]), seeds_of_terms(g, ["urgent"])])),
    "flow_personal_rates": flow_of(lambda g: seeds_of_terms(g, ["red"]), rates={"Part-Order": 0.1, "Part-Supplier": 0.8}),
    "flow_by_multiplicity": flow_of(lambda g: seeds_of_terms(g, ["red"]), by_mult=True),
    "layered_flow": layered(kw("red")),
    "layered_global_flow": layered(None),
    "layered_flow_seeds_anywhere": layered_anywhere,
    "sampled_flow": sampled,
    "sampled_flow_progress": sampled_progress,
    "sampled_flow_targets_reached": sampled_reach,
    "sampled_flow_visit_frequency": sampled_frequency,
    "sampled_flow_union_graph": sampled_union,
    "sampled_flow_on_union": sampled_union_flow,
    "sampled_flow_pruned_to_golden": sampled_pruned,
    "sampled_flow_clamped": sampled_clamped,
    "edge_sampling_ablation": edge_sampling,
    "layered_graph_pruned": pruned_layers,
    "bounded_flow_radius_1": radius(1),
    "bounded_flow_radius_2": radius(2),
    "authority_index_linear_mix": index_lookup,
    "authority_index_bucketed": bucketed_lookup,
}

_WEIGHT = "weight AS MATERIALIZED (SELECT src, dst, edge_type, alpha / count(*) OVER (PARTITION BY src, edge_type) AS w FROM e)"
_RED = sql_even(sql_has("red"))
_BM = "tfs AS (SELECT p.* FROM p JOIN n USING (node_id) WHERE node_type IN ('Part', 'Order')), len AS (SELECT node_id, sum(tf) AS len FROM tfs GROUP BY 1), sz AS (SELECT count(*) AS docs, avg(len) AS mean_len FROM len), dfs AS (SELECT count(*) AS df FROM tfs WHERE term = 'red')"
_BM25 = "SELECT t.node_id, ln(1 + (docs - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len / mean_len)) AS score FROM tfs t JOIN len USING (node_id), sz, dfs WHERE term = 'red'"
_TFIDF = "SELECT t.node_id, CAST(tf AS DOUBLE) / len * ln(1 + CAST(docs AS DOUBLE) / df) AS score FROM tfs t JOIN len USING (node_id), sz, dfs WHERE term = 'red'"
_HOPS = f"ee AS MATERIALIZED (SELECT DISTINCT src, dst FROM e), h0 AS ({sql_has('red')}), h1 AS (SELECT DISTINCT dst AS node_id FROM ee WHERE src IN (SELECT node_id FROM h0) EXCEPT SELECT node_id FROM h0), h2 AS (SELECT DISTINCT dst AS node_id FROM ee WHERE src IN (SELECT node_id FROM h1) EXCEPT (SELECT node_id FROM h0 UNION SELECT node_id FROM h1)), hop AS (SELECT node_id, 0 AS hops FROM h0 UNION ALL SELECT node_id, 1 FROM h1 UNION ALL SELECT node_id, 2 FROM h2)"
_WALKS = f"ee AS MATERIALIZED (SELECT DISTINCT src, dst FROM e), k0 AS (SELECT node_id, 1.0 AS walks FROM ({sql_has('red')})), k1 AS (SELECT dst AS node_id, sum(walks) AS walks FROM k0 JOIN ee ON src = k0.node_id GROUP BY 1), k2 AS (SELECT dst AS node_id, sum(walks) AS walks FROM k1 JOIN ee ON src = k1.node_id GROUP BY 1), k AS (SELECT node_id, CAST(sum(walks) AS DOUBLE) AS score FROM (SELECT * FROM k0 UNION ALL SELECT * FROM k1 UNION ALL SELECT * FROM k2) GROUP BY 1)"


def sql_fl(seeds: str, extra: str = "", **how) -> str:
    return sql_listing((extra + ", " if extra else "") + sql_flow(seeds, **how), sql_over_max(f"r{ROUNDS}"))


# every part is in an order, and every order has a customer: a walk may begin at any part that some order holds
_LAYERS = _WEIGHT + """, lp AS (SELECT DISTINCT src AS node_id FROM e WHERE edge_type = 'Part-Order'),
 l1 AS MATERIALIZED (SELECT src, dst, w FROM weight WHERE edge_type = 'Part-Order'), l2 AS MATERIALIZED (SELECT src, dst, w FROM weight WHERE edge_type = 'Order-Customer' AND src IN (SELECT dst FROM l1))"""


def sql_layered(seeds: str) -> str:
    return f"{_LAYERS}, s0 AS ({seeds}), y1 AS (SELECT dst AS node_id, sum(weight * w) AS score FROM s0 JOIN l1 ON src = s0.node_id GROUP BY 1), y2 AS (SELECT dst AS node_id, sum(score * w) AS score FROM y1 JOIN l2 ON src = y1.node_id GROUP BY 1)"


_RED_SEED = sql_even("SELECT node_id FROM lp INTERSECT SELECT node_id FROM p WHERE term = 'red'")
_U = f"CAST(('0x' || substr(md5('{SEED}|' || sample || '|' || {{}} || '|' || node_id), 1, 8)) AS BIGINT) / 4294967296.0"
_SAMPLED = f"""{_LAYERS}, s0 AS ({_RED_SEED}), runs AS (SELECT unnest(range(1, {SAMPLES + 1})) AS sample),
 v0 AS MATERIALIZED (SELECT sample, node_id FROM s0, runs WHERE {_U.format(0)} < least(1.0, weight * {SCALE})),
 c1 AS MATERIALIZED (SELECT sample, dst AS node_id, sum(w) AS raw FROM v0 JOIN l1 ON src = v0.node_id GROUP BY 1, 2),
 v1 AS MATERIALIZED (SELECT sample, node_id FROM c1 WHERE {_U.format(1)} < least(1.0, raw)),
 c2 AS MATERIALIZED (SELECT sample, dst AS node_id, sum(w) AS raw FROM v1 JOIN l2 ON src = v1.node_id GROUP BY 1, 2),
 v2 AS MATERIALIZED (SELECT sample, node_id FROM c2 WHERE {_U.format(2)} < least(1.0, raw))"""

_EDGE_U = f"CAST(('0x' || substr(md5('{SEED}|{{}}|' || src || '|' || dst), 1, 8)) AS BIGINT) / 4294967296.0"
_PRUNED = (
    sql_layered(_RED_SEED)
    + f""", best AS (SELECT node_id FROM y2 ORDER BY round(score, 9) DESC, node_id LIMIT 20), k2 AS (SELECT * FROM l2 WHERE dst IN (SELECT node_id FROM best)), k1 AS (SELECT * FROM l1 WHERE dst IN (SELECT src FROM k2)), runs AS (SELECT unnest(range(1, {SAMPLES + 1})) AS sample),
 v0 AS MATERIALIZED (SELECT sample, node_id FROM s0, runs WHERE node_id IN (SELECT src FROM k1) AND {_U.format(0)} < least(1.0, weight * {SCALE})),
 c1 AS MATERIALIZED (SELECT sample, dst AS node_id, sum(w) AS raw FROM v0 JOIN k1 ON src = v0.node_id GROUP BY 1, 2),
 v1 AS MATERIALIZED (SELECT sample, node_id FROM c1 WHERE {_U.format(1)} < least(1.0, raw)),
 c2 AS MATERIALIZED (SELECT sample, dst AS node_id, sum(w) AS raw FROM v1 JOIN k2 ON src = v1.node_id GROUP BY 1, 2)"""
)


def sql_with(ctes: str, select: str) -> str:
    return f"WITH {oracle_ctes()}, {ctes} {select}"


def sql_radius(m: int) -> str:
    rings = "q1 AS (SELECT DISTINCT node_id FROM p WHERE term = 'red')"
    for i in range(2, m + 1):
        rings += f", q{i} AS (SELECT node_id FROM q{i - 1} UNION SELECT dst FROM e WHERE src IN (SELECT node_id FROM q{i - 1}))"
    return sql_fl(_RED, f"{_WEIGHT}, {rings}, inside AS (SELECT src, dst, w FROM weight WHERE src IN (SELECT node_id FROM q{m}) AND dst IN (SELECT node_id FROM q{m}))", edges="inside", weights="w")


_IR = "SELECT t.node_id, ln(1 + (docs - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len / mean_len)) AS score FROM p t JOIN (SELECT node_id, sum(tf) AS len FROM p GROUP BY 1) USING (node_id), (SELECT count(*) AS docs, avg(len) AS mean_len FROM (SELECT sum(tf) AS len FROM p GROUP BY node_id)), (SELECT count(*) AS df FROM p WHERE term = 'red') WHERE term = 'red'"
ORACLES = {
    "rank_bm25": sql_listing(_BM, _BM25),
    "rank_tfidf": sql_listing(_BM, _TFIDF),
    "rank_path_count": sql_listing(_WALKS, sql_over_max("k")),
    "rank_min_distance": sql_listing(_HOPS, "SELECT node_id, 1.0 / (1.0 + hops) AS score FROM hop"),
    "rank_proximity": sql_listing(_HOPS, "SELECT node_id, CAST(pow(0.5, hops) AS DOUBLE) AS score FROM hop"),
    "rank_custom": sql_listing("m AS (SELECT src AS node_id, CAST(count(*) AS DOUBLE) AS score FROM e WHERE edge_type = 'Order-Part' GROUP BY 1)", sql_over_max("m")),
    "flow_seeded": sql_fl(_RED),
    "flow_two_terms_one_job": sql_with(sql_flow(_RED, name="a") + ", " + sql_flow(sql_even(sql_has("urgent")), name="b") + f", x AS (SELECT 'red' AS term, score / max(score) OVER () AS score FROM a{ROUNDS} UNION ALL SELECT 'urgent', score / max(score) OVER () FROM b{ROUNDS})", "SELECT term, count(*) AS nodes, round(sum(score), 4) AS total FROM x GROUP BY term"),
    "flow_weighted_seeds": sql_fl(f"SELECT node_id, score / sum(score) OVER () AS weight FROM ({_IR})"),
    "flow_global": sql_fl(sql_even("SELECT node_id FROM n")),
    "flow_incoming_seeds": sql_fl(f"SELECT node_id, s / sum(s) OVER () AS weight FROM (SELECT n.node_id, CASE WHEN n.node_id IN ({sql_has('red')}) THEN 1.0 ELSE 0.5 END AS s FROM n JOIN part ON natural_key = CAST(p_partkey AS VARCHAR) AND node_type = 'Part' WHERE p_size >= 45)"),
    "flow_merged_seeds": sql_fl(f"SELECT node_id, sum(weight) / 2 AS weight FROM (SELECT * FROM ({_RED}) UNION ALL SELECT * FROM ({sql_even(sql_has('urgent'))})) GROUP BY node_id"),
    "flow_personal_rates": sql_fl(_RED, weights="(CASE edge_type WHEN 'Part-Order' THEN 0.1 WHEN 'Part-Supplier' THEN 0.8 ELSE alpha END) / count(*) OVER (PARTITION BY src, edge_type)"),
    "flow_by_multiplicity": sql_fl(_RED, weights="alpha * mult / sum(mult) OVER (PARTITION BY src, edge_type)"),
    "layered_flow": sql_listing(sql_layered(_RED_SEED), "SELECT * FROM y2"),
    "layered_global_flow": sql_listing(sql_layered(sql_even("SELECT node_id FROM lp")), "SELECT * FROM y2"),
    "layered_flow_seeds_anywhere": sql_listing(
        _LAYERS
        + ", lays AS (SELECT 0 AS layer, node_id FROM lp UNION ALL SELECT DISTINCT 1, dst FROM l1 UNION ALL SELECT DISTINCT 2, dst FROM l2), hits AS (SELECT DISTINCT node_id FROM p WHERE term IN ('red', 'urgent', 'building')), sd AS (SELECT layer, node_id, 1.0 / count(*) OVER () AS weight FROM lays WHERE node_id IN (SELECT node_id FROM hits)), y1 AS (SELECT node_id, sum(s) AS score FROM (SELECT dst AS node_id, weight * w AS s FROM sd JOIN l1 ON src = node_id WHERE layer = 0 UNION ALL SELECT node_id, weight FROM sd WHERE layer = 1) GROUP BY 1)",
        "SELECT node_id, sum(s) AS score FROM (SELECT dst AS node_id, score * w AS s FROM y1 JOIN l2 ON src = y1.node_id UNION ALL SELECT node_id, weight FROM sd WHERE layer = 2) GROUP BY 1",
    ),
    "sampled_flow": sql_listing(_SAMPLED, f"SELECT node_id, sum(least(1.0, raw)) / {SAMPLES * SCALE} AS score FROM c2 GROUP BY node_id", None),
    "sampled_flow_progress": sql_with(_SAMPLED, f"SELECT CAST(i AS INTEGER) AS i, count(*) AS targets, round(sum(score), 6) AS total FROM (SELECT i, node_id, sum(least(1.0, raw)) / (i * {SCALE}) AS score FROM c2, (SELECT unnest(range(1, {SAMPLES + 1})) AS i) WHERE sample <= i GROUP BY 1, 2) GROUP BY i"),
    "sampled_flow_targets_reached": sql_with(_SAMPLED, "SELECT CAST(i AS INTEGER) AS i, count(DISTINCT node_id) AS targets FROM c2, (SELECT unnest([1, 2, 3, 5, 7]) AS i) WHERE sample <= i GROUP BY i"),
    "sampled_flow_visit_frequency": sql_listing(_SAMPLED, f"SELECT node_id, count(*) / {SAMPLES * SCALE} AS score FROM v2 GROUP BY node_id", None),
    "sampled_flow_union_graph": sql_with(_SAMPLED, "SELECT CAST(0 AS INTEGER) AS layer, count(*) AS n_edges FROM l1 WHERE src IN (SELECT node_id FROM v0) AND dst IN (SELECT node_id FROM v1) UNION ALL SELECT 1, count(*) FROM l2 WHERE src IN (SELECT node_id FROM v1) AND dst IN (SELECT node_id FROM v2)"),
    "sampled_flow_on_union": sql_listing(_SAMPLED + ", z1 AS (SELECT dst AS node_id, sum(weight * w) AS score FROM s0 JOIN l1 ON src = s0.node_id WHERE src IN (SELECT node_id FROM v0) AND dst IN (SELECT node_id FROM v1) GROUP BY 1), z2 AS (SELECT dst AS node_id, sum(score * w) AS score FROM z1 JOIN l2 ON src = z1.node_id WHERE dst IN (SELECT node_id FROM v2) GROUP BY 1)", "SELECT * FROM z2", None),
    "sampled_flow_clamped": sql_with(_SAMPLED, "SELECT (SELECT count(*) FROM c1 WHERE raw > 1) + (SELECT count(*) FROM c2 WHERE raw > 1) AS n_clamped"),
    "layered_graph_pruned": sql_with(sql_layered(_RED_SEED) + ", best AS (SELECT node_id FROM y2 ORDER BY round(score, 9) DESC, node_id LIMIT 20), k2 AS (SELECT src, dst FROM l2 WHERE dst IN (SELECT node_id FROM best)), k1 AS (SELECT src, dst FROM l1 WHERE dst IN (SELECT src FROM k2))", "SELECT CAST(0 AS INTEGER) AS layer, count(*) AS n_edges FROM k1 UNION ALL SELECT 1, count(*) FROM k2"),
    "bounded_flow_radius_1": sql_radius(1),
    "bounded_flow_radius_2": sql_radius(2),
    "authority_index_linear_mix": sql_listing(sql_flow(_RED, name="a") + ", " + sql_flow(sql_even(sql_has("widget")), name="b") + f", ix AS (SELECT node_id, 2 * score AS s FROM ({sql_over_max(f'a{ROUNDS}')}) WHERE score > 0.01 UNION ALL SELECT node_id, score FROM ({sql_over_max(f'b{ROUNDS}')}) WHERE score > 0.01)", "SELECT node_id, sum(s) AS score FROM ix GROUP BY node_id"),
    "authority_index_bucketed": sql_listing(sql_flow(_RED, name="a") + ", " + sql_flow(sql_even(sql_has("widget")), name="b") + f", ix AS (SELECT node_id, 2 * score AS s FROM ({sql_over_max(f'a{ROUNDS}')}) WHERE score > 0.01 UNION ALL SELECT node_id, score FROM ({sql_over_max(f'b{ROUNDS}')}) WHERE score > 0.01)", f"SELECT node_id, sum(s) AS score FROM ix WHERE node_id IN (({sql_has('red')}) UNION ({sql_has('widget')})) GROUP BY node_id"),
    "edge_sampling_ablation": sql_listing(sql_layered(_RED_SEED) + ", g1 AS (SELECT * FROM l1 WHERE " + _EDGE_U.format(0) + " < 0.25), g2 AS (SELECT * FROM l2 WHERE " + _EDGE_U.format(1) + " < 0.25), z1 AS (SELECT dst AS node_id, sum(weight * w) AS score FROM s0 JOIN g1 ON src = s0.node_id GROUP BY 1)", "SELECT dst AS node_id, sum(score * w) / 0.0625 AS score FROM z1 JOIN g2 ON src = z1.node_id GROUP BY 1", None),
    "sampled_flow_pruned_to_golden": sql_listing(_PRUNED, f"SELECT node_id, sum(least(1.0, raw)) / {SAMPLES * SCALE} AS score FROM c2 GROUP BY node_id", None),
}
