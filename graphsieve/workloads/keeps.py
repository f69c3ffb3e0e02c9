"""Keep filters, their variants and the query language, over the commerce graph."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphsieve.functions.conditions import attr, kw, path, typ
from graphsieve.graph import RankedGraph
from graphsieve.operators.combine import combine_scores, normalised
from graphsieve.operators.keep import keep_attribute, keep_keywords, keep_path, keep_type
from graphsieve.operators.local import ContainsStep
from graphsieve.operators.paths import path_index
from graphsieve.operators.rank import expression_scores
from graphsieve.plans.chain import chain, keep, parse_chain, rank, simple
from graphsieve.sources.commerce import oracle_ctes
from graphsieve.sources.schema import conforms
from graphsieve.workloads.common import commerce_graph, listing, members, sql_has, sql_listing, sql_members


def by_edge_type(g: RankedGraph):
    return g.edges.groupBy("edge_type").agg(F.count(F.lit(1)).alias("n_edges"))


def sql_by_edge_type(kept: str) -> str:
    return f"WITH {oracle_ctes()}, kept AS ({kept}) SELECT edge_type, count(*) AS n_edges FROM e WHERE src IN (SELECT node_id FROM kept) AND dst IN (SELECT node_id FROM kept) GROUP BY edge_type"


RED_STEP = ContainsStep()


def w_q1(spark, d):
    g = commerce_graph(spark, d)
    c = chain(keep(path("Customer/Order/Part")), rank(kw("red"), RED_STEP, "sum"), keep(typ("Part")), k=10)
    out = c.run(g)
    return listing(out, out.scores, 10)


def w_q1_text(spark, d):
    g = commerce_graph(spark, d)
    c = parse_chain("keep path Customer/Order/Part | rank kw red by contains with sum | keep type Part | top 10", {"contains": RED_STEP})
    out = c.run(g)
    return listing(out, out.scores, c.k)


SQL_Q1 = sql_listing(
    f"onp AS (SELECT DISTINCT a.dst AS node_id FROM e a JOIN e b ON b.dst = a.src WHERE a.edge_type = 'Order-Part' AND b.edge_type = 'Customer-Order'), raw AS (SELECT node_id, CASE WHEN node_id IN ({sql_has('red')}) THEN 2.0 ELSE 1.5 END AS score FROM onp)",
    "SELECT node_id, score / max(score) OVER () AS score FROM raw",
    10,
)
_BRACKETS = "Part[kw:red]/Order/Customer[attr:c_acctbal > 5000]"
_WALK = """f2 AS (SELECT DISTINCT dst AS id FROM e WHERE edge_type = 'Part-Order' AND src IN (SELECT node_id FROM p WHERE term = 'red')),
 f3 AS (SELECT DISTINCT dst AS id FROM e WHERE edge_type = 'Order-Customer' AND src IN (SELECT id FROM f2) AND dst IN (SELECT n.node_id FROM n JOIN customer ON natural_key = CAST(c_custkey AS VARCHAR) AND node_type = 'Customer' WHERE c_acctbal > 5000)),
 b2 AS (SELECT DISTINCT src AS id FROM e WHERE edge_type = 'Order-Customer' AND src IN (SELECT id FROM f2) AND dst IN (SELECT id FROM f3)),
 b1 AS (SELECT DISTINCT src AS id FROM e WHERE edge_type = 'Part-Order' AND src IN (SELECT node_id FROM p WHERE term = 'red') AND dst IN (SELECT id FROM b2))"""
_WILD = """f2 AS (SELECT DISTINCT dst AS id FROM e WHERE src IN (SELECT node_id FROM p WHERE term = 'red' INTERSECT SELECT node_id FROM p WHERE term = 'widget') AND edge_type LIKE 'Part-%'),
 f3 AS (SELECT DISTINCT dst AS id FROM e WHERE src IN (SELECT id FROM f2) AND edge_type LIKE '%-Customer'),
 b2 AS (SELECT DISTINCT src AS id FROM e WHERE src IN (SELECT id FROM f2) AND dst IN (SELECT id FROM f3) AND edge_type LIKE '%-Customer'),
 b1 AS (SELECT DISTINCT src AS id FROM e WHERE dst IN (SELECT id FROM b2) AND src IN (SELECT node_id FROM p WHERE term = 'red' INTERSECT SELECT node_id FROM p WHERE term = 'widget'))"""


def graph_summary(spark, d):
    g = commerce_graph(spark, d)
    nodes = g.nodes.groupBy(F.col("node_type").alias("kind")).agg(F.count(F.lit(1)).alias("n"))
    return nodes.unionByName(g.edges.groupBy(F.col("edge_type").alias("kind")).agg(F.count(F.lit(1)).alias("n")))


def conformance(spark, d):
    g = commerce_graph(spark, d)
    return conforms(g.types, g.nodes, g.edges).agg(F.count(F.lit(1)).alias("violations"))


def path_by_index(spark, d):
    g, p = commerce_graph(spark, d), path(_BRACKETS)
    return members(keep_path(g, p, index=path_index(g, p)))


def two_ranks(spark, d):
    """Scores of two words on parts: 1 or .5, and 1 or .2."""
    g = keep_type(commerce_graph(spark, d), typ("Part"))
    return g, expression_scores(g, kw("red"), ContainsStep()), expression_scores(g, kw("widget"), ContainsStep(1.0, 0.2))


def combined(f):
    def run(spark, d):
        g, a, b = two_ranks(spark, d)
        return listing(g, combine_scores(a, b, f), None)

    return run


def sql_combined(f: str) -> str:
    return sql_listing(f"ab AS (SELECT node_id, CASE WHEN node_id IN ({sql_has('red')}) THEN 1.0 ELSE 0.5 END AS a, CASE WHEN node_id IN ({sql_has('widget')}) THEN 1.0 ELSE 0.2 END AS b FROM n WHERE node_type = 'Part')", f"SELECT node_id, CAST({f} AS DOUBLE) AS score FROM ab", None)


def norm_by(norm):
    def run(spark, d):
        g, a, b = two_ranks(spark, d)
        return listing(g, normalised(combine_scores(a, b, "sum"), norm), None)

    return run


def rank_tree(spark, d):
    """OR adds, AND multiplies, NOT takes from 1."""
    g = keep_type(commerce_graph(spark, d), typ("Part"))
    return listing(g, expression_scores(g, kw("red & widget | !gear"), ContainsStep()), None)


def alternating(spark, d):
    g = commerce_graph(spark, d)
    c = chain(rank(kw("red"), RED_STEP, "sum"), keep(path("Part/Order")), rank(kw("economy"), RED_STEP, "product"), keep(typ("Part")), rank(kw("widget"), ContainsStep(1.0, 0.2), "product"), keep(attr("p_size > 25")))
    out = c.run(g)
    return listing(out, out.scores, None)


SQL_ALTERNATING = sql_listing(
    f"parts AS (SELECT n.node_id FROM n JOIN part ON natural_key = CAST(p_partkey AS VARCHAR) WHERE node_type = 'Part' AND p_size > 25 AND n.node_id IN (SELECT src FROM e WHERE edge_type = 'Part-Order')), raw AS (SELECT node_id, (CASE WHEN node_id IN ({sql_has('red')}) THEN 2.0 ELSE 1.5 END) * (CASE WHEN node_id IN ({sql_has('economy')}) THEN 1.0 ELSE 0.5 END) * (CASE WHEN node_id IN ({sql_has('widget')}) THEN 1.0 ELSE 0.2 END) AS score FROM parts)",
    "SELECT node_id, score / max(score) OVER () AS score FROM raw",
    None,
)


def by_simple(order):
    def run(spark, d):
        g = commerce_graph(spark, d)
        out = simple([keep(typ("Part")), keep(attr("p_size >= 40"))], rank(kw("red"), RED_STEP), order).run(g)
        return listing(out, out.scores, None)

    return run


_SIMPLE = sql_listing(f"raw AS (SELECT n.node_id, CASE WHEN n.node_id IN ({sql_has('red')}) THEN 1.0 ELSE 0.5 END AS score FROM n JOIN part ON natural_key = CAST(p_partkey AS VARCHAR) WHERE node_type = 'Part' AND p_size >= 40)", "SELECT node_id, score / max(score) OVER () AS score FROM raw", None)

QUERIES = {
    "graph_commerce_summary": graph_summary,
    "graph_commerce_conformance": conformance,
    "w_q1_path_rank_type": w_q1,
    "w_q1_from_text": w_q1_text,
    "w_q2_target_marker": lambda s, d: members(keep_path(commerce_graph(s, d), path("@Customer/Order"))),
    "keep_keywords_tree": lambda s, d: members(keep_keywords(commerce_graph(s, d), kw("(red | blue) & !widget"))),
    "keep_keywords_pure_not": lambda s, d: members(keep_keywords(commerce_graph(s, d), kw("!economy"))).groupBy("node_type").agg(F.count(F.lit(1)).alias("n")),
    "keep_keywords_negated": lambda s, d: members(keep_keywords(commerce_graph(s, d), kw("red"), negate=True)).groupBy("node_type").agg(F.count(F.lit(1)).alias("n")),
    "keep_keywords_by_index": lambda s, d: (lambda g: members(keep_keywords(g, kw("red & widget"), index=g.postings.repartition("term"))))(commerce_graph(s, d)),
    "keep_attribute_compare": lambda s, d: members(keep_attribute(commerce_graph(s, d), attr("p_size >= 40"))),
    "keep_attribute_wildcard": lambda s, d: members(keep_attribute(commerce_graph(s, d), attr("o_orderpriority ~ 1*"))),
    "keep_attribute_not": lambda s, d: members(keep_attribute(commerce_graph(s, d), attr("p_type", "!=", "ECONOMY"))),
    "keep_attribute_in_between": lambda s, d: members(keep_attribute(keep_attribute(commerce_graph(s, d), attr("p_size between 10,20")), attr("p_type in ECONOMY,STANDARD"))),
    "keep_type_induced_edges": lambda s, d: by_edge_type(keep_type(commerce_graph(s, d), typ({"Customer", "Order"}))),
    "keep_not_type_induced_edges": lambda s, d: by_edge_type(keep_type(commerce_graph(s, d), typ("Part"), negate=True)),
    "keep_path_brackets": lambda s, d: members(keep_path(commerce_graph(s, d), path(_BRACKETS))),
    "keep_path_by_index": path_by_index,
    "keep_path_wildcard": lambda s, d: members(keep_path(commerce_graph(s, d), path("Part[kw:red & widget]/*/Customer"))).groupBy("node_type").agg(F.count(F.lit(1)).alias("n")),
    "keep_path_negated": lambda s, d: members(keep_path(commerce_graph(s, d), path("Part[kw:red]/Order"), negate=True)).groupBy("node_type").agg(F.count(F.lit(1)).alias("n")),
    "keep_path_far": lambda s, d: members(keep_path(keep_type(commerce_graph(s, d), typ({"Region", "Nation", "Supplier"})), path("Region[kw:africa]//Supplier"))).groupBy("node_type").agg(F.count(F.lit(1)).alias("n")),
    **{f"combine_{f}": combined(f) for f in ("product", "sum", "min", "max", "mean")},
    **{f"normalise_{n}": norm_by(n) for n in ("max", "sum", "minmax")},
    "rank_expression_tree": rank_tree,
    "w_alternating_chain": alternating,
    "simple_keep_first": by_simple("keep_first"),
    "simple_rank_first": by_simple("rank_first"),
}
_COUNT = "SELECT node_type, count(*) AS n FROM ({}) GROUP BY node_type"
_PART = "SELECT n.node_id FROM n JOIN part ON natural_key = CAST(p_partkey AS VARCHAR) AND node_type = 'Part' WHERE {}"
ORACLES = {
    "graph_commerce_summary": f"WITH {oracle_ctes()} SELECT node_type AS kind, count(*) AS n FROM n GROUP BY 1 UNION ALL SELECT edge_type, count(*) FROM e GROUP BY 1",
    "graph_commerce_conformance": "SELECT CAST(0 AS BIGINT) AS violations",
    "w_q1_path_rank_type": SQL_Q1,
    "w_q1_from_text": SQL_Q1,
    "w_q2_target_marker": sql_members("SELECT src FROM e WHERE edge_type = 'Customer-Order'"),
    "keep_keywords_tree": sql_members(f"(({sql_has('red')}) UNION ({sql_has('blue')})) EXCEPT ({sql_has('widget')})"),
    "keep_keywords_pure_not": _COUNT.format(sql_members(f"SELECT node_id FROM n WHERE node_id NOT IN ({sql_has('economy')})")),
    "keep_keywords_negated": _COUNT.format(sql_members(f"SELECT node_id FROM n WHERE node_id NOT IN ({sql_has('red')})")),
    "keep_keywords_by_index": sql_members(f"({sql_has('red')}) INTERSECT ({sql_has('widget')})"),
    "keep_attribute_compare": sql_members(_PART.format("p_size >= 40")),
    "keep_attribute_wildcard": sql_members("SELECT n.node_id FROM n JOIN orders ON natural_key = CAST(o_orderkey AS VARCHAR) AND node_type = 'Order' WHERE o_orderpriority LIKE '1%'"),
    "keep_attribute_not": sql_members(_PART.format("p_type <> 'ECONOMY'")),
    "keep_attribute_in_between": sql_members(_PART.format("p_size BETWEEN 10 AND 20 AND p_type IN ('ECONOMY', 'STANDARD')")),
    "keep_type_induced_edges": sql_by_edge_type("SELECT node_id FROM n WHERE node_type IN ('Customer', 'Order')"),
    "keep_not_type_induced_edges": sql_by_edge_type("SELECT node_id FROM n WHERE node_type <> 'Part'"),
    "keep_path_brackets": sql_members("SELECT id FROM b1 UNION SELECT id FROM b2 UNION SELECT id FROM f3", _WALK),
    "keep_path_by_index": sql_members("SELECT id FROM b1 UNION SELECT id FROM b2 UNION SELECT id FROM f3", _WALK),
    "keep_path_wildcard": _COUNT.format(sql_members("SELECT id FROM b1 UNION SELECT id FROM b2 UNION SELECT id FROM f3", _WILD)),
    "keep_path_negated": _COUNT.format(sql_members("SELECT node_id FROM n WHERE node_id NOT IN (SELECT src FROM e WHERE edge_type = 'Part-Order' AND src IN (SELECT node_id FROM p WHERE term = 'red') UNION SELECT dst FROM e WHERE edge_type = 'Part-Order' AND src IN (SELECT node_id FROM p WHERE term = 'red'))")),
    "keep_path_far": f"WITH RECURSIVE {oracle_ctes()}, l AS (SELECT src, dst FROM e WHERE edge_type IN ('Region-Nation', 'Nation-Region', 'Nation-Supplier', 'Supplier-Nation')), t AS (SELECT node_id AS id FROM p WHERE term = 'africa' UNION SELECT l.dst FROM l JOIN t ON l.src = t.id) SELECT node_type, count(*) AS n FROM n WHERE node_id IN (SELECT id FROM t) GROUP BY 1",
    "combine_product": sql_combined("a * b"),
    "combine_sum": sql_combined("a + b"),
    "combine_min": sql_combined("least(a, b)"),
    "combine_max": sql_combined("greatest(a, b)"),
    "combine_mean": sql_combined("(a + b) / 2"),
    "normalise_max": sql_combined("(a + b) / max(a + b) OVER ()"),
    "normalise_sum": sql_combined("(a + b) / sum(a + b) OVER ()"),
    "normalise_minmax": sql_combined("greatest(1e-9, (a + b - min(a + b) OVER ()) / (max(a + b) OVER () - min(a + b) OVER ()))"),
    "rank_expression_tree": sql_listing(f"abc AS (SELECT node_id, CASE WHEN node_id IN ({sql_has('red')}) THEN 1.0 ELSE 0.5 END AS a, CASE WHEN node_id IN ({sql_has('widget')}) THEN 1.0 ELSE 0.5 END AS b, CASE WHEN node_id IN ({sql_has('gear')}) THEN 1.0 ELSE 0.5 END AS c FROM n WHERE node_type = 'Part')", "SELECT node_id, CAST(a * b + (1 - c) AS DOUBLE) AS score FROM abc", None),
    "w_alternating_chain": SQL_ALTERNATING,
    "simple_keep_first": _SIMPLE,
    "simple_rank_first": _SIMPLE,
}
