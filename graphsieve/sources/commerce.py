"""The commerce graph: regions, nations, customers, suppliers, parts and orders; line items are edges."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsieve.functions.text import tokens
from graphsieve.graph import RankedGraph
from graphsieve.sources.schema import EdgeType, TypeGraph

_PAIRS = (
    ("Region", "Nation", 0.5, 0.2),
    ("Nation", "Customer", 0.3, 0.2),
    ("Nation", "Supplier", 0.3, 0.2),
    ("Customer", "Order", 0.7, 0.3),
    ("Order", "Part", 0.5, 0.5),
    ("Order", "Supplier", 0.2, 0.2),
    ("Supplier", "Part", 0.5, 0.4),
)
TYPES = TypeGraph(
    ("Region", "Nation", "Customer", "Supplier", "Part", "Order"),
    tuple(e for a, b, there, back in _PAIRS for e in (EdgeType(f"{a}-{b}", a, b, there), EdgeType(f"{b}-{a}", b, a, back))),
)


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _ends(df: DataFrame, a: str, a_key: str, b: str, b_key: str) -> tuple[Column, Column]:
    return TYPES.number_id(a, F.col(a_key)), TYPES.number_id(b, F.col(b_key))


def _both_ways(df: DataFrame, a: str, b: str, x: Column, y: Column, many: bool) -> DataFrame:
    """Edges of a relation in both directions; parallel ones become one with their number."""
    one = df.select(x.alias("x"), y.alias("y")).dropna()
    one = one.groupBy("x", "y").agg(F.count(F.lit(1)).alias("mult")) if many else one.withColumn("mult", F.lit(1).cast("long"))
    turned = F.explode(F.array(F.struct(F.col("x").alias("src"), F.col("y").alias("dst"), F.lit(f"{a}-{b}").alias("edge_type")), F.struct(F.col("y").alias("src"), F.col("x").alias("dst"), F.lit(f"{b}-{a}").alias("edge_type"))))
    return one.select(turned.alias("e"), "mult").select("e.src", "e.dst", "e.edge_type", "mult")


def commerce_graph(spark: SparkSession, sf_dir: str) -> RankedGraph:
    t = {n: _table(spark, sf_dir, n) for n in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}
    keys = {"Region": ("region", "r_regionkey"), "Nation": ("nation", "n_nationkey"), "Customer": ("customer", "c_custkey"), "Supplier": ("supplier", "s_suppkey"), "Part": ("part", "p_partkey"), "Order": ("orders", "o_orderkey")}
    words = {"Region": F.col("r_name"), "Nation": F.col("n_name"), "Customer": F.col("c_mktsegment"), "Part": F.concat_ws(" ", "p_name", "p_type", "p_brand"), "Order": F.concat_ws(" ", "o_orderpriority", "o_orderstatus")}
    union = lambda parts: reduce(DataFrame.unionByName, parts)
    with_id = {k: t[tab].withColumn("node_id", TYPES.number_id(k, F.col(key))) for k, (tab, key) in keys.items()}
    nodes = union([with_id[k].select("node_id", F.lit(k).alias("node_type"), F.col(key).cast("string").alias("natural_key")) for k, (_, key) in keys.items()])
    posts = union([with_id[k].select("node_id", F.explode(tokens(w)).alias("term")) for k, w in words.items()]).groupBy("term", "node_id").agg(F.count(F.lit(1)).alias("tf"))
    li = t["lineitem"]
    edges = union(
        [
            _both_ways(t["nation"], "Region", "Nation", *_ends(t["nation"], "Region", "n_regionkey", "Nation", "n_nationkey"), many=False),
            _both_ways(t["customer"], "Nation", "Customer", *_ends(t["customer"], "Nation", "c_nationkey", "Customer", "c_custkey"), many=False),
            _both_ways(t["supplier"], "Nation", "Supplier", *_ends(t["supplier"], "Nation", "s_nationkey", "Supplier", "s_suppkey"), many=False),
            _both_ways(t["orders"], "Customer", "Order", *_ends(t["orders"], "Customer", "o_custkey", "Order", "o_orderkey"), many=False),
            _both_ways(li, "Order", "Part", *_ends(li, "Order", "l_orderkey", "Part", "l_partkey"), many=True),
            _both_ways(li, "Order", "Supplier", *_ends(li, "Order", "l_orderkey", "Supplier", "l_suppkey"), many=True),
            _both_ways(li, "Supplier", "Part", *_ends(li, "Supplier", "l_suppkey", "Part", "l_partkey"), many=True),
        ]
    )
    return RankedGraph(TYPES, nodes, edges, posts, with_id)


def oracle_ctes() -> str:
    """n, e and p (nodes, edges, postings) of this graph as DuckDB common table expressions, with the same ids."""
    big = 1 << 55
    node = lambda k, tab, key: f"SELECT {TYPES.code(k) * big} + {key} AS node_id, '{k}' AS node_type, CAST({key} AS VARCHAR) AS natural_key FROM {tab}"
    text = lambda k, tab, key, w: f"SELECT {TYPES.code(k) * big} + {key} AS node_id, unnest(regexp_extract_all(lower({w}), '[a-z]+')) AS term FROM {tab}"
    keys = [("Region", "region", "r_regionkey", "r_name"), ("Nation", "nation", "n_nationkey", "n_name"), ("Customer", "customer", "c_custkey", "c_mktsegment"), ("Supplier", "supplier", "s_suppkey", ""), ("Part", "part", "p_partkey", "p_name || ' ' || p_type || ' ' || p_brand"), ("Order", "orders", "o_orderkey", "o_orderpriority || ' ' || o_orderstatus")]
    rel = [("Region", "n_regionkey", "Nation", "n_nationkey", "nation"), ("Nation", "c_nationkey", "Customer", "c_custkey", "customer"), ("Nation", "s_nationkey", "Supplier", "s_suppkey", "supplier"), ("Customer", "o_custkey", "Order", "o_orderkey", "orders"), ("Order", "l_orderkey", "Part", "l_partkey", "lineitem"), ("Order", "l_orderkey", "Supplier", "l_suppkey", "lineitem"), ("Supplier", "l_suppkey", "Part", "l_partkey", "lineitem")]
    edges = []
    for (a, ak, b, bk, tab), (_, _, there, back) in zip(rel, _PAIRS, strict=True):
        x, y = f"{TYPES.code(a) * big} + {ak}", f"{TYPES.code(b) * big} + {bk}"
        one = f"(SELECT {x} AS x, {y} AS y, count(*) AS mult FROM {tab} GROUP BY 1, 2)"
        edges += [f"SELECT x AS src, y AS dst, '{a}-{b}' AS edge_type, {there} AS alpha, mult FROM {one}", f"SELECT y AS src, x AS dst, '{b}-{a}' AS edge_type, {back} AS alpha, mult FROM {one}"]
    return (
        f"n AS MATERIALIZED ({' UNION ALL '.join(node(k, tab, key) for k, tab, key, _ in keys)}), "
        f"p AS MATERIALIZED (SELECT term, node_id, count(*) AS tf FROM ({' UNION ALL '.join(text(k, tab, key, w) for k, tab, key, w in keys if w)}) GROUP BY 1, 2), "
        f"e AS MATERIALIZED ({' UNION ALL '.join(edges)})"
    )
