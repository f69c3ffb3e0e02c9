"""The web graph: pages, their hosts and the targets of their links."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from graphsieve.functions.text import host, links, tokens
from graphsieve.graph import RankedGraph
from graphsieve.sources.schema import EdgeType, TypeGraph

TYPES = TypeGraph(
    ("Page", "Host", "LinkTarget"),
    (EdgeType("links", "Page", "LinkTarget", 0.7), EdgeType("linked_by", "LinkTarget", "Page", 0.5), EdgeType("on_host", "Page", "Host", 0.2), EdgeType("host_of", "Host", "Page", 0.4)),
)


def web_graph(spark: SparkSession, sf_dir: str) -> RankedGraph:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    ident = TYPES.number_id("Page", F.col("page_id"))
    base = pages.select(ident.alias("node_id"), "page_id", "url", host(F.col("url")).alias("host"), F.regexp_replace(F.coalesce("html", F.lit("")), r"<(script|style)[^>]*>[^<]*</(script|style)>|<[^>]*>", " ").alias("body"), links(F.coalesce("html", F.lit(""))).alias("targets"))
    refs = base.select("node_id", F.explode("targets").alias("target"))
    name = lambda df, k, c: df.select(F.col(c).alias("natural_key")).filter("natural_key <> ''").distinct().select(TYPES.text_id(k, F.col("natural_key")).alias("node_id"), F.lit(k).alias("node_type"), "natural_key")
    nodes = base.select("node_id", F.lit("Page").alias("node_type"), F.col("page_id").cast("string").alias("natural_key")).unionByName(name(base, "Host", "host")).unionByName(name(refs, "LinkTarget", "target"))
    hosted = base.filter("host <> ''").select("node_id", TYPES.text_id("Host", F.col("host")).alias("other"), F.lit(1).cast("long").alias("mult"))
    linked = refs.groupBy("node_id", TYPES.text_id("LinkTarget", F.col("target")).alias("other")).agg(F.count(F.lit(1)).alias("mult"))
    edges = None
    for df, there, back in ((linked, "links", "linked_by"), (hosted, "on_host", "host_of")):
        for a, b, k in (("node_id", "other", there), ("other", "node_id", back)):
            part = df.select(F.col(a).alias("src"), F.col(b).alias("dst"), F.lit(k).alias("edge_type"), "mult")
            edges = part if edges is None else edges.unionByName(part)
    postings = base.select("node_id", F.explode(tokens(F.col("body"))).alias("term")).groupBy("term", "node_id").agg(F.count(F.lit(1)).alias("tf"))
    targets = nodes.filter("node_type = 'LinkTarget'").select("node_id", F.col("natural_key").alias("url"))
    return RankedGraph(TYPES, nodes, edges, postings, {"Page": base.select("node_id", "url", "host"), "LinkTarget": targets})


def oracle_ctes() -> str:
    """n, e and p (nodes, edges, postings) and page (node_id, url, host) of this graph as DuckDB common table expressions, with the same ids."""
    big = 1 << 55
    hashed = lambda k, c: f"{TYPES.code(k) * big} + CAST('0x' || substr(md5({c}), 1, 13) AS BIGINT)"
    rate = {t.name: t.rate for t in TYPES.edges}
    edge = lambda name, src, dst, rows: f"SELECT {src} AS src, {dst} AS dst, '{name}' AS edge_type, {rate[name]} AS alpha FROM {rows}"
    body = r"regexp_replace(coalesce(html, ''), '<(script|style)[^>]*>[^<]*</(script|style)>|<[^>]*>', ' ', 'g')"
    return f"""page AS MATERIALIZED (SELECT {TYPES.code("Page") * big} + page_id AS node_id, page_id, url, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host, {body} AS body, html FROM pages),
    ref AS MATERIALIZED (SELECT DISTINCT node_id, unnest(regexp_extract_all(coalesce(html, ''), 'href="([^"#]+)', 1)) AS t FROM page), hosted AS (SELECT node_id, {hashed("Host", "host")} AS h FROM page WHERE host <> ''), linked AS (SELECT node_id, {hashed("LinkTarget", "t")} AS t FROM ref WHERE t <> ''),
    n AS MATERIALIZED (SELECT node_id, 'Page' AS node_type, CAST(page_id AS VARCHAR) AS natural_key FROM page UNION ALL SELECT DISTINCT {hashed("Host", "host")}, 'Host', host FROM page WHERE host <> '' UNION ALL SELECT DISTINCT {hashed("LinkTarget", "t")}, 'LinkTarget', t FROM ref WHERE t <> ''),
    e AS MATERIALIZED ({edge("links", "node_id", "t", "linked")} UNION ALL {edge("linked_by", "t", "node_id", "linked")} UNION ALL {edge("on_host", "node_id", "h", "hosted")} UNION ALL {edge("host_of", "h", "node_id", "hosted")}),
    p AS MATERIALIZED (SELECT term, node_id, count(*) AS tf FROM (SELECT node_id, unnest(regexp_extract_all(lower(body), '\\p{{L}}+')) AS term FROM page) GROUP BY 1, 2)"""
