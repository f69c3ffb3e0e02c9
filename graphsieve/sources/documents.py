"""The document graph: documents, their sources and languages, benchmark passages; citations between documents that share a rare word."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsieve.functions.text import tokens
from graphsieve.graph import RankedGraph
from graphsieve.sources.schema import EdgeType, TypeGraph

TYPES = TypeGraph(
    ("Document", "Source", "Lang", "Passage"),
    (
        EdgeType("cites", "Document", "Document", 0.5),
        EdgeType("next", "Document", "Document", 0.1),
        EdgeType("previous", "Document", "Document", 0.1),
        EdgeType("of_source", "Document", "Source", 0.1),
        EdgeType("source_of", "Source", "Document", 0.4),
        EdgeType("of_lang", "Document", "Lang", 0.05),
        EdgeType("lang_of", "Lang", "Document", 0.2),
        EdgeType("quotes", "Document", "Passage", 0.1),
        EdgeType("quoted_in", "Passage", "Document", 0.5),
    ),
)
#: A word cites if it is longer than this and this many documents hold it.
LONGER_THAN, RARE = 3, (2, 3)
PASSAGE_WORDS = 5
#: Documents of a source are put in order by ranges of so many ids.
ID_RANGE = 1 << 16


def citations(postings: DataFrame) -> DataFrame:
    """Newer to older document for each pair that shares a rare word; a word gives three pairs at most, so the cost follows the postings."""
    few = postings.filter(F.length("term") > LONGER_THAN).groupBy("term").agg(F.count(F.lit(1)).alias("df")).filter(F.col("df").between(*RARE)).select("term")
    held = postings.join(few, "term").select("term", "node_id")
    pairs = held.alias("a").join(held.alias("b"), "term").filter(F.col("a.node_id") > F.col("b.node_id"))
    return pairs.select(F.col("a.node_id").alias("src"), F.col("b.node_id").alias("dst")).distinct()


def followers(docs: DataFrame) -> DataFrame:
    """(doc_id, next_id): the document after each one in its source, by id.

    Only ids of one range are sorted together; between ranges the last id of one meets the first of the next.
    """
    ranged = docs.select("source", "doc_id", F.floor(F.col("doc_id") / ID_RANGE).alias("r"))
    inside = ranged.select("doc_id", F.lead("doc_id").over(Window.partitionBy("source", "r").orderBy("doc_id")).alias("next_id")).dropna()
    ends = ranged.groupBy("source", "r").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"))
    between = ends.select(F.col("hi").alias("doc_id"), F.lead("lo").over(Window.partitionBy("source").orderBy("r")).alias("next_id")).dropna()
    return inside.unionByName(between)


def quotations(docs: DataFrame, passages: DataFrame) -> DataFrame:
    """(doc_id, item_id) where the text holds the passage: candidates share the hash of the passage's first words, and only those are compared."""
    words = lambda c: F.filter(F.split(c, r"\s+"), lambda w: w != "")
    first = passages.filter(F.size(words(F.col("text"))) >= PASSAGE_WORDS).select("item_id", F.col("text").alias("passage"), F.xxhash64(F.slice(words(F.col("text")), 1, PASSAGE_WORDS)).alias("h"))
    shingled = docs.select("doc_id", "text", words(F.col("text")).alias("w")).filter(F.size("w") >= PASSAGE_WORDS)
    shingles = shingled.select("doc_id", F.explode(F.array_distinct(F.transform(F.sequence(F.lit(1), F.size("w") - PASSAGE_WORDS + 1), lambda i: F.xxhash64(F.slice("w", i, PASSAGE_WORDS))))).alias("h"))
    hits = shingles.join(first, "h").select("doc_id", "item_id", "passage").distinct()
    return hits.join(docs.select("doc_id", "text"), "doc_id").filter(F.col("text").contains(F.col("passage"))).select("doc_id", "item_id")


def document_graph(spark: SparkSession, sf_dir: str, quotes: bool = False) -> RankedGraph:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    ident = TYPES.number_id("Document", F.col("doc_id"))
    postings = docs.select(ident.alias("node_id"), F.explode(tokens(F.col("text"))).alias("term")).groupBy("term", "node_id").agg(F.count(F.lit(1)).alias("tf"))
    named = lambda k, c: docs.select(F.col(c).alias("natural_key")).dropna().distinct().select(TYPES.text_id(k, F.col("natural_key")).alias("node_id"), F.lit(k).alias("node_type"), "natural_key")
    nodes = docs.select(ident.alias("node_id"), F.lit("Document").alias("node_type"), F.col("doc_id").cast("string").alias("natural_key"))
    for k, c in (("Source", "source"), ("Lang", "lang")):
        nodes = nodes.unionByName(named(k, c))

    def edge(df: DataFrame, src, dst, name: str) -> DataFrame:
        return df.select(src.alias("src"), dst.alias("dst"), F.lit(name).alias("edge_type"), F.lit(1).cast("long").alias("mult")).dropna()

    follow = followers(docs).select(ident.alias("x"), TYPES.number_id("Document", F.col("next_id")).alias("y"))
    edges = citations(postings).select("src", "dst", F.lit("cites").alias("edge_type"), F.lit(1).cast("long").alias("mult"))
    parts = [edge(follow, F.col("x"), F.col("y"), "next"), edge(follow, F.col("y"), F.col("x"), "previous")]
    for k, c in (("Source", "source"), ("Lang", "lang")):
        other = TYPES.text_id(k, F.col(c))
        parts += [edge(docs.filter(F.col(c).isNotNull()), ident, other, f"of_{c}"), edge(docs.filter(F.col(c).isNotNull()), other, ident, f"{c}_of")]
    if quotes:
        passages = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
        nodes = nodes.unionByName(passages.select(TYPES.number_id("Passage", F.col("item_id")).alias("node_id"), F.lit("Passage").alias("node_type"), F.col("item_id").cast("string").alias("natural_key")))
        found = quotations(docs, passages)
        item = TYPES.number_id("Passage", F.col("item_id"))
        parts += [edge(found, ident, item, "quotes"), edge(found, item, ident, "quoted_in")]
    for p in parts:
        edges = edges.unionByName(p)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    attrs = {"Document": docs.select(ident.alias("node_id"), "doc_id", "lang", "source", "n_chars").join(labels, "doc_id", "left")}
    return RankedGraph(TYPES, nodes, edges, postings, attrs)


def oracle_ctes() -> str:
    """n, e and p (nodes, edges, postings) of this graph without quotations as DuckDB common table expressions, with the same ids."""
    big = 1 << 55
    doc = f"{TYPES.code('Document') * big} + doc_id"
    named = lambda k, c: f"{TYPES.code(k) * big} + CAST('0x' || substr(md5({c}), 1, 13) AS BIGINT)"
    rate = {t.name: t.rate for t in TYPES.edges}
    edge = lambda name, src, dst, rows: f"SELECT {src} AS src, {dst} AS dst, '{name}' AS edge_type, {rate[name]} AS alpha FROM {rows}"
    parts = [edge("cites", "x", "y", "cites"), edge("next", "x", "y", "follow"), edge("previous", "y", "x", "follow")]
    for k, c in (("Source", "source"), ("Lang", "lang")):
        rows = f"documents WHERE {c} IS NOT NULL"
        parts += [edge(f"of_{c}", doc, named(k, c), rows), edge(f"{c}_of", named(k, c), doc, rows)]
    nodes = [f"SELECT {doc} AS node_id, 'Document' AS node_type, CAST(doc_id AS VARCHAR) AS natural_key FROM documents", *(f"SELECT DISTINCT {named(k, c)}, '{k}', {c} FROM documents WHERE {c} IS NOT NULL" for k, c in (("Source", "source"), ("Lang", "lang")))]
    return (
        f"n AS MATERIALIZED ({' UNION ALL '.join(nodes)}), p AS MATERIALIZED (SELECT term, node_id, count(*) AS tf FROM (SELECT {doc} AS node_id, unnest(regexp_extract_all(lower(text), '\\p{{L}}+')) AS term FROM documents) GROUP BY 1, 2), "
        f"rare AS (SELECT term FROM p WHERE length(term) > {LONGER_THAN} GROUP BY term HAVING count(*) BETWEEN {RARE[0]} AND {RARE[1]}), held AS (SELECT term, node_id FROM p JOIN rare USING (term)), "
        f"cites AS (SELECT DISTINCT a.node_id AS x, b.node_id AS y FROM held a JOIN held b ON a.term = b.term AND a.node_id > b.node_id), "
        f"follow AS (SELECT * FROM (SELECT {doc} AS x, lead({doc}) OVER (PARTITION BY source ORDER BY doc_id) AS y FROM documents) WHERE y IS NOT NULL), e AS MATERIALIZED ({' UNION ALL '.join(parts)})"
    )
