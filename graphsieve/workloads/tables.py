"""Queries over the other graphs: documents, pages, sessions, dialogues, vectors; and the event streams."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphsieve.functions.conditions import attr, kw, like_of, path
from graphsieve.functions.scratch import new_path
from graphsieve.functions.text import host, register_term_counts
from graphsieve.operators.combine import normalised, within_chain
from graphsieve.operators.flow import SeededFlow, global_flow, max_normalised
from graphsieve.operators.local import IRScore
from graphsieve.operators.temporal import as_of
from graphsieve.plans.chain import chain, keep, rank
from graphsieve.sources.others import neighbour_keys
from graphsieve.sources.web import oracle_ctes as web_ctes
from graphsieve.streaming.ingest import counts_at, deduplicated, event_stream, incremental_counts, run_to_table, sessions, sliding_from_panes, tumbling_edges
from graphsieve.workloads.common import dialogue_graph, DIGITS, document_graph, listing, session_graph, sql_even, sql_flow, sql_listing, sql_over_max, vector_graph, web_graph


def summary(build):
    def run(spark, d):
        g = build(spark, d)
        nodes = g.nodes.groupBy(F.col("node_type").alias("kind")).agg(F.count(F.lit(1)).alias("n"))
        return nodes.unionByName(g.edges.groupBy(F.col("edge_type").alias("kind")).agg(F.count(F.lit(1)).alias("n")))

    return run


#: Pages of these hosts that hold the word, and the targets that are not asked for.
HOSTS, WORD, NOT_THIS = "*.example.net", "the", "/de"


def web_chain(spark, d):
    """Global flow, plus text rank, then pages of some hosts with a word and what else they link to, ranked by flow from the pages' scores; the marked targets stay."""
    g = web_graph(spark, d)
    flow = SeededFlow(fixed=3)
    pages, targets = f"Page[attr:host ~ {HOSTS}][kw:{WORD}]", f"LinkTarget[attr:url != {NOT_THIS}]"
    c = chain(rank(kw(""), flow, "product"), rank(kw(WORD), IRScore(), "sum"), keep(path(f"{pages}/{targets}")), rank(attr(f"host ~ {HOSTS}"), flow, "product"), keep(path(f"{pages}/@{targets}")))
    out = c.run(g)
    return listing(out, out.scores)


def web_by_hand(spark, d):
    """The same question as a plan of tables: weights of pages with the word (global rank plus text rank, normalised), summed for each domain that they point to; a link within a site has its target for a domain."""
    g = web_graph(spark, d)
    world = max_normalised(global_flow(g, fixed=3).scores).select("node_id", "score")
    text = IRScore().term_scores(g, [WORD]).select("node_id", F.col("score").alias("ir"))
    pages = g.attrs["Page"].filter(F.col("host").like(like_of(HOSTS))).select("node_id").join(text, "node_id").join(world, "node_id")
    weights = pages.select(F.col("node_id").alias("src"), (F.col("score") + F.col("ir")).alias("w"))
    total = weights.agg(F.sum("w").alias("all"))
    domain = F.coalesce(F.nullif(host(F.col("url")), F.lit("")), F.col("url")).alias("domain")
    targets = g.attrs["LinkTarget"].filter(F.col("url") != NOT_THIS).select(F.col("node_id").alias("dst"), domain)
    pointed = g.edges.filter("edge_type = 'links'").join(weights.join(F.broadcast(total)), "src").join(targets, "dst").select("src", "domain", (F.col("w") / F.col("all")).alias("w")).distinct()
    return pointed.groupBy("domain").agg(F.round(F.sum("w"), DIGITS).alias("score")).orderBy(F.desc("score"), "domain").limit(10)


def vector_neighbours(spark, d):
    """The five nearest vectors of the same label, for every vector."""
    return neighbour_keys(vector_graph(spark, d))


def web_links(spark, d):
    g = web_graph(spark, d)
    per = g.edges.filter("edge_type = 'links'").groupBy(F.col("src").alias("node_id")).agg(F.count(F.lit(1)).alias("targets"), F.sum("mult").alias("links"))
    return per.join(g.nodes, "node_id").select(F.col("natural_key").alias("page_id"), "targets", "links")


def doc_rank(spark, d):
    g = document_graph(spark, d)
    out = chain(rank(kw("that"), IRScore(), "product"), keep(kw("with"))).run_as_written(g)
    return listing(out, out.scores, 20)


def doc_quality(spark, d):
    """A rank after a keep on a joined attribute that may be missing."""
    g = document_graph(spark, d)
    out = chain(keep(attr("quality = 1")), keep(attr("lang = en")), rank(kw("that | with"), IRScore(), "product")).run(g)
    return listing(out, out.scores, 20)


def incremental(spark, d):
    """User-kind edge counts from a stream, after all batches."""
    root = new_path(spark)
    incremental_counts(event_stream(spark, f"{d}/events.parquet"), f"{root}/edges", f"{root}/progress").awaitTermination()
    return counts_at(spark, f"{root}/edges")


#: What a row of windowed edges is known by.
CELL = ["start", "user_id", "event_type"]


def streamed_hours(spark, d):
    """Hourly counts by user and kind from a stream with a watermark, as they stand when the input has ended."""
    root = new_path(spark)
    out = run_to_table(tumbling_edges(event_stream(spark, f"{d}/events.parquet", "1 day")), f"{root}/hours", f"{root}/progress", "update", CELL)
    return out.groupBy("event_type").agg(F.count(F.lit(1)).alias("cells"), F.sum("mult").alias("events"))


def streamed_unique(spark, d):
    """Events of a stream without repeated ids."""
    root = new_path(spark)
    out = run_to_table(deduplicated(event_stream(spark, f"{d}/events.parquet", "1 day")), f"{root}/unique", f"{root}/progress")
    return out.groupBy("event_type").agg(F.count(F.lit(1)).alias("events"))


def streamed_sliding(spark, d):
    """Hours that begin every quarter, from a stream, as they stand when the input has ended."""
    root = new_path(spark)
    out = sliding_from_panes(run_to_table(tumbling_edges(event_stream(spark, f"{d}/events.parquet", "1 day"), "15 minutes"), f"{root}/panes", f"{root}/progress", "update", CELL))
    return out.groupBy("event_type").agg(F.count(F.lit(1)).alias("cells"), F.sum("mult").alias("events"))


def streamed_sessions(spark, d):
    """Sessions of users from a stream, as they stand when the input has ended."""
    root = new_path(spark)
    out = run_to_table(sessions(event_stream(spark, f"{d}/events.parquet", "1 day")), f"{root}/sessions", f"{root}/progress", "complete")
    return out.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("events").alias("events"))


def last_error(spark, d):
    """Each purchase with the time of the user's last error before it."""
    e = spark.read.parquet(f"{d}/events.parquet").select("user_id", "event_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    bought = e.filter("event_type = 'purchase'").select("user_id", "t", "event_id")
    return as_of(bought, e.filter("event_type = 'error'").select("user_id", "t", F.col("t").alias("at")), "user_id", "t", "at", "last_error").select("event_id", "user_id", F.coalesce("last_error", F.lit(0).cast("long")).alias("last_error"))


def part_terms(spark, d):
    """Words of part names by the table function."""
    register_term_counts(spark)
    return spark.sql("SELECT p_partkey, t.term, t.tf FROM parquet.`{}`, LATERAL term_counts(p_name) t".format(f"{d}/part.parquet"))


def windows(spark, d):
    """Tumbling hours of events by kind."""
    e = spark.read.parquet(f"{d}/events.parquet")
    return e.groupBy(F.date_trunc("hour", "ts").alias("hour"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.date_format("hour", "yyyy-MM-dd HH").alias("hour"), "event_type", "n")


def user_sessions(spark, d):
    """Sessions with gaps of at most 30 minutes, by windows over each user's events."""
    from pyspark.sql import Window

    e = spark.read.parquet(f"{d}/events.parquet").select("user_id", "event_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    order = Window.partitionBy("user_id").orderBy("t", "event_id")
    starts = e.withColumn("new", (F.coalesce(F.col("t") - F.lag("t").over(order), F.lit(10**15)) > 30 * 60 * 1_000_000).cast("int"))
    return starts.groupBy("user_id").agg(F.sum("new").alias("sessions"), F.count(F.lit(1)).alias("events"))


def session_rank(spark, d):
    g = session_graph(spark, d)
    from graphsieve.operators.flow import seeded_flow, seeds_of_terms

    scores = max_normalised(seeded_flow(g, seeds_of_terms(g, ["error"]), by_mult=True, fixed=4).scores).select("node_id", "score")
    # ties as the SQL has them: kinds before users, then by the key as text
    return listing(g, scores).orderBy(F.desc("score"), "node_type", "natural_key").limit(20)


def mean_scores(spark, d):
    """Text rank over dialogue turns, averaged with a unit rank."""
    g = dialogue_graph(spark, d)
    out = within_chain(g, IRScore().term_scores(g, ["the"]), "mean")
    return normalised(out.scores, "sum").agg(F.round(F.sum("score"), DIGITS).alias("total"), F.count(F.lit(1)).alias("nodes"))


QUERIES = {
    "graph_documents_summary": summary(lambda s, d: document_graph(s, d, quotes=True)),
    "graph_web_summary": summary(web_graph),
    "graph_web_links": web_links,
    "graph_sessions_summary": summary(session_graph),
    "graph_dialogues_summary": summary(dialogue_graph),
    "graph_vectors_summary": summary(vector_graph),
    "graph_vectors_neighbours": vector_neighbours,
    "w_a2_web_chain": web_chain,
    "baseline_web_by_hand": web_by_hand,
    "document_rank_then_keep": doc_rank,
    "document_quality_rank": doc_quality,
    "session_flow_by_multiplicity": session_rank,
    "dialogue_mean_scores": mean_scores,
    "stream_incremental_edges": incremental,
    "stream_tumbling_hours": streamed_hours,
    "stream_deduplicated": streamed_unique,
    "stream_sliding_hours": streamed_sliding,
    "stream_sessions": streamed_sessions,
    "events_as_of_last_error": last_error,
    "terms_by_table_function": part_terms,
    "events_tumbling_hours": windows,
    "events_user_sessions": user_sessions,
}
_DOC_NODES = "SELECT 'Document' AS kind, count(*) AS n FROM documents UNION ALL SELECT 'Source', count(DISTINCT source) FROM documents UNION ALL SELECT 'Lang', count(DISTINCT lang) FROM documents UNION ALL SELECT 'Passage', count(*) FROM benchmark"
_IR = f"len AS (SELECT node_id, sum(tf) AS len FROM p GROUP BY 1), sz AS (SELECT count(*) AS docs, avg(len) AS mean_len FROM len), dfs AS (SELECT count(*) AS df FROM p WHERE term = '{WORD}'), ir AS (SELECT node_id, score / max(score) OVER () AS ir FROM (SELECT p.node_id, ln(1 + (docs - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len / mean_len)) AS score FROM p JOIN len USING (node_id), sz, dfs WHERE term = '{WORD}'))"
_WORLD = sql_flow(sql_even("SELECT node_id FROM n"), rounds=3) + f", world AS ({sql_over_max('r3')}), {_IR}, sp AS (SELECT node_id FROM page WHERE host LIKE '{HOSTS.replace('*', '%')}' AND node_id IN (SELECT node_id FROM ir))"
_NOT = f"SELECT node_id FROM n WHERE node_type = 'LinkTarget' AND natural_key <> '{NOT_THIS}'"
_ON_PATH = f"pe AS (SELECT src, dst FROM e WHERE edge_type = 'links' AND src IN (SELECT node_id FROM sp) AND dst IN ({_NOT})), kn AS (SELECT src AS node_id FROM pe UNION SELECT dst FROM pe), ke AS (SELECT * FROM e WHERE src IN (SELECT node_id FROM kn) AND dst IN (SELECT node_id FROM kn))"
_SCORED = "sc AS (SELECT n.node_id, greatest(coalesce(w.score, 1e-9), 1e-9) + greatest(coalesce(ir, 1e-9), 1e-9) AS score FROM n LEFT JOIN world w USING (node_id) LEFT JOIN ir USING (node_id))"
_SEEDED = sql_flow("SELECT node_id, score / sum(score) OVER () AS weight FROM sc WHERE node_id IN (SELECT src FROM pe)", rounds=3, edges="ke", name="f")
_KIND = "SELECT conv_id, turn FROM conversations GROUP BY 1, 2"
ORACLES = {
    "w_a2_web_chain": sql_listing(f"{_WORLD}, {_ON_PATH}, {_SCORED}, {_SEEDED}, fl AS ({sql_over_max('f3')}), allp AS (SELECT kn.node_id, sc.score * greatest(coalesce(fl.score, 1e-9), 1e-9) AS score FROM kn JOIN sc USING (node_id) LEFT JOIN fl USING (node_id)), tg AS (SELECT * FROM allp WHERE node_id IN (SELECT dst FROM pe))", "SELECT node_id, score / max(score) OVER () AS score FROM tg", graph=web_ctes()),
    "baseline_web_by_hand": f"""WITH {web_ctes()}, {_WORLD}, wt AS (SELECT node_id, (score + ir) / sum(score + ir) OVER () AS w FROM sp JOIN ir USING (node_id) JOIN world USING (node_id)),
      pt AS (SELECT DISTINCT src, coalesce(nullif(regexp_extract(natural_key, '^[a-z]+://([^/?#:]+)', 1), ''), natural_key) AS domain, w FROM e JOIN wt ON src = wt.node_id JOIN n ON n.node_id = dst WHERE edge_type = 'links' AND natural_key <> '{NOT_THIS}')
      SELECT domain, round(sum(w), {DIGITS}) AS score FROM pt GROUP BY 1 ORDER BY score DESC, domain LIMIT 10""",
    "graph_vectors_summary": "SELECT 'Vector' AS kind, count(*) AS n FROM embeddings WHERE embedding IS NOT NULL UNION ALL SELECT 'near', CAST(sum(c * least(5, c - 1)) AS BIGINT) FROM (SELECT count(*) AS c FROM embeddings WHERE embedding IS NOT NULL AND label IS NOT NULL GROUP BY label)",
    "graph_vectors_neighbours": "SELECT vec_id, near_id FROM (SELECT a.vec_id, b.vec_id AS near_id, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) DESC, b.vec_id) AS r FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id) WHERE r <= 5",
    "document_quality_rank": """WITH d AS (SELECT doc_id, text FROM documents JOIN labels USING (doc_id) WHERE quality = 1 AND lang = 'en'), w AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS term FROM d), t AS (SELECT doc_id, term, count(*) AS tf FROM w GROUP BY ALL), len AS (SELECT doc_id, sum(tf) AS len FROM t GROUP BY 1),
      sz AS (SELECT count(*) AS docs, avg(len) AS mean_len FROM len), dfs AS (SELECT term, count(*) AS df FROM t WHERE term IN ('that', 'with') GROUP BY 1),
      ir AS (SELECT doc_id, term, ln(1 + (docs - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len / mean_len)) AS s FROM t JOIN len USING (doc_id) JOIN dfs USING (term), sz),
      nm AS (SELECT doc_id, term, s / max(s) OVER (PARTITION BY term) AS s FROM ir), r AS (SELECT d.doc_id, coalesce(a.s, 1e-9) + coalesce(b.s, 1e-9) AS s FROM d LEFT JOIN nm a ON a.doc_id = d.doc_id AND a.term = 'that' LEFT JOIN nm b ON b.doc_id = d.doc_id AND b.term = 'with'),
      f AS (SELECT doc_id, round(s / max(s) OVER (), 6) AS score FROM r ORDER BY score DESC, doc_id LIMIT 20) SELECT 'Document' AS node_type, CAST(doc_id AS VARCHAR) AS natural_key, score FROM f""",
    "dialogue_mean_scores": f"SELECT 1.0 AS total, (SELECT count(*) FROM ({_KIND})) + (SELECT count(DISTINCT conv_id) FROM conversations) AS nodes",
    "graph_documents_summary": f"""WITH t AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '\\p{{L}}+')) AS term FROM documents),
      rare AS (SELECT term FROM t WHERE length(term) > 3 GROUP BY term HAVING count(*) IN (2, 3)),
      r AS (SELECT t.* FROM t JOIN rare USING (term)), cites AS (SELECT DISTINCT a.doc_id AS x, b.doc_id AS y FROM r a JOIN r b ON a.term = b.term AND a.doc_id > b.doc_id),
      q AS (SELECT count(*) AS n FROM documents d JOIN benchmark b ON contains(d.text, b.text))
      {_DOC_NODES} UNION ALL SELECT 'cites', count(*) FROM cites UNION ALL SELECT k, (SELECT count(*) - count(DISTINCT source) FROM documents) FROM (SELECT unnest(['next', 'previous']) AS k)
      UNION ALL SELECT k, (SELECT count(*) FROM documents) FROM (SELECT unnest(['of_source', 'source_of', 'of_lang', 'lang_of']) AS k) UNION ALL SELECT k, n FROM q, (SELECT unnest(['quotes', 'quoted_in']) AS k) WHERE n > 0""",
    "graph_web_links": """WITH l AS (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"#]+)', 1)) AS t FROM pages) SELECT CAST(page_id AS VARCHAR) AS page_id, count(DISTINCT t) AS targets, count(*) AS links FROM l GROUP BY 1""",
    "graph_sessions_summary": "SELECT 'User' AS kind, count(DISTINCT user_id) AS n FROM events UNION ALL SELECT 'EventKind', count(DISTINCT event_type) FROM events UNION ALL SELECT k, (SELECT count(*) FROM (SELECT DISTINCT user_id, event_type FROM events)) FROM (SELECT unnest(['does', 'done_by']) AS k)",
    "graph_dialogues_summary": "WITH t AS (SELECT DISTINCT conv_id, turn FROM conversations) SELECT 'Conversation' AS kind, count(DISTINCT conv_id) AS n FROM t UNION ALL SELECT k, (SELECT count(*) FROM t) FROM (SELECT unnest(['Turn', 'has_turn', 'in']) AS k) UNION ALL SELECT 'next_turn', (SELECT count(*) FROM t a JOIN t b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1)",
    "stream_incremental_edges": "SELECT user_id, event_type, count(*) AS mult FROM events GROUP BY 1, 2",
    "stream_tumbling_hours": "SELECT event_type, count(*) AS cells, CAST(sum(n) AS BIGINT) AS events FROM (SELECT event_type, user_id, date_trunc('hour', ts) AS h, count(*) AS n FROM events GROUP BY ALL) GROUP BY 1",
    "stream_deduplicated": "SELECT event_type, count(DISTINCT event_id) AS events FROM events GROUP BY 1",
    "stream_sliding_hours": "SELECT event_type, count(*) AS cells, CAST(sum(n) AS BIGINT) AS events FROM (SELECT event_type, user_id, time_bucket(INTERVAL 15 MINUTE, ts) - to_minutes(15 * k) AS h, count(*) AS n FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY ALL) GROUP BY 1",
    "stream_sessions": "SELECT user_id, CAST(sum(new) AS BIGINT) AS sessions, count(*) AS events FROM (SELECT user_id, CASE WHEN coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 30 MINUTE, TRUE) THEN 1 ELSE 0 END AS new FROM events) GROUP BY 1",
    "events_as_of_last_error": "SELECT a.event_id, a.user_id, coalesce(max(epoch_us(b.ts)), 0) AS last_error FROM (SELECT * FROM events WHERE event_type = 'purchase') a LEFT JOIN (SELECT * FROM events WHERE event_type = 'error') b ON a.user_id = b.user_id AND b.ts <= a.ts GROUP BY 1, 2",
    "terms_by_table_function": "SELECT p_partkey, term, CAST(count(*) AS INTEGER) AS tf FROM (SELECT p_partkey, unnest(regexp_extract_all(lower(p_name), '[a-z]+')) AS term FROM part) GROUP BY 1, 2",
    "events_tumbling_hours": "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS hour, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "events_user_sessions": "SELECT user_id, CAST(sum(new) AS BIGINT) AS sessions, count(*) AS events FROM (SELECT user_id, CASE WHEN coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL 30 MINUTE, TRUE) THEN 1 ELSE 0 END AS new FROM events) GROUP BY 1",
    "document_rank_then_keep": """WITH w AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS term FROM documents), t AS (SELECT doc_id, term, count(*) AS tf FROM w GROUP BY ALL), len AS (SELECT doc_id, sum(tf) AS len FROM t GROUP BY 1),
      sz AS (SELECT count(*) AS docs, avg(len) AS mean_len FROM len), dfs AS (SELECT count(*) AS df FROM t WHERE term = 'that'),
      ir AS (SELECT doc_id, ln(1 + (docs - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len / mean_len)) AS s FROM t JOIN len USING (doc_id), sz, dfs WHERE term = 'that'),
      nm AS (SELECT doc_id, s / max(s) OVER () AS s FROM ir), k AS (SELECT DISTINCT doc_id FROM t WHERE term = 'with'), r AS (SELECT k.doc_id, coalesce(s, 1e-9) AS s FROM k LEFT JOIN nm USING (doc_id)),
      f AS (SELECT doc_id, round(s / max(s) OVER (), 6) AS score FROM r ORDER BY score DESC, doc_id LIMIT 20)
      SELECT 'Document' AS node_type, CAST(doc_id AS VARCHAR) AS natural_key, score FROM f""",
    "session_flow_by_multiplicity": """WITH c AS (SELECT 'u' || user_id AS u, 'k' || event_type AS k, count(*) AS mult FROM events GROUP BY ALL), e AS (SELECT u AS src, k AS dst, 0.8 * mult / sum(mult) OVER (PARTITION BY u) AS w FROM c UNION ALL SELECT k, u, 0.8 * mult / sum(mult) OVER (PARTITION BY k) FROM c),
      r0 AS (SELECT 'kerror' AS n, 1.0 AS s), """
    + ", ".join(f"r{i + 1} AS (SELECT n, sum(s) AS s FROM (SELECT dst AS n, 0.85 * s * w AS s FROM r{i} JOIN e ON src = n UNION ALL SELECT 'kerror', 0.15) GROUP BY n)" for i in range(4))
    + """, f AS (SELECT n, round(s / max(s) OVER (), 6) AS score FROM r4 ORDER BY score DESC, n LIMIT 20) SELECT CASE WHEN n[1] = 'u' THEN 'User' ELSE 'EventKind' END AS node_type, n[2:] AS natural_key, score FROM f""",
    "graph_web_summary": """WITH l AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href="([^"#]+)', 1)) AS t FROM pages), h AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS h FROM pages)
      SELECT 'Page' AS kind, count(*) AS n FROM pages UNION ALL SELECT 'Host', count(DISTINCT h) FROM h WHERE h <> '' UNION ALL SELECT 'LinkTarget', count(DISTINCT t) FROM l
      UNION ALL SELECT k, (SELECT count(*) FROM l) FROM (SELECT unnest(['links', 'linked_by']) AS k) UNION ALL SELECT k, (SELECT count(*) FROM h WHERE h <> '') FROM (SELECT unnest(['on_host', 'host_of']) AS k)""",
}
