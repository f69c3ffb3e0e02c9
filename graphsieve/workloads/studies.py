"""The two experiments in full: sampling against exact layered flow, and growing radii against the flow on all that a keep filter left.

Thirty keyword filters after a path with a wildcard, 1 to 7 samples; twenty pairs of a keep filter and a rank word,
radii 1 to 4 and the closure, lists of 10 to 500.  Each on two graphs, all queries of an experiment in one job, keyed
by query.
"""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphsieve.functions.conditions import kw, path, typ
from graphsieve.functions.scratch import settle, settle_counted
from graphsieve.graph import RankedGraph
from graphsieve.measures import golden_by, golden_groups, OFF_BORDER, positions_by, rho_by, rho_of_positions
from graphsieve.operators.bounded import all_radii, level_sizes, ring_by_ring, seed_state, sizes_within
from graphsieve.operators.flow import iterate_each, place_graphs, seeds_of_terms, weighted_edges
from graphsieve.operators.keep import keep_keywords, keep_type
from graphsieve.operators.layered import conjunctive_seeds, direct_samples, layered_flow_of_queries
from graphsieve.operators.paths import unroll
from graphsieve.sources.commerce import oracle_ctes as commerce_ctes
from graphsieve.sources.documents import oracle_ctes as document_ctes
from graphsieve.workloads.common import commerce_graph, document_graph, ROUNDS

STEPS_I, SEED, TOP = (1, 2, 3, 5, 7), 42, 10
RADII, LISTS = (1, 2, 3, 4), (10, 50, 100, 500)

ADJECTIVES = ("small", "hot", "red", "blue", "large", "old", "cold", "new")
NOUNS = ("widget", "gear", "plate", "bolt", "rod", "ring", "gizmo", "anvil")
#: Thirty keyword filters for parts: each word, and fourteen pairs of an adjective and a noun.
PART_WORDS = [*ADJECTIVES, *NOUNS, *(f"{ADJECTIVES[i % 8]} & {NOUNS[(i * 3 + i // 8) % 8]}" for i in range(14))]
#: Words of documents; thirty filters: each of them, and pairs of neighbours.
DOC_WORDS = ("that", "with", "ther", "thon", "erth", "ered", "onnd", "reor", "aning", "tire", "atat")
DOC_FILTERS = [*DOC_WORDS, *(f"{a} & {b}" for n in (1, 2) for a, b in zip(DOC_WORDS, DOC_WORDS[n:], strict=False))][:30]
COMMERCE_PATH, DOCUMENT_PATH = "Part/*/Customer", "Document/*/Document"
#: Twenty pairs: node types kept and a word to rank by; a word kept and another.
COMMERCE_PAIRS = [
    (kept, word)
    for kept, words in (
        (("Region", "Nation", "Customer", "Supplier"), ("building", "automobile", "household", "asia")),
        (("Part", "Supplier"), ("red", "widget", "economy", "anvil")),
        (("Customer", "Order"), ("urgent", "low", "machinery", "household")),
        (("Nation", "Customer", "Order"), ("high", "furniture", "building", "medium")),
        (("Part", "Supplier", "Nation"), ("blue", "gear", "promo", "large")),
    )
    for word in words
]
DOCUMENT_PAIRS = [(a, b) for i, a in enumerate(DOC_WORDS) for b in DOC_WORDS[i + 1 : i + 4]][:20]


# sampling


def sampling_study(g: RankedGraph, along: str, filters: list[str]) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Seeds (query, node_id, weight), exact scores (query, node_id, score) and estimates (query, i, node_id, score)."""
    lg = unroll(g, path(along)).settled()
    seeds = settle_counted(conjunctive_seeds(lg, g, {w: [x.strip() for x in w.split("&")] for w in filters}))
    exact = settle_counted(layered_flow_of_queries(lg, seeds))
    top = seeds.groupBy("query").agg(F.max("weight").alias("_hi"))
    first = seeds.join(F.broadcast(top), "query").select("query", "node_id", (F.col("weight") / F.col("_hi")).alias("p"))
    _, values, _ = direct_samples(lg, first, max(STEPS_I), SEED)
    steps = F.broadcast(g.nodes.sparkSession.createDataFrame([(i,) for i in STEPS_I], "i int"))
    found = values.join(steps, F.col("sample") <= F.col("i")).groupBy("query", "i", "node_id").agg((F.sum("p") / F.col("i")).alias("score"))
    return seeds, exact, settle_counted(found)


def sampling_quality(g: RankedGraph, along: str, filters: list[str]) -> DataFrame:
    """(query, i, seeds, targets, golden, retrieved, common, precision, recall, rho) of the estimate after i samples, for every filter."""
    seeds, exact, found = sampling_study(g, along, filters)
    base = seeds.groupBy("query").agg(F.count(F.lit(1)).alias("seeds"))
    want, got = golden_by(exact, ["query"]), golden_by(found, ["query", "i"])
    sizes = found.groupBy("query", "i").agg(F.count(F.lit(1)).alias("targets"))
    golden = want.groupBy("query").agg(F.count(F.lit(1)).alias("golden"))
    retrieved = got.groupBy("query", "i").agg(F.count(F.lit(1)).alias("retrieved"))
    common = got.join(want, ["query", "node_id"]).groupBy("query", "i").agg(F.count(F.lit(1)).alias("common"))
    rho = rho_by(exact, found, ["query"], ["i"], [TOP]).drop("k")
    out = sizes.join(base, "query").join(golden, "query").join(retrieved, ["query", "i"]).join(common, ["query", "i"], "left").join(rho, ["query", "i"])
    common_ = F.coalesce("common", F.lit(0).cast("long"))
    return out.select("query", "i", "seeds", "targets", "golden", "retrieved", common_.alias("common"), F.round(common_ / F.col("retrieved"), 4).alias("precision"), F.round(common_ / F.col("golden"), 4).alias("recall"), F.round("rho", 4).alias("rho"))


def commerce_sampling(spark, d):
    return sampling_quality(commerce_graph(spark, d), COMMERCE_PATH, PART_WORDS)


def document_sampling(spark, d):
    return sampling_quality(document_graph(spark, d), DOCUMENT_PATH, DOC_FILTERS)


def by_golden_group(spark, d):
    """(grp, i): mean quality of the queries with few, some and many golden targets."""
    rows = settle(commerce_sampling(spark, d))
    groups = golden_groups(rows.select("query", "golden").distinct()).select("query", "grp")
    return rows.join(F.broadcast(groups), "query").groupBy("grp", "i").agg(F.count(F.lit(1)).alias("queries"), *(F.round(F.avg(c), 3).alias(c) for c in ("precision", "recall", "rho")))


def quality_cube(spark, d):
    """Mean quality by query and i, with subtotals."""
    return commerce_sampling(spark, d).cube("query", "i").agg(F.round(F.avg("recall"), 3).alias("recall"), F.round(F.avg("rho"), 3).alias("rho"))


# radius


def name_of(cond) -> str:
    return cond if isinstance(cond, str) else "+".join(cond)


def edges_of_graphs(g: RankedGraph, kept: DataFrame, names: list[str] | None = None) -> DataFrame:
    """(graph, src, dst, w) of many induced graphs, kept (graph, node_id); names: the edge types that any of them can have.  A node's graphs travel as one array, so an edge is one row until its weight is known to be wanted."""
    alpha = F.broadcast(g.nodes.sparkSession.createDataFrame(sorted(g.types.rates().items()), "edge_type string, alpha double"))
    held = settle(kept.groupBy("node_id").agg(F.collect_set("graph").alias("gs")))
    found = g.edges if names is None else g.edges.filter(F.col("edge_type").isin(*names))
    both = found.join(held.select(F.col("node_id").alias("dst"), F.col("gs").alias("b")), "dst").join(held.select(F.col("node_id").alias("src"), F.col("gs").alias("a")), "src")
    own = both.join(alpha, "edge_type").select(F.explode(F.array_intersect("a", "b")).alias("graph"), "src", "dst", "edge_type", "alpha")
    out = F.count(F.lit(1)).over(Window.partitionBy("graph", "src", "edge_type"))
    return own.select("graph", "src", "dst", (F.col("alpha") / out).alias("w"))


def radius_quality(g: RankedGraph, pairs: list[tuple]) -> DataFrame:
    """(query, radius, nodes, edges, rho_10, rho_50, ...): for every pair and M = 1 to 4 and the closure (0), against the flow on all that the keep filter left."""
    spark = g.nodes.sparkSession
    conds = list(dict.fromkeys(c for c, _ in pairs))
    words = [list(dict.fromkeys(w for c, w in pairs if c == cond)) for cond in conds]
    slots = max(map(len, words))
    live = None if any(isinstance(c, str) for c in conds) else sorted({n for c in conds for n in g.types.within(frozenset(c))})
    parts = [keep_keywords(g, kw(c)).nodes if isinstance(c, str) else keep_type(g, typ(set(c))).nodes for c in conds]
    kept = settle(reduce(DataFrame.unionByName, [p.select(F.lit(i).alias("graph"), "node_id") for i, p in enumerate(parts)]))
    asked = F.broadcast(spark.createDataFrame([(i, s, w) for i, ws in enumerate(words) for s, w in enumerate(ws)], "graph int, slot int, term string"))
    hit = g.postings.filter(F.col("term").isin(*sorted({w for _, w in pairs}))).select("term", "node_id").distinct().join(asked, "term").join(kept, ["graph", "node_id"]).select("graph", "slot", "node_id")
    hit = settle(hit)
    total = hit.groupBy("graph", "slot").agg(F.count(F.lit(1)).alias("_all"))
    seeds = hit.join(F.broadcast(total), ["graph", "slot"]).select("graph", "slot", "node_id", (F.lit(1.0) / F.col("_all")).alias("weight"))
    placed, degrees = place_graphs(edges_of_graphs(g, kept, live))
    try:
        found = all_radii(placed, seeds, slots, RADII, ROUNDS)
    finally:
        placed.release()
    levels = level_sizes(found, degrees, slots)
    sizes = [(i, s, f"{name_of(conds[i])} > {words[i][s]}", m, m == 0 or m >= max(v), *sizes_within(v, m or max(v))[:2]) for (i, s), v in levels.items() for m in (*RADII, 0)]
    sizes = F.broadcast(spark.createDataFrame(sizes, "graph int, slot int, query string, radius int, closed boolean, nodes long, edges long"))
    # flow on all never leaves the closure: where a radius holds it, both rankings are one
    listed = lambda cells: found.select("graph", "node_id", F.explode(F.array(*cells)).alias("e")).select("graph", "e.*", "node_id").filter("score is not null")
    cell = lambda s, c, m: F.struct(F.lit(s).alias("slot"), F.lit(m).alias("radius"), F.col(c).alias("score"))
    key = ["graph", "slot", "radius"]
    whole = settle(positions_by(listed([cell(s, f"x{s}", -1) for s in range(slots)]), key, list(LISTS)).drop("radius"))
    shown = sizes.select(*key, "closed")
    near = listed([cell(s, f"y{m}_{s}", m) for m in RADII for s in range(slots)]).join(shown.filter("not closed"), key, "left_semi")
    x, same = whole.join(shown.drop("closed"), ["graph", "slot"]), whole.join(shown.filter("closed").drop("closed"), ["graph", "slot"])
    rho = rho_of_positions(x, positions_by(near, key, list(LISTS)).unionByName(same), key)
    wide = rho.groupBy(*key).agg(*(F.round(F.max(F.when(F.col("k") == k, F.col("rho"))), 4).alias(f"rho_{k}") for k in LISTS))
    return wide.join(sizes, key).select("query", "radius", "nodes", "edges", *(f"rho_{k}" for k in LISTS))


def commerce_radius(spark, d):
    return radius_quality(commerce_graph(spark, d), COMMERCE_PAIRS)


def document_radius(spark, d):
    return radius_quality(document_graph(spark, d), DOCUMENT_PAIRS)


def radius_means(spark, d):
    """(radius): mean sizes and rank distances over the twenty pairs of the document graph."""
    return document_radius(spark, d).groupBy("radius").agg(F.count(F.lit(1)).alias("queries"), F.round(F.avg("nodes"), 3).alias("nodes"), F.round(F.avg("edges"), 3).alias("edges"), *(F.round(F.avg(f"rho_{k}"), 3).alias(f"rho_{k}") for k in LISTS))


def radius_table(spark, d):
    """(query, radius, nodes, edges, rounds, touched, rho, closed) of four keep filters, converged and warm-started, up to the closure; touched: edges looked at."""
    com, doc = commerce_graph(spark, d), document_graph(spark, d)
    cases = [
        ("type Document > ered", keep_type(doc, typ("Document")), "ered"),
        ("not type Part+Order > building", keep_type(com, typ({"Part", "Order"}), negate=True), "building"),
        ("kw that > ered", keep_keywords(doc, kw("that")), "ered"),
        ("kw with > thon", keep_keywords(doc, kw("with")), "thon"),
    ]
    spark, every = com.nodes.sparkSession, list(range(len(cases)))
    own = settle(reduce(DataFrame.unionByName, [weighted_edges(g).select(F.lit(i).alias("graph"), "src", "dst", "w") for i, (_, g, _) in enumerate(cases)]))
    seeds = settle(reduce(DataFrame.unionByName, [seeds_of_terms(g, [word]).select(F.lit(i).alias("graph"), F.lit(0).alias("slot"), "node_id", "weight") for i, (_, g, word) in enumerate(cases)]))
    held = dict(reduce(DataFrame.unionByName, [g.nodes.select(F.lit(i).alias("graph")) for i, (_, g, _) in enumerate(cases)]).groupBy("graph").count().collect())
    placed, degrees = place_graphs(own)
    try:
        state = ring_by_ring(placed, seed_state(seeds, 1), 1, 1)
        levels = level_sizes(state, degrees, 1)
        total = dict(degrees.groupBy("graph").agg(F.sum("deg")).collect())
        flows = replace(placed, edges=placed.edges.withColumnRenamed("graph", "term"), hubs=None if placed.hubs is None else placed.hubs.withColumnRenamed("graph", "term"), own=["term"])
        seeds = seeds.select(F.col("graph").alias("term"), "node_id", "weight")
        exact, took = iterate_each(flows, seeds, every, cut_every=2)
        depth = {i: max(levels.get((i, 0), {1: None})) for i in every}
        last, found, rows = None, [], []
        for m in RADII:
            open_ = [i for i in every if m <= depth[i]]
            if not open_:
                break
            inside = state.filter(F.col("l0") <= m).select(F.col("graph").alias("term"), "node_id")
            last, rounds = iterate_each(flows, seeds, open_, init=None if last is None else last.filter(F.col("term").isin(open_)), cut_every=2, within=inside)
            found.append(last.withColumn("radius", F.lit(m)))
            rows += [(i, m, rounds[i]) for i in open_]
    finally:
        placed.release()
    for i in every:
        if depth[i] > max(RADII):  # flow on all never leaves the closure, which so has its scores and rounds
            found.append(exact.filter(F.col("term") == i).withColumn("radius", F.lit(depth[i])))
            rows.append((i, depth[i], took[i]))
    rho = {(r["term"], r["radius"]): r["rho"] for r in rho_by(exact, reduce(DataFrame.unionByName, found), ["term"], ["radius"], [50]).collect()}
    out = []
    for i, m, n in rows:
        nodes, edges, touched = sizes_within(levels.get((i, 0), {}), m)
        out.append((cases[i][0], m, nodes, edges, n, touched, round(float(rho.get((i, m), 0.0)), 4), m == depth[i]))
    out += [(cases[i][0], None, held.get(i, 0), total.get(i, 0), took[i], total.get(i, 0), 0.0, True) for i in every]
    return spark.createDataFrame(out, "query string, radius int, nodes long, edges long, rounds int, touched long, rho double, closed boolean")


QUERIES = {
    "experiment_sampling_commerce": commerce_sampling,
    "experiment_sampling_documents": document_sampling,
    "experiment_golden_groups": by_golden_group,
    "experiment_quality_cube": quality_cube,
    "experiment_radius_commerce": commerce_radius,
    "experiment_radius_documents": document_radius,
    "experiment_radius_means": radius_means,
    "experiment_radius_table": radius_table,
}


# the same as DuckDB SQL


def positions_sql(table: str, keys: str, ks: str) -> str:
    """(keys, k, node_id, pos) of table (keys, node_id, score)."""
    cut = f"SELECT {keys}, node_id, s, row_number() OVER (PARTITION BY {keys} ORDER BY s DESC, node_id) AS rn FROM (SELECT {keys}, node_id, round(score + {OFF_BORDER}, 9) AS s FROM {table})"
    return f"SELECT {keys}, k, node_id, rank() OVER (PARTITION BY {keys}, k ORDER BY s DESC) + (count(*) OVER (PARTITION BY {keys}, k, s) - 1) / 2 AS pos FROM ({cut}) JOIN (SELECT unnest({ks}) AS k) ON rn <= k"


def rho_sql(exact: str, approx: str, more: str, ks: str) -> str:
    """(query, more, k, rho)."""
    x = f"SELECT g.{more}, q.* FROM ({positions_sql(exact, 'query', ks)}) q JOIN (SELECT DISTINCT query, {more} FROM {approx}) g USING (query)"
    y = positions_sql(approx, f"query, {more}", ks)
    gap = "coalesce(x.pos, k + 1) - coalesce(y.pos, k + 1)"
    return f"SELECT query, {more}, k, sqrt(sum(pow({gap}, 2))) / sqrt(k * (k + 1) * (2 * k + 1) / 3) AS rho FROM ({x}) x FULL JOIN ({y}) y USING (query, {more}, k, node_id) GROUP BY query, {more}, k"


def sampling_sql(ctes: str, layers: str, filters: list[str]) -> str:
    """CTEs up to `study`, with the columns of sampling_quality; layers: CTEs lp (node_id), l1 and l2 (src, dst, w)."""
    u = f"CAST(('0x' || substr(md5('{SEED}|' || sample || '|{{}}|' || node_id), 1, 8)) AS BIGINT) / 4294967296.0"
    return f"""{ctes}, {layers}, q AS (SELECT unnest({filters!r}) AS query), want AS (SELECT query, unnest(string_split(query, ' & ')) AS term FROM q),
    hit AS (SELECT w.query, p.node_id FROM want w JOIN p USING (term) WHERE node_id IN (SELECT node_id FROM lp) GROUP BY 1, 2 HAVING count(*) = (SELECT count(*) FROM want x WHERE x.query = w.query)),
    sw AS MATERIALIZED (SELECT query, node_id, 1.0 / count(*) OVER (PARTITION BY query) AS weight FROM hit),
    a1 AS (SELECT query, dst, sum(weight * w) AS s FROM sw JOIN l1 ON src = node_id GROUP BY 1, 2), a2 AS MATERIALIZED (SELECT query, l2.dst AS node_id, sum(s * w) AS score FROM a1 JOIN l2 ON src = a1.dst GROUP BY 1, 2),
    runs AS (SELECT unnest(range(1, {max(STEPS_I) + 1})) AS sample), v0 AS (SELECT sample, query, node_id FROM sw, runs WHERE {u.format(0)} < 1.0),
    c1 AS MATERIALIZED (SELECT sample, query, dst AS node_id, sum(w) AS raw FROM v0 JOIN l1 ON src = v0.node_id GROUP BY 1, 2, 3), v1 AS (SELECT sample, query, node_id FROM c1 WHERE {u.format(1)} < least(1.0, raw)),
    c2 AS MATERIALIZED (SELECT sample, query, dst AS node_id, sum(w) AS raw FROM v1 JOIN l2 ON src = v1.node_id GROUP BY 1, 2, 3),
    est AS MATERIALIZED (SELECT query, CAST(i AS INTEGER) AS i, node_id, sum(least(1.0, raw)) / i AS score FROM c2, (SELECT unnest({list(STEPS_I)}) AS i) WHERE sample <= i GROUP BY query, i, node_id),
    gold AS (SELECT query, node_id FROM (SELECT *, max(score) OVER (PARTITION BY query) AS hi FROM a2) WHERE round(score / hi, 9) >= 0.7),
    got AS (SELECT query, i, node_id FROM (SELECT *, max(score) OVER (PARTITION BY query, i) AS hi FROM est) WHERE round(score / hi, 9) >= 0.7),
    rho AS ({rho_sql("a2", "est", "i", f"[{TOP}]")}),
    study AS MATERIALIZED (SELECT t.query, t.i, seeds, targets, golden, retrieved, coalesce(common, 0) AS common, round(coalesce(common, 0) / retrieved, 4) AS precision, round(coalesce(common, 0) / golden, 4) AS recall, round(rho, 4) AS rho
      FROM (SELECT query, i, count(*) AS targets FROM est GROUP BY 1, 2) t JOIN (SELECT query, count(*) AS seeds FROM sw GROUP BY 1) USING (query) JOIN (SELECT query, count(*) AS golden FROM gold GROUP BY 1) USING (query)
      JOIN (SELECT query, i, count(*) AS retrieved FROM got GROUP BY 1, 2) USING (query, i) LEFT JOIN (SELECT query, i, count(*) AS common FROM got JOIN gold USING (query, node_id) GROUP BY 1, 2) USING (query, i) JOIN rho USING (query, i))"""


_WEIGHT = "weight AS MATERIALIZED (SELECT src, dst, edge_type, alpha / count(*) OVER (PARTITION BY src, edge_type) AS w FROM e)"
#: Only orders lie between parts and customers.
COMMERCE_LAYERS = _WEIGHT + ", l1 AS MATERIALIZED (SELECT src, dst, w FROM weight WHERE edge_type = 'Part-Order'), l2 AS MATERIALIZED (SELECT src, dst, w FROM weight WHERE edge_type = 'Order-Customer' AND src IN (SELECT dst FROM l1)), lp AS (SELECT DISTINCT src AS node_id FROM l1)"
#: From documents to anything that leads to documents.
DOCUMENT_LAYERS = (
    _WEIGHT
    + ", ends AS (SELECT DISTINCT src AS node_id FROM e WHERE edge_type IN ('cites', 'next', 'previous', 'source_of', 'lang_of')), lo AS (SELECT src, dst, sum(w) AS w FROM weight WHERE edge_type IN ('cites', 'next', 'previous', 'of_source', 'of_lang') AND dst IN (SELECT node_id FROM ends) GROUP BY 1, 2), l1 AS MATERIALIZED (SELECT * FROM lo), l2 AS MATERIALIZED (SELECT src, dst, sum(w) AS w FROM weight WHERE edge_type IN ('cites', 'next', 'previous', 'source_of', 'lang_of') AND src IN (SELECT dst FROM l1) GROUP BY 1, 2), lp AS (SELECT DISTINCT src AS node_id FROM l1)"
)


def radius_sql(ctes: str, pairs: list[tuple]) -> str:
    """CTEs up to `study`, with the columns of radius_quality."""
    hold = lambda c: f"SELECT node_id FROM p WHERE term = '{c}'" if isinstance(c, str) else f"SELECT node_id FROM n WHERE node_type IN {c!r}"
    kept = " UNION ALL ".join(f"SELECT '{name_of(c)} > {w}' AS query, node_id FROM ({hold(c)})" for c, w in pairs)
    hits = " UNION ALL ".join(f"SELECT '{name_of(c)} > {w}' AS query, node_id FROM p WHERE term = '{w}'" for c, w in pairs)
    rings = ["q1 AS (SELECT query, node_id FROM sw)"]
    for m in RADII[1:]:
        rings.append(f"q{m} AS (SELECT query, node_id FROM q{m - 1} UNION SELECT ke.query, dst FROM ke JOIN q{m - 1} q ON q.query = ke.query AND q.node_id = src)")
    rings.append("q0 AS (SELECT query, node_id FROM sw UNION SELECT ke.query, dst FROM ke JOIN q0 ON q0.query = ke.query AND q0.node_id = src)")
    inside = " UNION ALL ".join(f"SELECT {m} AS radius, query, node_id FROM q{m}" for m in (*RADII, 0))
    rounds = ["r0 AS (SELECT radius, query, node_id, weight AS score FROM sw, ms)"]
    for i in range(ROUNDS):
        rounds.append(f"r{i + 1} AS (SELECT radius, query, node_id, sum(x) AS score FROM (SELECT s.radius, s.query, s.dst AS node_id, 0.85 * r.score * s.w AS x FROM r{i} r JOIN sub s ON s.radius = r.radius AND s.query = r.query AND s.src = r.node_id UNION ALL SELECT radius, query, node_id, 0.15000000000000002 * weight FROM sw, ms) GROUP BY ALL)")
    rho = ", ".join(f"round(max(CASE WHEN k = {k} THEN rho END), 4) AS rho_{k}" for k in LISTS)
    return f"""RECURSIVE {ctes}, kept AS MATERIALIZED ({kept}), hits AS (SELECT DISTINCT * FROM ({hits})),
    sw AS MATERIALIZED (SELECT query, node_id, 1.0 / count(*) OVER (PARTITION BY query) AS weight FROM hits JOIN kept USING (query, node_id)),
    ke AS MATERIALIZED (SELECT a.query, e.src, e.dst, alpha / count(*) OVER (PARTITION BY a.query, e.src, e.edge_type) AS w FROM e JOIN kept a ON a.node_id = e.src JOIN kept b ON b.query = a.query AND b.node_id = e.dst),
    {", ".join(rings)}, inside AS MATERIALIZED ({inside}), ms AS (SELECT unnest({[*RADII, 0, 99]}) AS radius),
    sub AS MATERIALIZED (SELECT a.radius, ke.query, src, dst, w FROM ke JOIN inside a ON a.query = ke.query AND a.node_id = src JOIN inside b ON b.radius = a.radius AND b.query = ke.query AND b.node_id = dst UNION ALL SELECT 99, query, src, dst, w FROM ke),
    {", ".join(rounds)}, xs AS (SELECT query, node_id, score FROM r{ROUNDS} WHERE radius = 99), ys AS (SELECT CAST(radius AS INTEGER) AS radius, query, node_id, score FROM r{ROUNDS} WHERE radius <> 99),
    rho AS (SELECT query, radius, {rho} FROM ({rho_sql("xs", "ys", "radius", str(list(LISTS)))}) GROUP BY 1, 2),
    study AS MATERIALIZED (SELECT query, radius, nodes, coalesce(edges, 0) AS edges, {", ".join(f"rho_{k}" for k in LISTS)} FROM rho JOIN (SELECT query, CAST(radius AS INTEGER) AS radius, count(*) AS nodes FROM inside GROUP BY 1, 2) USING (query, radius) LEFT JOIN (SELECT query, radius, count(*) AS edges FROM sub GROUP BY 1, 2) USING (query, radius))"""


_COMMERCE = sampling_sql(commerce_ctes(), COMMERCE_LAYERS, PART_WORDS)
ORACLES = {
    "experiment_sampling_commerce": f"WITH {_COMMERCE} SELECT * FROM study",
    "experiment_sampling_documents": f"WITH {sampling_sql(document_ctes(), DOCUMENT_LAYERS, DOC_FILTERS)} SELECT * FROM study",
    "experiment_golden_groups": f"WITH {_COMMERCE}, grps AS (SELECT query, CAST(ntile(3) OVER (ORDER BY golden, query) AS INTEGER) AS grp FROM (SELECT DISTINCT query, golden FROM study)) SELECT grp, i, count(*) AS queries, round(avg(precision), 3) AS precision, round(avg(recall), 3) AS recall, round(avg(rho), 3) AS rho FROM study JOIN grps USING (query) GROUP BY 1, 2",
    "experiment_quality_cube": f"WITH {_COMMERCE} SELECT query, i, round(avg(recall), 3) AS recall, round(avg(rho), 3) AS rho FROM study GROUP BY CUBE (query, i)",
    "experiment_radius_commerce": f"WITH {radius_sql(commerce_ctes(), COMMERCE_PAIRS)} SELECT * FROM study",
    "experiment_radius_documents": f"WITH {radius_sql(document_ctes(), DOCUMENT_PAIRS)} SELECT * FROM study",
    "experiment_radius_means": f"WITH {radius_sql(document_ctes(), DOCUMENT_PAIRS)} SELECT radius, count(*) AS queries, round(avg(nodes), 3) AS nodes, round(avg(edges), 3) AS edges, {', '.join(f'round(avg(rho_{k}), 3) AS rho_{k}' for k in LISTS)} FROM study GROUP BY 1",
}
