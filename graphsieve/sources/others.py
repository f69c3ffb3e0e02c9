"""Smaller graphs: sessions (users and event kinds), dialogues (conversations and turns), vectors (nearest neighbours)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphsieve.functions.text import tokens
from graphsieve.graph import RankedGraph
from graphsieve.sources.schema import EdgeType, TypeGraph

SESSION_TYPES = TypeGraph(("User", "EventKind"), (EdgeType("does", "User", "EventKind", 0.8), EdgeType("done_by", "EventKind", "User", 0.8)))
DIALOGUE_TYPES = TypeGraph(("Conversation", "Turn"), (EdgeType("has_turn", "Conversation", "Turn", 0.6), EdgeType("in", "Turn", "Conversation", 0.3), EdgeType("next_turn", "Turn", "Turn", 0.5)))
VECTOR_TYPES = TypeGraph(("Vector",), (EdgeType("near", "Vector", "Vector", 0.9),))
#: About as many vectors are compared with as many others in one task.
BLOCK = 2048


def user_kind_counts(events: DataFrame) -> DataFrame:
    return events.groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("mult"))


def session_graph(spark: SparkSession, sf_dir: str) -> RankedGraph:
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("user_id", "event_type", "value", F.get_json_object("props", "$.k").cast("int").alias("k"))
    user, kind = SESSION_TYPES.number_id("User", F.col("user_id")), SESSION_TYPES.text_id("EventKind", F.col("event_type"))
    counts = user_kind_counts(events)
    nodes = counts.select(user.alias("node_id"), F.lit("User").alias("node_type"), F.col("user_id").cast("string").alias("natural_key")).distinct()
    nodes = nodes.unionByName(counts.select(kind.alias("node_id"), F.lit("EventKind").alias("node_type"), F.col("event_type").alias("natural_key")).distinct())
    edges = counts.select(user.alias("src"), kind.alias("dst"), F.lit("does").alias("edge_type"), "mult").unionByName(counts.select(kind.alias("src"), user.alias("dst"), F.lit("done_by").alias("edge_type"), "mult"))
    postings = counts.select(F.lower("event_type").alias("term"), kind.alias("node_id")).distinct().withColumn("tf", F.lit(1).cast("long"))
    about = events.groupBy("user_id").agg(F.avg("value").alias("mean_value"), F.max("k").alias("max_k")).withColumn("node_id", user)
    return RankedGraph(SESSION_TYPES, nodes, edges, postings, {"User": about})


def dialogue_graph(spark: SparkSession, sf_dir: str) -> RankedGraph:
    """Turns of equal conversation and number are one node; the order of turns is by number."""
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    key = F.concat_ws("/", "conv_id", "turn")
    turn, conv = DIALOGUE_TYPES.text_id("Turn", key), DIALOGUE_TYPES.number_id("Conversation", F.col("conv_id"))
    one = turns.select("conv_id", "turn").distinct()
    nodes = one.select(conv.alias("node_id"), F.lit("Conversation").alias("node_type"), F.col("conv_id").cast("string").alias("natural_key")).distinct()
    nodes = nodes.unionByName(one.select(turn.alias("node_id"), F.lit("Turn").alias("node_type"), key.alias("natural_key")))
    after = one.alias("x").join(one.select("conv_id", (F.col("turn") - 1).alias("turn")), ["conv_id", "turn"])
    unit = F.lit(1).cast("long").alias("mult")
    edges = one.select(conv.alias("src"), turn.alias("dst"), F.lit("has_turn").alias("edge_type"), unit)
    edges = edges.unionByName(one.select(turn.alias("src"), conv.alias("dst"), F.lit("in").alias("edge_type"), unit))
    edges = edges.unionByName(after.select(turn.alias("src"), DIALOGUE_TYPES.text_id("Turn", F.concat_ws("/", "conv_id", F.col("turn") + 1)).alias("dst"), F.lit("next_turn").alias("edge_type"), unit))
    postings = turns.select(turn.alias("node_id"), F.explode(tokens(F.col("text"))).alias("term")).groupBy("term", "node_id").agg(F.count(F.lit(1)).alias("tf"))
    about = turns.select(turn.alias("node_id"), "conv_id", "turn", "role", F.char_length("text").alias("length"))
    return RankedGraph(DIALOGUE_TYPES, nodes, edges, postings, {"Turn": about})


def nearest(x: pd.DataFrame, y: pd.DataFrame, k: int) -> pd.DataFrame:
    """src, dst, cosine: for each vector of x the k nearest of y, least ids first among equals; no vector is near itself."""
    y = y.sort_values("node_id")
    unit = lambda t: (v := np.stack(t["embedding"].to_numpy()).astype(np.float64)) / np.linalg.norm(v, axis=1, keepdims=True)
    src, dst = x["node_id"].to_numpy(), y["node_id"].to_numpy()
    cosine = unit(x) @ unit(y).T
    cosine[src[:, None] == dst[None, :]] = -np.inf
    top = np.argsort(-cosine, axis=1, kind="stable")[:, :k]
    out = pd.DataFrame({"src": np.repeat(src, top.shape[1]), "dst": dst[top].ravel(), "cosine": np.take_along_axis(cosine, top, 1).ravel()})
    return out[np.isfinite(out["cosine"])]


def neighbour_keys(g: RankedGraph) -> DataFrame:
    """(vec_id, near_id) of the edges of a vector graph."""
    ids = g.attrs["Vector"].select("node_id", "vec_id")
    return g.edges.join(ids.withColumnRenamed("node_id", "src"), "src").join(ids.select(F.col("node_id").alias("dst"), F.col("vec_id").alias("near_id")), "dst").select("vec_id", "near_id")


def vector_graph(spark: SparkSession, sf_dir: str, k: int = 5, block: int = BLOCK) -> RankedGraph:
    """Vectors with edges to their k nearest by cosine among those of the same label, exactly: each block of a label's vectors meets each."""
    v = spark.read.parquet(f"{sf_dir}/embeddings.parquet").filter("embedding is not null")
    placed = v.select(VECTOR_TYPES.number_id("Vector", F.col("vec_id")).alias("node_id"), "vec_id", "label", "embedding")
    norm = placed.filter(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x) > 0).filter("label is not null").select("node_id", "label", "embedding")
    sizes = norm.groupBy("label").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"))
    dealt = norm.join(sizes, "label").withColumn("b", F.pmod(F.xxhash64("node_id"), F.col("blocks")).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    left = dealt.select("label", F.col("b").alias("i"), every.alias("j"), F.lit(True).alias("from"), "node_id", "embedding")
    right = dealt.select("label", every.alias("i"), F.col("b").alias("j"), F.lit(False).alias("from"), "node_id", "embedding")
    empty = pd.DataFrame({"src": pd.Series(dtype="int64"), "dst": pd.Series(dtype="int64"), "cosine": pd.Series(dtype="float64")})

    def meet(g: pd.DataFrame) -> pd.DataFrame:
        x, y = g[g["from"]], g[~g["from"]]
        return nearest(x, y, k) if len(x) and len(y) else empty

    near = left.unionByName(right).groupBy("label", "i", "j").applyInPandas(meet, "src long, dst long, cosine double")
    best = near.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("cosine"), "dst"))).filter(F.col("r") <= k)
    edges = best.select("src", "dst", F.lit("near").alias("edge_type"), F.lit(1).cast("long").alias("mult"))
    nodes = placed.select("node_id", F.lit("Vector").alias("node_type"), F.col("vec_id").cast("string").alias("natural_key"))
    postings = placed.select(F.concat(F.lit("label"), F.col("label").cast("string")).alias("term"), "node_id", F.lit(1).cast("long").alias("tf"))
    return RankedGraph(VECTOR_TYPES, nodes, edges, postings, {"Vector": placed.select("node_id", "vec_id", "label")})
