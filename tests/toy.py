"""A graph of nine nodes, and numpy versions of what runs on it."""

import numpy as np

from graphsieve.graph import RankedGraph
from graphsieve.sources.schema import EdgeType, TypeGraph

TYPES = TypeGraph(("A", "B", "C"), (EdgeType("A-B", "A", "B", 0.6), EdgeType("B-C", "B", "C", 0.7), EdgeType("C-A", "C", "A", 0.3), EdgeType("B-A", "B", "A", 0.2)))
NODES = {1: "A", 2: "A", 3: "A", 4: "B", 5: "B", 6: "B", 7: "C", 8: "C", 9: "C"}
EDGES = [(1, 4, "A-B"), (1, 5, "A-B"), (2, 5, "A-B"), (4, 7, "B-C"), (5, 7, "B-C"), (5, 8, "B-C"), (7, 1, "C-A"), (8, 3, "C-A"), (4, 2, "B-A"), (6, 3, "B-A")]
WORDS = {1: "red small", 2: "blue", 3: "red blue", 4: "red", 5: "small", 7: "red red", 9: "blue"}


def toy(spark):
    nodes = spark.createDataFrame([(i, t, f"n{i}") for i, t in NODES.items()], "node_id long, node_type string, natural_key string")
    edges = spark.createDataFrame([(a, b, t, 1) for a, b, t in EDGES], "src long, dst long, edge_type string, mult long")
    posts = spark.createDataFrame([(w, i, ws.split().count(w)) for i, ws in WORDS.items() for w in set(ws.split())], "term string, node_id long, tf long")
    attrs = {"A": spark.createDataFrame([(1, 10, "x"), (2, 20, None), (3, 30, "xy")], "node_id long, size int, name string")}
    return RankedGraph(TYPES, nodes, edges, posts, attrs)


def rates():
    out = {}
    for a, b, t in EDGES:
        alpha = next(e.rate for e in TYPES.edges if e.name == t)
        out[(a, b)] = alpha / sum(1 for x, _, u in EDGES if x == a and u == t)
    return out


def matrix(inside=None):
    m = np.zeros((10, 10))
    for (a, b), w in rates().items():
        if inside is None or a in inside and b in inside:
            m[b, a] = w
    return m


def fixpoint(seeds, d=0.85, inside=None):
    s = np.zeros(10)
    for n, w in seeds.items():
        s[n] = w / sum(seeds.values())
    r = s.copy()
    for _ in range(500):
        r = d * matrix(inside) @ r + (1 - d) * s
    return r
