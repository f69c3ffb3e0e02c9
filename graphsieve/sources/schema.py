"""Type graphs: which node types and typed edges a data graph may have, and whether it conforms."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: A node id is its type's code in the high bits and the natural key, or a hash of it, in the low KEY_BITS.
KEY_BITS = 55


@dataclass(frozen=True)
class EdgeType:
    name: str
    src: str
    dst: str
    rate: float


@dataclass(frozen=True)
class TypeGraph:
    nodes: tuple[str, ...]
    edges: tuple[EdgeType, ...]

    def code(self, node_type: str) -> int:
        return self.nodes.index(node_type) + 1

    def number_id(self, node_type: str, key: Column) -> Column:
        return F.lit(self.code(node_type) << KEY_BITS) + key.cast("long")

    def text_id(self, node_type: str, key: Column) -> Column:
        """By the first 52 bits of the key's md5, which any SQL engine can compute."""
        return F.lit(self.code(node_type) << KEY_BITS) + F.conv(F.substring(F.md5(key.cast("string")), 1, 13), 16, 10).cast("long")

    def within(self, kept: frozenset) -> list[str]:
        """Edge types with both ends among kept node types."""
        return [e.name for e in self.edges if e.src in kept and e.dst in kept]

    def after(self, types: frozenset) -> frozenset:
        return frozenset(e.dst for e in self.edges if e.src in types)

    def rates(self, overlay: dict[str, float] | None = None) -> dict[str, float]:
        """Authority transfer rate of each edge type; overlay holds a user's own."""
        unknown = set(overlay or ()) - {e.name for e in self.edges}
        if unknown:
            raise ValueError(f"no such edge types: {sorted(unknown)}")
        return {e.name: e.rate for e in self.edges} | (overlay or {})

    def out_rate(self, node_type: str) -> float:
        return sum(e.rate for e in self.edges if e.src == node_type)


def conforms(types: TypeGraph, nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(problem, id): nodes of undeclared types or of two types, and edges without ends or with ends their type does not allow.  Empty if the graph conforms."""
    spark = nodes.sparkSession
    declared = spark.createDataFrame([(e.name, e.src, e.dst) for e in types.edges], "edge_type string, want_src string, want_dst string")
    strange = nodes.filter(~F.col("node_type").isin(*types.nodes)).select(F.lit("undeclared node type").alias("problem"), F.col("node_id").alias("id"))
    double = nodes.groupBy("node_id").agg(F.count_distinct("node_type").alias("n")).filter("n > 1").select(F.lit("two types").alias("problem"), F.col("node_id").alias("id"))
    ends = (
        edges.join(F.broadcast(declared), "edge_type", "left")
        .join(nodes.select(F.col("node_id").alias("src"), F.col("node_type").alias("src_type")), "src", "left")
        .join(nodes.select(F.col("node_id").alias("dst"), F.col("node_type").alias("dst_type")), "dst", "left")
    )
    problem = F.when(F.col("want_src").isNull(), "undeclared edge type").when(F.col("src_type").isNull() | F.col("dst_type").isNull(), "edge without end").when((F.col("src_type") != F.col("want_src")) | (F.col("dst_type") != F.col("want_dst")), "ends of other types")
    return strange.unionByName(double).unionByName(ends.select(problem.alias("problem"), F.col("src").alias("id")).filter("problem is not null"))


def collisions(nodes: DataFrame) -> DataFrame:
    """Ids that stand for more than one natural key; must be empty after a build with hashed keys."""
    return nodes.groupBy("node_id").agg(F.count_distinct("natural_key").alias("keys")).filter("keys > 1")
