"""Measures of quality (rank distance, precision, recall) and of cost (sizes, selectivity, times)."""

from __future__ import annotations

import math
import time
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from graphsieve.graph import RankedGraph

GOLDEN = 0.7
#: Added before scores are rounded: short decimals lie on the border of two roundings, where the order of a sum decides.
OFF_BORDER = 1.23456789e-10


def positions(scores: DataFrame, k: int, digits: int = 9) -> DataFrame:
    """(node_id, pos) of the top k, cut by node_id within ties; equal scores, rounded to digits, share the mean of their places."""
    cut = scores.select("node_id", F.round("score", digits).alias("s")).orderBy(F.desc("s"), "node_id").limit(k)
    # k rows: a window without partitions is as small as the list
    tied = cut.withColumns({"lo": F.rank().over(Window.orderBy(F.desc("s"))), "n": F.count(F.lit(1)).over(Window.partitionBy("s"))})
    return tied.select("node_id", (F.col("lo") + (F.col("n") - 1) / 2).alias("pos"))


def rho_table(a: DataFrame, b: DataFrame, k: int, digits: int = 9) -> DataFrame:
    """One row (rho): root of the summed squared gaps of places over its largest value; an absent item has place k + 1."""
    x, y = positions(a, k, digits).withColumnRenamed("pos", "x"), positions(b, k, digits).withColumnRenamed("pos", "y")
    gap = F.coalesce("x", F.lit(k + 1.0)) - F.coalesce("y", F.lit(k + 1.0))
    return x.join(y, "node_id", "full_outer").agg((F.sqrt(F.coalesce(F.sum(gap * gap), F.lit(0.0))) / F.lit(math.sqrt(k * (k + 1) * (2 * k + 1) / 3))).alias("rho"))


def topk_rho(a: DataFrame, b: DataFrame, k: int, digits: int = 9) -> float:
    return float(rho_table(a, b, k, digits).first()["rho"])


def over_max(scores: DataFrame) -> DataFrame:
    top = scores.agg(F.max("score").alias("_hi"))
    return scores.join(F.broadcast(top)).select("node_id", (F.col("score") / F.col("_hi")).alias("score"))


def golden(scores: DataFrame, threshold: float = GOLDEN) -> DataFrame:
    """(node_id) whose score is at least threshold times the largest."""
    return over_max(scores).filter(F.round("score", 9) >= threshold).select("node_id")


def golden_pr(exact: DataFrame, approx: DataFrame, threshold: float = GOLDEN, by: str = "threshold") -> DataFrame:
    """One row: golden, retrieved, common, precision, recall.  retrieved: the approximate scores' own golden nodes, or ('topk') as many of their best as there are golden ones."""
    want = golden(exact, threshold)
    if by == "topk":
        got = approx.orderBy(F.desc(F.round("score", 9)), "node_id").limit(want.count()).select("node_id")
    elif by == "threshold":
        got = golden(approx, threshold)
    else:
        raise ValueError(f"by must be threshold or topk, not {by!r}")
    both = want.withColumn("w", F.lit(1)).join(got.withColumn("g", F.lit(1)), "node_id", "full_outer")
    n = both.agg(F.count("w").alias("golden"), F.count("g").alias("retrieved"), F.count(F.when(F.col("w").isNotNull() & F.col("g").isNotNull(), 1)).alias("common"))
    return n.withColumns({"precision": F.try_divide("common", "retrieved"), "recall": F.try_divide("common", "golden")})


def golden_groups(counts: DataFrame, groups: int = 3) -> DataFrame:
    """(query, golden, grp): queries by their number of golden nodes, in groups of equal size."""
    return counts.withColumn("grp", F.ntile(groups).over(Window.orderBy("golden", "query")))


def selectivity(before: RankedGraph, after: RankedGraph) -> DataFrame:
    """One row: nodes and edges before and left, and the percentages left."""
    parts = [df.agg(F.count(F.lit(1)).alias(n)) for n, df in (("nodes", before.nodes), ("nodes_left", after.nodes), ("edges", before.edges), ("edges_left", after.edges))]
    out = parts[0]
    for p in parts[1:]:
        out = out.join(F.broadcast(p))
    return out.withColumns({"node_pct": F.round(100 * F.col("nodes_left") / F.col("nodes"), 4), "edge_pct": F.round(100 * F.col("edges_left") / F.col("edges"), 4)})


def targets_reached(values: DataFrame, steps: list[int]) -> DataFrame:
    """(i, targets): distinct last-layer nodes seen in the first i samples."""
    spark = values.sparkSession
    upto = F.broadcast(spark.createDataFrame([(i,) for i in steps], "i int"))
    return values.join(upto, F.col("sample") <= F.col("i")).groupBy("i").agg(F.count_distinct("node_id").alias("targets"))


def positions_by(scores: DataFrame, keys: list[str], ks: list[int], digits: int = 9) -> DataFrame:
    """(keys, k, node_id, pos): positions for each group of keys and each length of list; only the longest list's rows are ranked again."""
    spark = scores.sparkSession
    cut = scores.select(*keys, "node_id", F.round(F.col("score") + OFF_BORDER, digits).alias("s")).withColumn("rn", F.row_number().over(Window.partitionBy(*keys).orderBy(F.desc("s"), "node_id"))).filter(F.col("rn") <= max(ks))
    each = cut.join(F.broadcast(spark.createDataFrame([(k,) for k in ks], "k int")), F.col("rn") <= F.col("k"))
    place = F.rank().over(Window.partitionBy(*keys, "k").orderBy(F.desc("s"))) + (F.count(F.lit(1)).over(Window.partitionBy(*keys, "k", "s")) - 1) / 2
    return each.select(*keys, "k", "node_id", place.alias("pos"))


def rho_by(exact: DataFrame, approx: DataFrame, keys: list[str], more: list[str], ks: list[int]) -> DataFrame:
    """(keys, more, k, rho): rank distance of approx (keys, more, node_id, score) from exact (keys, node_id, score), for every group of approx."""
    groups = approx.select(*keys, *more).distinct()
    return rho_of_positions(positions_by(exact, keys, ks).join(groups, keys), positions_by(approx, [*keys, *more], ks), [*keys, *more])


def rho_of_positions(x: DataFrame, y: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, k, rho) of two tables of positions (keys, k, node_id, pos)."""
    both = x.withColumnRenamed("pos", "x").join(y.withColumnRenamed("pos", "y"), [*keys, "k", "node_id"], "full_outer")
    gap = F.coalesce("x", F.col("k") + 1.0) - F.coalesce("y", F.col("k") + 1.0)
    k = F.col("k")
    return both.groupBy(*keys, "k").agg(F.sum(gap * gap).alias("g")).select(*keys, "k", (F.sqrt("g") / F.sqrt(k * (k + 1) * (2 * k + 1) / 3)).alias("rho"))


def golden_by(scores: DataFrame, keys: list[str], threshold: float = GOLDEN) -> DataFrame:
    """(keys, node_id) of golden nodes of each group."""
    top = scores.groupBy(*keys).agg(F.max("score").alias("_hi"))
    return scores.join(top, keys).filter(F.round(F.col("score") / F.col("_hi"), 9) >= threshold).select(*keys, "node_id")


@dataclass
class Stopwatch:
    """Wall-clock seconds of named stages; a stage is timed around the actions inside it."""

    seconds: dict[str, list[float]] = field(default_factory=dict)

    @contextmanager
    def stage(self, name: str) -> Iterator[None]:
        t = time.time()
        try:
            yield
        finally:
            self.seconds.setdefault(name, []).append(time.time() - t)

    def summary(self) -> dict[str, dict[str, float]]:
        out = {}
        for name, s in self.seconds.items():
            s = sorted(s)
            out[name] = {"n": len(s), "mean": sum(s) / len(s), "median": s[len(s) // 2], "total": sum(s)}
        return out

    def speed_up(self, exact: str, approximate: str) -> float:
        s = self.summary()
        return s[exact]["mean"] / s[approximate]["mean"]
