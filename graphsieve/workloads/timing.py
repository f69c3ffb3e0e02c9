"""Times of the two approximations against exact computation: both stages, each radius' delay, each number of samples, and speed-ups."""

from __future__ import annotations

from pyspark.sql import DataFrame

from graphsieve.functions.conditions import kw, path, typ
from graphsieve.functions.scratch import settle
from graphsieve.measures import Stopwatch
from graphsieve.operators.bounded import bounded_flow
from graphsieve.operators.flow import seeded_flow, seeds_of_terms
from graphsieve.operators.keep import keep_type
from graphsieve.operators.layered import layer_seeds, layered_flow, sampled_flow
from graphsieve.operators.paths import unroll
from graphsieve.workloads.common import commerce_graph
from graphsieve.workloads.studies import COMMERCE_PATH, RADII


def done(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def sampling_times(spark, d, word: str = "red", steps: tuple[int, ...] = (1, 3, 7)) -> dict:
    """Seconds of the path's nodes (first stage), and of exact and sampled flow for the word on them (second stage)."""
    watch, g = Stopwatch(), commerce_graph(spark, d)
    with watch.stage("path"):
        lg = unroll(g, path(COMMERCE_PATH))
        seeds = settle(layer_seeds(lg, g, kw(word)))
    with watch.stage("exact"):
        done(layered_flow(lg, seeds))
    for i in steps:
        with watch.stage(f"samples_{i}"):
            done(sampled_flow(lg, seeds, i).estimate())
    return told(watch, [f"samples_{i}" for i in steps])


def radius_times(spark, d, word: str = "urgent", kept: str = "Region+Nation+Part+Supplier+Order") -> dict:
    """Seconds of the keep filter's sub-graph (first stage), of the converged flow on it, and until each radius' answer is there."""
    watch, g = Stopwatch(), commerce_graph(spark, d)
    with watch.stage("keep"):
        g = keep_type(g, typ(set(kept.split("+")))).settled(settle)
        seeds = settle(seeds_of_terms(g, [word]))
    with watch.stage("exact"):
        seeded_flow(g, seeds, cut_every=2)
    before, touched = 0.0, {}
    for a in bounded_flow(g, seeds, max(RADII), cut_every=2):
        watch.seconds[f"radius_{a.radius}"] = [a.seconds - before]
        before, touched[f"radius_{a.radius}"] = a.seconds, a.touched
    return told(watch, [f"radius_{m}" for m in RADII]) | {"edges": g.edges.count(), "touched": touched}


def told(watch: Stopwatch, ways: list[str]) -> dict:
    summary = watch.summary()
    return {"seconds": {k: round(v["mean"], 2) for k, v in summary.items()}, "speed_up": {w: round(watch.speed_up("exact", w), 2) for w in ways if w in summary}}
