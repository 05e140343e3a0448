"""Measures of a run, from the counters that its owners left: traffic, balance, memory, time."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def traffic(metrics: DataFrame) -> DataFrame:
    """Edges sent and received by each owner in each round."""
    return metrics.select("round", "pid", "sent", "received")


def imbalance(metrics: DataFrame) -> DataFrame:
    """Largest over smallest of the owners, by round; owners with nothing count as one edge."""
    ratio = lambda name: (F.max(F.greatest(name, F.lit(1))) / F.min(F.greatest(name, F.lit(1)))).alias(f"{name}_ratio")
    return metrics.groupBy("round").agg(ratio("sent"), ratio("received"))


def outer_edges(metrics: DataFrame) -> DataFrame:
    """Pointers of vertices that live elsewhere, held when a round's messages have come; the first work is left out."""
    return metrics.where("round > 0").select("round", "pid", "outer_edges")


def rounds(metrics: DataFrame) -> DataFrame:
    return metrics.groupBy("round").agg(F.sum("changed").alias("changed"), F.sum("sent").alias("sent"))


def reduction(a: DataFrame, b: DataFrame, name: str = "sent") -> DataFrame:
    """By round, the sum of a measure in run a over that in run b; rounds that one of them lacks count as nothing."""
    by = lambda m, as_: m.groupBy("round").agg(F.sum(name).alias(as_))
    both = by(a, "x").join(by(b, "y"), "round", "full_outer").na.fill(0)
    return both.select("round", "x", "y", (F.col("x") / F.greatest("y", F.lit(1))).alias("factor"))


#: The steps of an owner's work in a round, in order: union-find, rebalancing, choosing what to send and keep.
STEPS = ("find", "balance", "pick")


def timeline(metrics: DataFrame) -> DataFrame:
    """Start and end of each step of each owner's work in each round, in ms."""
    rows, start = [], F.col("began_ms")
    for step in STEPS:
        rows.append(F.struct(F.lit(step).alias("step"), start.alias("start_ms"), (start + F.col(f"{step}_ms")).alias("end_ms")))
        start = start + F.col(f"{step}_ms")
    return metrics.select("round", "pid", F.inline(F.array(*rows)))


def idle_share(metrics: DataFrame) -> DataFrame:
    """By owner, the part of the run that it waits for the slowest owner of each round, if each owner has a processor of its own.

    Only the time that owners work for counts, so that what tasks wait for a core isn't taken for idleness.
    """
    wall = metrics.groupBy("round").agg(F.max("busy_ms").alias("wall"))
    both = metrics.join(wall, "round").groupBy("pid").agg(F.sum("busy_ms").alias("busy"), F.sum("wall").alias("wall"))
    return both.select("pid", (1 - F.col("busy") / F.greatest("wall", F.lit(1))).alias("idle"))


def communication(metrics: DataFrame) -> DataFrame:
    """One row: redistribution, rounds, total: what the network makes a run wait for, in edges.

    Messages take as long as the busiest owner takes to send or to receive its
    own; summed over the redistribution and all rounds, that is the time of
    communication up to the time of one edge.
    """
    sent = metrics.groupBy("round").agg(F.max("sent").alias("s"))
    got = metrics.groupBy((F.col("round") - 1).alias("round")).agg(F.max("received").alias("r"))
    most = sent.join(got, "round", "full_outer").select("round", F.greatest("s", "r").alias("h"))
    nil = F.lit(0).cast("long")
    first, later = F.coalesce(F.sum(F.when(F.col("round") < 0, F.col("h"))), nil), F.coalesce(F.sum(F.when(F.col("round") >= 0, F.col("h"))), nil)
    return most.agg(first.alias("redistribution"), later.alias("rounds"), (first + later).alias("total"))


def memory_profile(metrics: DataFrame) -> DataFrame:
    """Peak bytes of the owners' arrays: mean, least, most."""
    peak = metrics.groupBy("pid").agg(F.max("peak_bytes").alias("p"))
    return peak.agg(F.avg("p").alias("mean"), F.min("p").alias("least"), F.max("p").alias("most"))


def report_cube(metrics: DataFrame) -> DataFrame:
    """Edges sent by round and owner with all subtotals."""
    return metrics.cube("round", "pid").agg(F.sum("sent").alias("sent"))


def initial_reduction(edges: int, forest: int) -> float:
    """Forest edges handed to owners over edges read."""
    return forest / edges if edges else 0.0


def loglog_slope(xs: list[float], ys: list[float]) -> float:
    """Least-squares slope of ln y over ln x."""
    x, y = [math.log(v) for v in xs], [math.log(v) for v in ys]
    mx, my = sum(x) / len(x), sum(y) / len(y)
    return sum((a - mx) * (b - my) for a, b in zip(x, y)) / sum((a - mx) ** 2 for a in x)


def capacity(results: list[tuple[int, bool]]) -> int:
    """The largest size that was processed, of (size, succeeded)."""
    return max((size for size, ok in results if ok), default=0)
