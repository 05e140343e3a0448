"""Bounds and expectations, beside what a run shows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ccengine.functions.color import color
from ccengine.operators.balance import rebalanced_forest, star_forest


def forest_of(components: DataFrame, shape: str, rho: int, kind: str = "portable") -> DataFrame:
    return star_forest(components) if shape == "star" else rebalanced_forest(components, rho, kind)


def converged_traffic(components: DataFrame, rho: int, shape: str = "balanced", kind: str = "portable") -> DataFrame:
    """One row, edges: tree edges between vertices of different colors. Expected for stars: (n - C)(rho - 1)/rho; bound for balanced trees: C(rho - 1)."""
    tree = forest_of(components, shape, rho, kind)
    spans = color(kind, F.col("vertex"), rho) != color(kind, F.col("parent"), rho)
    return tree.agg(F.coalesce(F.sum(spans.cast("long")), F.lit(0).cast("long")).alias("edges"))


def max_children(components: DataFrame, rho: int, shape: str = "balanced", kind: str = "portable") -> DataFrame:
    """One row, children: the most vertices under one parent, the root's own pointer left out."""
    tree = forest_of(components, shape, rho, kind).where("vertex <> parent").groupBy("parent").agg(F.count(F.lit(1)).alias("n"))
    return tree.agg(F.coalesce(F.max("n"), F.lit(0).cast("long")).alias("children"))


def predicted_reduction(n: int, c: int, rho: int) -> float:
    """By how much rebalancing cuts converged traffic, in expectation."""
    return (n - c) / (c * rho)


def memory_rows_bound(n: int, m: int, rho: int) -> float:
    """Pointer rows of an owner, in expectation: its own vertices and the edges that touch them."""
    return n / rho + m * (2 * rho - 1) / rho**2


def children_bound(n: int, rho: int) -> float:
    """rho (rho - 1) local roots and n / rho vertices of one color."""
    return rho * (rho - 1) + n / rho


def bound_report(components: DataFrame, edges: int, rho: int, kind: str = "portable") -> dict:
    """Children, traffic and memory with their bounds, for one run."""
    size = components.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("component").alias("c")).first()
    n, c = size["n"], size["c"]
    got = {shape: (converged_traffic(components, rho, shape, kind).first()[0], max_children(components, rho, shape, kind).first()[0]) for shape in ("star", "balanced")}
    return {
        "n": n, "components": c, "rho": rho, "star_edges": got["star"][0], "star_expected": (n - c) * (rho - 1) / rho, "balanced_edges": got["balanced"][0], "balanced_bound": c * (rho - 1),
        "star_children": got["star"][1], "balanced_children": got["balanced"][1], "children_bound": children_bound(n, rho), "reduction": predicted_reduction(n, c, rho) if c else 0.0, "memory_rows": memory_rows_bound(n, edges, rho),
    }
