"""View strength: exact in batches, by cells, by the chain rule, and approximated from the graph."""

from __future__ import annotations

from functools import reduce
from itertools import permutations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depviews.contingency import DENSE, View, count_cells, count_cells_arrow, target_distribution
from depviews.info import entropy_of, plogp


def strengths_of(counts: DataFrame) -> DataFrame:
    """view, n, h_view, h_joint, h_target, strength from counts (view, cell, t, n)."""
    cells = counts.groupBy("view", "cell").agg(F.sum("n").alias("m"), F.sum(plogp(F.col("n"))).alias("s"))
    by_view = cells.groupBy("view").agg(F.sum("m").alias("n"), F.sum("s").alias("joint"), F.sum(plogp(F.col("m"))).alias("own"), F.count(F.lit(1)).alias("cells"))
    targets = counts.groupBy("view", "t").agg(F.sum("n").alias("m")).groupBy("view").agg(F.sum(plogp(F.col("m"))).alias("target"))
    h = lambda c: entropy_of(F.col("n"), F.col(c))
    out = by_view.join(targets, "view").select("view", "n", "cells", h("own").alias("h_view"), h("joint").alias("h_joint"), h("target").alias("h_target"))
    return out.withColumn("strength", F.greatest(F.lit(0.0), F.col("h_view") + F.col("h_target") - F.col("h_joint")))


def batch_strength(bt: DataFrame, views: list[View], cards: dict[str, int], chunk: int = 4000, classes: int | None = None, generated: int = 48) -> dict[View, dict]:
    """Exact strengths of many views; one scan for every `chunk` of them, or fewer where their arrays of counts would fill 128 MB. Driver gets one row a view.

    Up to `generated` views are counted in generated code, more of them by the Arrow kernel, if the
    number of target classes is known and every cell fits a long.
    """
    out: dict[View, dict] = {}
    size = lambda v: min(DENSE, reduce(lambda x, c: x * cards[c], v, classes or 1))
    parts: list[list[View]] = []
    room = 0
    for v in views:
        if not parts or len(parts[-1]) >= chunk or room < size(v):
            parts.append([])
            room = 1 << 24
        parts[-1].append(v)
        room -= size(v)
    for part in parts:
        fits = classes and all(reduce(lambda x, c: x * cards[c], v, classes) < 1 << 62 for v in part)
        counts = count_cells_arrow(bt, part, cards, classes) if fits and len(part) > generated else count_cells(bt, part, cards)
        for r in strengths_of(counts).collect():
            out[part[r.view]] = {"strength": r.strength, "norm": r.strength / r.h_view if r.h_view else 0.0, "share": r.strength / r.h_target if r.h_target else 0.0, "cells": r.cells, "n": r.n}
    return out


def strength_by_cells(bt: DataFrame, views: list[View], cards: dict[str, int]) -> DataFrame:
    """view, strength as the mean divergence of the cells, weighted by their rows."""
    counts = count_cells(bt, views, cards)
    cells = counts.join(F.broadcast(target_distribution(bt).select("t", F.col("p").alias("q"))), "t")
    sums = counts.groupBy("view", "cell").agg(F.sum("n").alias("m"))
    d = cells.join(sums, ["view", "cell"]).groupBy("view", "cell").agg(F.first("m").alias("m"), F.sum(F.col("n") / F.col("m") * F.log2(F.col("n") / F.col("m") / F.col("q"))).alias("divergence"))
    return d.groupBy("view").agg((F.sum(F.col("m") * F.col("divergence")) / F.sum("m")).alias("strength"))


def approx_increment(edges: dict[tuple[str, str], float], path: View, x: str, rule: str = "min") -> float:
    """What x adds to a view: the edge from the last column, or the least edge from any of its columns."""
    return edges[path[-1], x] if rule == "last" else min(edges[c, x] for c in path)


def approx_strength(singles: dict[str, float], edges: dict[tuple[str, str], float], path: View, rule: str = "min") -> float:
    total = singles[path[0]]
    for i in range(1, len(path)):
        total += approx_increment(edges, path[:i], path[i], rule)
    return total


def order_sensitivity(singles, edges, view: View, rule: str = "last") -> tuple[float, float]:
    """Least and greatest approximation over all insertion orders."""
    every = [approx_strength(singles, edges, p, rule) for p in permutations(view)]
    return min(every), max(every)


def strength_null(bt: DataFrame, views: list[View], cards: dict[str, int], seed: int = 1) -> dict[View, dict]:
    """Strengths against a permuted target: what plug-in bias alone gives. For small tables (global order)."""
    from pyspark.sql import Window

    names = sorted({c for v in views for c in v})
    rows = bt.select(*names, "t").withColumn("_r", F.monotonically_increasing_id())
    a = rows.drop("t").withColumn("_k", F.row_number().over(Window.orderBy("_r")))
    b = rows.select("t", F.row_number().over(Window.orderBy(F.xxhash64("_r", F.lit(seed)))).alias("_k"))
    return batch_strength(a.join(b, "_k"), views, cards)
