"""The methods that the search is compared with."""

from __future__ import annotations

import random
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depviews.beam import Search, search_views
from depviews.contingency import View
from depviews.predictors import knn_counts, scores
from depviews.strength import batch_strength


def exact_beam(s: Search, K: int, D: int, B: int | None = None) -> list:
    """The same beam with exact strengths at every level."""
    return search_views(s, K, D, B, scoring="exact")


def clique_views(pairs: DataFrame, B: int, D: int, K: int) -> DataFrame:
    """Views as cliques among the B strongest pairs. pairs: a, b, strength with a < b.

    A clique of m columns grows by a column that is joined to all of them: one equi-join on the
    last column and one filter a column. Ranked by size, then by the mean of their pairs' strengths (the ranking is
    our choice); smaller cliques fill up when there are fewer than K.
    """
    top = pairs.orderBy(F.desc(F.round("strength", 9)), "a", "b").limit(B)  # B rows
    level = top.select(F.array("a", "b").alias("dims"), F.col("strength").alias("total"))
    out = level
    for m in range(2, D):
        step = top.select(F.col("a").alias("last"), F.col("b").alias("next"), "strength")
        grown = level.withColumn("last", F.element_at("dims", -1)).join(step, "last").select(F.concat("dims", F.array("next")).alias("dims"), "next", F.slice("dims", 1, m - 1).alias("rest"), (F.col("total") + F.col("strength")).alias("total"))
        need = grown.withColumn("other", F.explode("rest")).join(top.select(F.col("a").alias("other"), F.col("b").alias("next"), F.col("strength").alias("more")), ["other", "next"])
        level = need.groupBy("dims").agg(F.count(F.lit(1)).alias("m"), F.first("total").alias("total"), F.sum("more").alias("more")).where(F.col("m") == m - 1).select("dims", (F.col("total") + F.col("more")).alias("total"))
        out = out.union(level)
    size = F.size("dims")
    return out.select("dims", size.alias("size"), (F.col("total") / (size * (size - 1) / 2)).alias("mean_strength")).orderBy(F.desc("size"), F.desc(F.round("mean_strength", 9)), F.array_join("dims", ",")).limit(K)


def wrapper_views(df: DataFrame, kinds: dict[str, str], q: int, n: int, k: int = 5) -> list[tuple[View, float]]:
    """Forward selection by a k-NN classifier that keeps q sets of columns; stops at n columns or without gain.

    df: id, fold, raw columns, t. Each level finds the neighbours of all rows.
    """
    beam: list[tuple[View, float]] = [((), 0.0)]
    done: list[tuple[View, float]] = []
    for _ in range(n):
        views = sorted({tuple(sorted({*v, c})) for v, _ in beam for c in kinds if c not in v})
        got = {views[r.view]: r.accuracy for r in scores(knn_counts(df, views, kinds, k)).collect()}
        order = sorted(got.items(), key=lambda x: (-round(x[1], 9), x[0]))[:q]
        if done and order[0][1] <= done[0][1]:
            break
        beam = done = order
    return done


def correlated_groups(bt: DataFrame, dims: list[str], cards: dict[str, int]) -> dict:
    """A stand-in for an unsupervised subspace search: the target is ignored.

    Pairwise mutual information between columns, normalised by the smaller entropy; pairs over the knee of the sorted
    curve make a graph; its maximal cliques are the groups. Also says how many views and columns it picks.
    """
    pairs = list(combinations(sorted(dims), 2))
    score = {}
    for i, a in enumerate(sorted(dims)):
        others = [b for b in sorted(dims)[i + 1 :]]
        if others:
            coded = bt.select(*others, F.col(a).alias("t"))
            for (b,), r in batch_strength(coded, [(b,) for b in others], cards).items():
                h_t = r["strength"] / r["share"] if r["share"] else 0.0
                h_v = r["strength"] / r["norm"] if r["norm"] else 0.0
                low = min(h_t, h_v)
                score[a, b] = r["strength"] / low if low else 0.0
    curve = sorted((score.get(p, 0.0) for p in pairs), reverse=True)
    n = len(curve)
    at = max(range(n), key=lambda i: curve[0] + (curve[-1] - curve[0]) * i / max(1, n - 1) - curve[i]) if n else 0
    limit = curve[max(0, at - 1)] if n else 0.0
    near = {d: set() for d in dims}
    for (a, b), v in score.items():
        if v >= limit and v > 0:
            near[a].add(b)
            near[b].add(a)
    cliques: list[View] = []

    def grow(r: set, p: set, x: set) -> None:
        if not p and not x:
            if len(r) > 1:
                cliques.append(tuple(sorted(r)))
            return
        pivot = max(sorted(p | x), key=lambda v: len(near[v] & p))
        for v in sorted(p - near[pivot]):
            grow(r | {v}, p & near[v], x & near[v])
            p = p - {v}
            x = x | {v}

    grow(set(), set(dims), set())
    cliques.sort(key=lambda c: (-len(c), c))
    return {"scores": score, "threshold": limit, "groups": cliques, "K": max(1, len(cliques)), "D": max([2, *map(len, cliques)])}


def random_views(dims: list[str], count: int = 500, least: int = 1, most: int = 5, seed: int = 1) -> list[View]:
    """Distinct random column sets of least..most columns; fewer if there are no more."""
    rng, out = random.Random(seed), set()
    for _ in range(50 * count):
        if len(out) == count:
            break
        out.add(tuple(sorted(rng.sample(sorted(dims), min(len(dims), rng.randint(least, most))))))
    return sorted(out)
