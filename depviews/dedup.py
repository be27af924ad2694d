"""Diverse views: Jaccard distances and partitioning around medoids."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def jaccard_similarity(a, b) -> float:
    a, b = set(a), set(b)
    return len(a & b) / len(a | b) if a | b else 1.0


def distances(views) -> np.ndarray:
    """1 - |intersection| / |union| of every pair."""
    names = {c: i for i, c in enumerate(sorted({c for v in views for c in v}))}
    m = np.zeros((len(views), len(names)))
    for i, v in enumerate(views):
        m[i, [names[c] for c in v]] = 1
    both = m @ m.T
    size = m.sum(axis=1)
    return 1 - both / np.maximum(1, size[:, None] + size[None, :] - both)


def jaccard_pairs(views: DataFrame) -> DataFrame:
    """i, j, similarity of the pairs of views (id, dims) that share a column: an equi-join on columns."""
    e = views.select("id", F.size("dims").alias("size"), F.explode("dims").alias("dim"))
    a, b = e.alias("a"), e.alias("b")
    both = a.join(b, F.expr("a.dim = b.dim and a.id < b.id")).groupBy(F.col("a.id").alias("i"), F.col("b.id").alias("j")).agg(F.count(F.lit(1)).alias("both"), F.first("a.size").alias("m"), F.first("b.size").alias("n"))
    return both.select("i", "j", (F.col("both") / (F.col("m") + F.col("n") - F.col("both"))).alias("similarity"))


def pam(dist: np.ndarray, k: int, sweeps: int = 50) -> list[int]:
    """k medoids: greedy build, then best swaps until none lowers the cost. Ties go to the smaller index."""
    n = len(dist)
    if k >= n:
        return list(range(n))
    medoids = [int(dist.sum(axis=1).argmin())]
    near = dist[medoids[0]].copy()
    while len(medoids) < k:
        gain = np.maximum(0, near[None, :] - dist).sum(axis=1)
        gain[medoids] = -1
        medoids.append(int(gain.argmax()))
        near = np.minimum(near, dist[medoids[-1]])
    for _ in range(sweeps):
        d = dist[medoids]
        order = np.sort(d, axis=0)
        first, second, owner = order[0], order[1] if k > 1 else np.full(n, np.inf), d.argmin(axis=0)
        # A swap of medoid m for x changes the cost by what x gains over all medoids, and by what m's views lose to their second.
        kept = np.minimum(first[None, :], dist)
        lost = np.minimum(second[None, :], dist) - kept
        change = ((kept.sum(axis=1) - first.sum())[:, None] + lost @ np.eye(k)[owner]).T.round(12)
        change[:, medoids] = np.inf
        m, at = np.unravel_index(change.argmin(), change.shape)
        if change[m, at] >= -1e-12:
            break
        medoids[m] = int(at)
    return sorted(medoids)


def diverse(views: list, keep: int, most: int | None = None) -> list:
    """`keep` views: the medoids of the distances of all views.

    With `most` (an extension for very many candidates) medoids are sought among the best `most` views;
    every view then goes to its nearest one, and the best medoid of each such group takes its place.
    """
    if most is None or len(views) <= most:
        return [views[i] for i in pam(distances(views), keep)]
    first = [views[i] for i in pam(distances(views[:most]), keep)]
    near = np.array([row.argmin() for row in cross_distances(views, first)])
    out = []
    for m in range(len(first)):
        group = [views[i] for i in np.flatnonzero(near == m)]
        cost = [sum(row) for row in cross_distances(group, group)]
        out.append(group[int(np.argmin(cost))])
    return [v for v in views if v in set(out)]


def cross_distances(rows, columns):
    """The distances of each of the rows to all columns, a row at a time."""
    names = {c: i for i, c in enumerate(sorted({c for v in (*rows, *columns) for c in v}))}
    m = np.zeros((len(columns), len(names)), np.float32)
    for i, v in enumerate(columns):
        m[i, [names[c] for c in v]] = 1
    size = m.sum(axis=1)
    for v in rows:
        both = m[:, [names[c] for c in v]].sum(axis=1)
        yield 1 - both / np.maximum(1, size + len(v) - both)


def b_prime(level: float, n_dims: int, beam: int) -> int:
    """Candidates kept before deduplication at a level in percent: 0 keeps the beam, 100 all of N times the beam."""
    return round(beam + (n_dims * beam - beam) * level / 100)


def mean_distance(views) -> float:
    """Mean Jaccard distance over all pairs."""
    n = len(views)
    return float(distances(views).sum() / (n * (n - 1))) if n > 1 else 0.0
