"""Level-wise search for the strongest views. Scoring is exact, approximate, or the hybrid of both.

The driver holds names and scores only (at most N * B short tuples a level);
counting is done by batched scans. The hybrid needs one scan for all singles and pairs and one for
the final ranking, however deep the views are.
"""

from __future__ import annotations

import warnings
from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame

from depviews import dedup
from depviews.binning import apply_bins, fit_bins
from depviews.contingency import View
from depviews.graph import Graph, build_graph
from depviews.schema import Problem
from depviews.strength import approx_increment, batch_strength

VIEW = "rank int, dims array<string>, size int, strength double, strength_norm double, strength_share double, approx_strength double, level int, path array<string>"


@dataclass
class Trace:
    """What a search cost: strengths scored exactly and by lookup, scans, and the beams of each level."""

    exact: int = 0
    looked_up: int = 0
    scans: int = 0
    levels: list = field(default_factory=list)


@dataclass
class Candidate:
    path: View
    score: float

    @property
    def key(self) -> View:
        return tuple(sorted(self.path))


#: Searches that were not closed yet.
OPEN: list = []


class Search:
    """A binned table with the strengths and the graph computed so far."""

    def __init__(self, p: Problem, binned: DataFrame | None = None, chunk: int = 4000):
        p = p.held()
        self.problem, self.chunk = p, chunk
        OPEN.append(self)
        self.bins = fit_bins(p)
        self.dims = [r.name for r in p.dims]
        self.cards = {c: self.bins[c].card for c in self.dims}
        self.bt = binned if binned is not None else apply_bins(p, self.bins).persist()
        self.known: dict[View, dict] = {}
        self.graph: Graph | None = None
        self.trace = Trace()

    def exact(self, views: list[View]) -> dict[View, dict]:
        """Strengths of sorted views; those not known yet are counted together."""
        new = [v for v in dict.fromkeys(views) if v not in self.known]
        if new:
            self.known |= batch_strength(self.bt, new, self.cards, self.chunk, self.bins[self.problem.target.name].card)
            self.known |= {v: {"strength": 0.0, "norm": 0.0, "share": 0.0, "cells": 0, "n": 0} for v in new if v not in self.known}
            self.trace.exact += len(new)
            self.trace.scans += -(-len(new) // self.chunk)
        return {v: self.known[v] for v in views}

    def with_graph(self) -> Graph:
        if self.graph is None:
            pairs = list(combinations(sorted(self.dims), 2))
            self.exact([(c,) for c in self.dims] + pairs)
            singles = {c: self.known[(c,)]["strength"] for c in self.dims}
            values = {p: self.known[p]["strength"] for p in pairs}
            edges = {}
            for (a, b), s in values.items():
                edges[a, b], edges[b, a] = max(0.0, s - singles[a]), max(0.0, s - singles[b])
            self.graph = Graph(singles, values, edges)
        return self.graph

    def close(self) -> None:
        """Gives back what is kept in memory."""
        self.bt.unpersist()
        self.problem.df.unpersist()
        if self in OPEN:
            OPEN.remove(self)


def _best(candidates: dict[View, Candidate], n: int) -> list[Candidate]:
    return sorted(candidates.values(), key=lambda c: (-round(c.score, 9), c.key))[:n]


def search_views(s: Search, K: int, D: int, B: int | None = None, scoring: str = "hybrid", rule: str = "min", pool: str = "last", merge: str = "max", level2: str = "beam", rerank: str = "beam", dedup_level: float | None = None, dedup_most: int | None = None, min_gain: float = 0.0) -> list[tuple[Candidate, dict]]:
    """The K strongest views found, with their exact figures (approximate ones for scoring='approx').

    scoring: 'exact' scores every level from counts, 'hybrid' levels 1 and 2 and the final ranking,
    'approx' levels 1 and 2. dedup_level: percent of the way from B to N * B candidates
    that are clustered to B views at each level; None leaves deduplication out. dedup_most: see dedup.diverse.
    """
    B = B or 2 * K
    if B <= K:
        warnings.warn("a beam no wider than the number of views may lose good ones", stacklevel=2)
    s.trace.levels.clear()
    beam: list[Candidate] = []
    kept: dict[View, Candidate] = {}
    for level in range(1, min(D, len(s.dims)) + 1):
        found: dict[View, Candidate] = {}
        if level == 1:
            paths = [(c,) for c in s.dims]
        elif level == 2 and level2 == "all_pairs":
            paths = [p for a, b in combinations(sorted(s.dims), 2) for p in ((a, b), (b, a))]
        else:
            paths = [(*c.path, x) for c in beam for x in s.dims if x not in c.path]
        parents = {c.path: c.score for c in beam}
        by_counts = scoring == "exact" or level <= 2
        if by_counts:
            if scoring != "exact" and level == 2:
                s.with_graph()
            scores = s.exact(list(dict.fromkeys(tuple(sorted(p)) for p in paths)))
        for p in paths:
            key = tuple(sorted(p))
            if by_counts:
                score = scores[key]["strength"]
            else:
                s.trace.looked_up += 1
                score = parents[p[:-1]] + approx_increment(s.with_graph().edges, p[:-1], p[-1], rule)
            old = found.get(key)
            if old is None or (score > old.score if merge == "max" else score < old.score):
                found[key] = Candidate(p, score)
        width = B if dedup_level is None else dedup.b_prime(dedup_level, len(s.dims), B)
        best = _best(found, max(B, width))
        if level > 1 and best and beam and best[0].score <= beam[0].score + min_gain - 1e-12:
            break
        if dedup_level is not None and len(best) > B:
            chosen = {v for v in dedup.diverse([c.key for c in best], B, dedup_most)}
            best = [c for c in best if c.key in chosen]
        if not best:
            break
        beam = best[:B]
        s.trace.levels.append([c.key for c in beam])
        kept |= {c.key: c for c in beam}
        last = best if rerank == "beam" else _best(found, len(found))
    final = list(kept.values()) if pool == "all" else last if beam else []
    if scoring == "approx":
        figures = {c.key: {"strength": c.score, "norm": 0.0, "share": 0.0} for c in final}
    else:
        figures = s.exact([c.key for c in final])
    final = sorted(final, key=lambda c: (-round(figures[c.key]["strength"], 9), c.key))[:K]
    return [(c, figures[c.key]) for c in final]


def top_views(p: Problem, K: int, D: int, B: int | None = None, search: Search | None = None, **how) -> DataFrame:
    """The K strongest views with at most D columns, ranked."""
    s = search or Search(p)
    rows = []
    for i, (c, f) in enumerate(search_views(s, K, D, B, **how), 1):
        rows.append((i, list(c.key), len(c.key), f["strength"], f["norm"], f["share"], c.score, len(c.path), list(c.path)))
    if search is None:
        s.close()
    return p.df.sparkSession.createDataFrame(rows, VIEW)


def all_views(s: Search, D: int) -> list[tuple[View, dict]]:
    """Every view of at most D columns, strongest first: for few columns only."""
    views = [tuple(v) for n in range(1, D + 1) for v in combinations(sorted(s.dims), n)]
    got = s.exact(views)
    return sorted(got.items(), key=lambda x: (-round(x[1]["strength"], 9), x[0]))


def approx_error(s: Search, views: list[View], rule: str = "min") -> dict:
    """Mean error of the approximation, its rank correlation with the exact strengths, and the overlap of the best five."""
    from depviews.strength import approx_strength

    g = s.with_graph()
    exact = s.exact([tuple(sorted(v)) for v in views])
    pairs = [(approx_strength(g.singles, g.edges, v, rule), exact[tuple(sorted(v))]["strength"]) for v in views]
    rank = lambda k: {i: r for r, i in enumerate(sorted(range(len(pairs)), key=lambda i: -pairs[i][k]))}
    a, b, n = rank(0), rank(1), len(pairs)
    spearman = 1 - 6 * sum((a[i] - b[i]) ** 2 for i in a) / (n * (n * n - 1)) if n > 1 else 1.0
    return {"mean_error": sum(x - y for x, y in pairs) / n, "spearman": spearman, "top5": sum(1 for i in a if a[i] < 5 and b[i] < 5)}
