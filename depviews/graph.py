"""The co-dependency graph: strengths of all columns and pairs from one pass, edges by subtraction."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from depviews.strength import batch_strength


@dataclass(frozen=True)
class Graph:
    singles: dict[str, float]
    pairs: dict[tuple[str, str], float]
    edges: dict[tuple[str, str], float]

    def edge_rows(self, spark) -> DataFrame:
        return spark.createDataFrame([(a, b, w) for (a, b), w in sorted(self.edges.items())], "src string, dst string, w double")

    def single_rows(self, spark) -> DataFrame:
        return spark.createDataFrame(sorted(self.singles.items()), "dim string, strength double")


def build_graph(bt: DataFrame, dims: list[str], cards: dict[str, int], sample_rows: int | None = None, rows: int | None = None) -> Graph:
    """All singles and pairs; with sample_rows, from a hash sample of about so many rows (an option, off by default)."""
    if sample_rows:
        rows = rows or bt.count()
        bt = bt.where(F.pmod(F.xxhash64(*dims, "t", F.monotonically_increasing_id()), F.lit(max(1, rows // sample_rows))) == 0)
    views = [(c,) for c in dims] + list(combinations(sorted(dims), 2))
    got = {v: r["strength"] for v, r in batch_strength(bt, views, cards).items()}
    singles = {c: got.get((c,), 0.0) for c in dims}
    pairs = {v: got.get(v, 0.0) for v in views if len(v) == 2}
    edges = {}
    for (a, b), s in pairs.items():
        edges[a, b] = max(0.0, s - singles[a])
        edges[b, a] = max(0.0, s - singles[b])
    return Graph(singles, pairs, edges)


def fingerprint(*parts) -> str:
    return hashlib.sha256(repr(parts).encode()).hexdigest()[:16]


def save_graph(spark, graph: Graph, path: str, mark: str) -> None:
    """Offline product: one small table with a fingerprint of data, bins and target."""
    rows = [("single", c, None, w, mark) for c, w in graph.singles.items()] + [("pair", a, b, w, mark) for (a, b), w in graph.pairs.items()]
    spark.createDataFrame(rows, "kind string, src string, dst string, w double, mark string").coalesce(1).write.mode("overwrite").parquet(path)


def load_graph(spark, path: str, mark: str) -> Graph:
    rows = spark.read.parquet(path).collect()
    if any(r.mark != mark for r in rows):
        raise ValueError("the stored graph belongs to other data, bins or target")
    singles = {r.src: r.w for r in rows if r.kind == "single"}
    pairs = {(r.src, r.dst): r.w for r in rows if r.kind == "pair"}
    edges = {k: v for (a, b), s in pairs.items() for k, v in (((a, b), max(0.0, s - singles[a])), ((b, a), max(0.0, s - singles[b])))}
    return Graph(singles, pairs, edges)
