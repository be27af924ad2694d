"""Exact top-k search with MaxScore over integer vectors.

A vector is a bag of weighted terms: its positions. For a query and a shard a
term's score lies between bounds taken from the shard's postings, and what a
set of terms can add at most is the lesser of the sum of their upper bounds and
the product of the query's norm over them and a candidate's norm. Terms are
ordered by the width of their range. The threshold is the k-th best score so
far. Essential are the leading terms without which no candidate could reach
it: their postings are traversed. The others are probed a few at a time, and
only for candidates that their bound still lets compete.

Thresholds pass on: every query starts with its k-th best among one shard of
candidates that all tasks get (`shard_rows` vectors, whatever the table's
size), and goes from shard to shard of a unit with its k best so far. Units
give their k best, and the k best of those are the answer.

Vectors that are null, or hold a null or non-finite component, take no part as
query or candidate. Missing positions of shorter vectors count as 0. Ties go
to the smaller id. Fewer than k candidates give fewer rows; no vectors, none.
Scores are exact while sums of absolute products stay under 2**53.

Candidates are packed into shards and queries into blocks, two or eight bytes
a component. A unit is up to `unit_shards` shards with up to `unit_blocks`
blocks on average, so memory is bounded at any size of table; a shard
travels once for every group of blocks, a block once for every group of shards.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from depviews.llm.common import staged, table

BLOCK = "ids binary, data binary, width int, bytes int, floor binary"
STEP = 8


def _pack(rows: int, seeds: tuple | None = None, k: int = 0):
    """Packs vectors into blocks; with seeds (ids, integers) a block also has each vector's k-th best score among them."""

    def pack(batches):
        import pyarrow as pa

        ids, vectors = [], []

        def flush():
            m = np.zeros((len(ids), max(map(len, vectors))))
            for i, v in enumerate(vectors):
                m[i, : len(v)] = v
            own = np.array(ids, np.int64)
            size = 2 if np.abs(m).max(initial=0) < 1 << 15 else 8
            floor = b"" if seeds is None else floors(own, m, *seeds, k).tobytes()
            data = m.astype("<i2" if size == 2 else "<f8").tobytes()
            return pa.RecordBatch.from_arrays([pa.array([own.tobytes()], pa.binary()), pa.array([data], pa.binary()), pa.array([m.shape[1]], pa.int32()), pa.array([size], pa.int32()), pa.array([floor], pa.binary())], names=["ids", "data", "width", "bytes", "floor"])

        for b in batches:
            for i, v in zip(b.column("id").to_pylist(), b.column("vector").to_pylist()):
                ids.append(i)
                vectors.append(v)
                if len(ids) >= rows:
                    yield flush()
                    ids, vectors = [], []
        if ids:
            yield flush()

    return pack


def unpacked(row) -> tuple:
    """ids and integers (as floats) of a block."""
    ids = np.frombuffer(row["ids"], np.int64)
    data = np.frombuffer(row["data"], "<i2" if row["bytes"] == 2 else "<f8").reshape(len(ids), row["width"])
    return ids, data.astype(np.float64)


def floors(ids, vectors, seed_ids, seeds, k: int):
    """Each vector's k-th best score among the seeds other than itself; -inf where there are fewer."""
    w = min(vectors.shape[1], seeds.shape[1])
    scores = vectors[:, :w] @ seeds[:, :w].T
    scores[ids[:, None] == seed_ids[None, :]] = -np.inf
    if scores.shape[1] < k:
        return np.full(len(ids), -np.inf)
    return np.partition(scores, scores.shape[1] - k, axis=1)[:, scores.shape[1] - k]


class Shard:
    """Postings: the candidates' components, a term's together, with their bounds."""

    def __init__(self, ids, data):
        small = np.abs(data).max(initial=0) ** 2 * data.shape[1] < 1 << 24
        self.ids, self.terms = ids, np.ascontiguousarray(data.T, np.float32 if small else np.float64)
        self.lo, self.hi = data.min(axis=0, initial=np.inf), data.max(axis=0, initial=-np.inf)
        self.top = np.abs(data).max(initial=0)
        self.norm = np.sqrt((data * data).sum(axis=1)) * (1 + 1e-9)
        self.longest = self.norm.max(initial=0)


def shard_top(query, shard: Shard, own: int, k: int, floor: float = -math.inf):
    """MaxScore of one query over one shard: scores and ids of all that may be among the k best at or over the floor, and the postings used."""
    n = len(shard.ids)
    w = min(len(query), len(shard.terms))
    query = query[:w]
    exact = np.float32 if shard.terms.dtype == np.float32 and np.abs(query).max(initial=0) * shard.top * w < 1 << 24 else np.float64
    low, high = query * shard.lo[:w], query * shard.hi[:w]
    low, high = np.minimum(low, high), np.maximum(low, high)
    order = np.argsort(low - high, kind="stable")
    rest = np.append(high[order][::-1].cumsum()[::-1], 0.0)  # what the terms from a place on can add by their own bounds
    reach = np.append(np.sqrt((query[order] ** 2)[::-1].cumsum()[::-1]), 0.0) * (1 + 1e-9)  # and by norms, for each unit of a candidate's
    q, terms = query[order].astype(exact), shard.terms
    needed = np.flatnonzero(np.minimum(rest, reach * shard.longest) < floor)
    at = int(needed[0]) if len(needed) else w
    score = q[:at] @ terms[order[:at]].astype(exact, copy=False) if at else np.zeros(n, exact)
    used = at * n
    alive = np.flatnonzero((shard.ids != own) & (score + np.minimum(rest[at], reach[at] * shard.norm) + 1e-6 >= floor))
    score = score[alive]
    while at < w and len(alive):
        take = order[at : at + STEP]
        score = score + q[at : at + STEP] @ terms[np.ix_(take, alive)].astype(exact, copy=False)
        used += len(take) * len(alive)
        at += len(take)
        fine = score + np.minimum(rest[at], reach[at] * shard.norm[alive]) + 1e-6 >= floor
        alive, score = alive[fine], score[fine]
    if len(alive) > k:
        fine = score >= np.partition(score, len(alive) - k)[len(alive) - k]
        alive, score = alive[fine], score[fine]
    return score.astype(np.float64), shard.ids[alive], used


def unit_top(queries, shards, k: int):
    """The k best of each query (ids, vectors, floors) over a unit's shards: arrays of query ids, ids and scores; and the share of postings used."""
    out, used, every = [], 0, 0
    for ids, vectors, floor in queries:
        best = [(np.zeros(0), np.zeros(0, np.int64))] * len(ids)
        limit = floor.copy()
        for shard in shards:
            every += len(ids) * vectors.shape[1] * len(shard.ids)
            for i, own in enumerate(ids):
                score, found, n = shard_top(vectors[i], shard, int(own), k, limit[i])
                used += n
                if len(found):
                    score, found = np.concatenate([best[i][0], score]), np.concatenate([best[i][1], found])
                    order = np.lexsort((found, -score))[:k]
                    best[i] = score[order], found[order]
                    if len(order) == k:
                        limit[i] = max(limit[i], score[order[-1]])
        for own, (score, found) in zip(ids, best):
            out.append((np.full(len(found), own), found, score))
    columns = [np.concatenate(c) if out else np.zeros(0) for c in (zip(*out) if out else ((), (), ()))]
    return columns, used / max(1, every)


def _unit(k: int):
    def run(shards, blocks):
        import pyarrow as pa

        held = [Shard(*unpacked(r)) for r in shards.to_pylist()]
        queries = [(*unpacked(r), np.frombuffer(r["floor"], np.float64)) for r in blocks.to_pylist()]
        (query, found, score), _ = unit_top(queries, held, k)
        return pa.table([pa.array(query.astype(np.int64)), pa.array(found.astype(np.int64)), pa.array(score.astype(np.int64))], names=["query_id", "vec_id", "score"])

    return run


def integer_vectors(df: DataFrame, id_column: str, vector_column: str, scale: int = 64) -> DataFrame:
    """id and vector: the finite vectors' components times scale, rounded down."""
    own = df.select(F.col(id_column).cast("long").alias("id"), F.transform(F.col(vector_column), lambda x: x.cast("double")).alias("v"))
    fine = F.col("v").isNotNull() & F.col("id").isNotNull() & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return own.where(fine).select("id", F.transform("v", lambda x: F.floor(x * scale).cast("double")).alias("vector"))


def top_k(queries: DataFrame, candidates: DataFrame, k: int = 20, query_rows: int = 512, shard_rows: int = 8192, unit_shards: int = 32, unit_blocks: int = 256) -> DataFrame:
    """query_id, rank, vec_id, score: the k best candidates of each query. Inputs: integer_vectors()."""
    shards = staged(candidates.mapInArrow(_pack(shard_rows), BLOCK), "shards")
    first = shards.limit(1).collect()  # one shard of at most shard_rows vectors
    seeds = unpacked(first[0]) if first else (np.zeros(0, np.int64), np.zeros((0, 0)))
    blocks = staged(queries.mapInArrow(_pack(query_rows, seeds, k), BLOCK), "queries")
    n_shards, n_blocks = shards.count(), blocks.count()
    tasks = 2 * max(2, int(candidates.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    across = max(1, math.ceil(n_shards / unit_shards), min(n_shards, tasks))
    down = max(1, math.ceil(n_blocks / unit_blocks), min(n_blocks, math.ceil(tasks / across)))
    group = lambda n: F.pmod(F.xxhash64("ids"), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = shards.withColumn("g", group(across)).withColumn("h", every(down))
    right = blocks.withColumn("h", group(down)).withColumn("g", every(across))
    found = left.groupBy("g", "h").cogroup(right.groupBy("g", "h")).applyInArrow(_unit(k), "query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op8(spark, sf_dir: str) -> DataFrame:
    """The 20 highest integer inner products for every vector whose id is divisible by 20, against all others."""
    vectors = integer_vectors(table(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    return top_k(vectors.where(F.col("id") % 20 == 0), vectors)
