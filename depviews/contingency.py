"""Counts of (view, cell, target code) for many views in one scan, and their roll-ups."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

View = tuple[str, ...]


def packed(view: View, cards: dict[str, int], column=F.col) -> Column:
    """One bigint for the cell of a view (mixed radix); a string where it would overflow."""
    size = reduce(lambda a, c: a * cards[c], view, 1)
    if size >= 1 << 62:
        return F.concat_ws(",", *[column(c).cast("string") for c in view])
    key = F.lit(0).cast("long")
    for c in view:
        key = key * cards[c] + column(c)
    return key


def count_cells(bt: DataFrame, views: list[View], cards: dict[str, int]) -> DataFrame:
    """view, cell, t, n. Rows are copied per view inside a partial aggregate; the shuffle carries cells."""
    text = any(reduce(lambda a, c: a * cards[c], v, 1) >= 1 << 62 for v in views)
    cells = [F.struct(F.lit(i).alias("view"), packed(v, cards).cast("string" if text else "long").alias("cell")) for i, v in enumerate(views)]
    return bt.select(F.explode(F.array(*cells)).alias("x"), "t").groupBy("x.view", "x.cell", "t").agg(F.count(F.lit(1)).alias("n"))


def count_cells_by_sets(bt: DataFrame, views: list[View]) -> DataFrame:
    """The same counts through GROUPING SETS: view columns stay apart, null outside the set."""
    dims = sorted({c for v in views for c in v})
    grouped = bt.groupingSets([[*v, "t"] for v in views], *dims, "t").agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n"))
    return grouped.select("gid", *dims, "t", "n")


#: Cells of a view that a task counts in an array; views with more are counted in a map.
DENSE = 1 << 16
#: Cells that a task holds in a map before it hands them on.
FLUSH = 1 << 18


def count_cells_arrow(bt: DataFrame, views: list[View], cards: dict[str, int], classes: int = 1024) -> DataFrame:
    """The same counts with partial counting in Arrow batches; one row a cell and task is shuffled.

    For many views at once: generated code for hundreds of structs a row outgrows the engine's limit.
    classes: more than the largest target code.
    """
    names = list(dict.fromkeys(c for v in views for c in v))

    def count(batches):
        import numpy as np
        import pyarrow as pa

        def batch(out):
            view, key, n = (np.array(x, np.int64) for x in zip(*out))
            return pa.RecordBatch.from_arrays([pa.array(view.astype(np.int32)), pa.array(key // classes), pa.array((key % classes).astype(np.int32)), pa.array(n)], names=["view", "cell", "t", "n"])

        sizes = [reduce(lambda x, c: x * cards[c], v, 1) for v in views]
        dense: list = [None] * len(views)
        sparse: dict[tuple[int, int], int] = {}
        for b in batches:
            t = b.column("t").to_numpy().astype(np.int64)
            columns = {c: b.column(c).to_numpy().astype(np.int64) for c in names}
            for i, v in enumerate(views):
                key = np.zeros(len(t), np.int64)
                for c in v:
                    key = key * cards[c] + columns[c]
                key = key * classes + t
                if sizes[i] * classes <= DENSE:
                    n = np.bincount(key, minlength=sizes[i] * classes)
                    dense[i] = n if dense[i] is None else dense[i] + n
                else:
                    for k, m in zip(*(x.tolist() for x in np.unique(key, return_counts=True))):
                        sparse[i, k] = sparse.get((i, k), 0) + m
                    if len(sparse) >= FLUSH:
                        yield batch([(i, k, n) for (i, k), n in sparse.items()])
                        sparse.clear()
        out = [(i, k, n) for (i, k), n in sparse.items()]
        for i, n in enumerate(dense):
            if n is not None:
                at = np.flatnonzero(n)
                out += zip([i] * len(at), at.tolist(), n[at].tolist())
        if out:
            yield batch(out)

    part = bt.select(*names, "t").mapInArrow(count, "view int, cell long, t int, n long")
    return part.groupBy("view", "cell", "t").agg(F.sum("n").alias("n"))


def merge_counts(old: DataFrame, new: DataFrame) -> DataFrame:
    """Counts are additive: two count tables of the same views make one."""
    keys = [c for c in old.columns if c != "n"]
    return old.unionByName(new).groupBy(*keys).agg(F.sum("n").alias("n"))


def target_distribution(bt: DataFrame) -> DataFrame:
    """t, n, p of the whole table."""
    c = bt.groupBy("t").agg(F.count(F.lit(1)).alias("n"))
    return c.join(F.broadcast(c.agg(F.sum("n").alias("total")))).select("t", "n", (F.col("n") / F.col("total")).alias("p"))
