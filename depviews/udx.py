"""Functions for SQL: expressions first, Arrow and table functions where SQL has none."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def entropy_term(n: Column, total: Column) -> Column:
    """-p log2 p of a count."""
    return F.when(n > 0, -(n / total) * F.log2(n / total)).otherwise(F.lit(0.0))


def region_contains(region: Column, values: Column) -> Column:
    """Whether a map of column values lies in a region (array of dim, op, lo, hi, level)."""
    x = lambda c: F.try_element_at(values, c["dim"])
    return F.forall(region, lambda c: F.coalesce(F.when(c["op"] == "between", x(c).cast("double").between(c["lo"], c["hi"])).when(c["op"] == "=", x(c) == c["level"]).when(c["op"] == "<>", x(c) != c["level"]).when(c["op"] == "missing", x(c).isNull()), F.lit(False)))


def jaccard_udf():
    """Similarity of two arrays in Arrow batches."""
    @F.pandas_udf("double")
    def jaccard(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([len(set(x) & set(y)) / max(1, len(set(x) | set(y))) for x, y in zip(a, b)])

    return jaccard


def mi_of_counts(counts: DataFrame) -> DataFrame:
    """Mutual information of each view's counts in pandas: a second implementation to check the first."""
    import numpy as np

    def one(f: pd.DataFrame) -> pd.DataFrame:
        m = f.pivot_table(index="cell", columns="t", values="n", aggfunc="sum", fill_value=0).to_numpy(float)
        p = m / m.sum()
        q = p.sum(1, keepdims=True) * p.sum(0, keepdims=True)
        on = p > 0
        return pd.DataFrame({"view": [f["view"].iloc[0]], "mi": [float((p[on] * np.log2(p[on] / q[on])).sum())]})

    return counts.groupBy("view").applyInPandas(one, "view int, mi double")


def register(spark, search=None) -> None:
    """SQL functions jaccard(a, b) and, for a search, the table function top_views(k, d, b)."""
    spark.udf.register("jaccard", jaccard_udf())
    if search is None:
        return
    g = search.with_graph()
    singles, edges = dict(g.singles), dict(g.edges)

    @F.udtf(returnType="dims: string, strength: double")
    class TopViews:
        """Beam search over the collected graph alone."""

        def eval(self, k: int, d: int, b: int):
            beam = sorted(((v, (c,)) for c, v in singles.items()), key=lambda x: (-x[0], x[1]))[:b]
            for _ in range(1, d):
                found = {}
                for score, path in beam:
                    for x in singles:
                        if x not in path:
                            key, value = tuple(sorted((*path, x))), score + min(edges[c, x] for c in path)
                            if value > found.get(key, (-1.0, ()))[0]:
                                found[key] = (value, (*path, x))
                beam = sorted(found.values(), key=lambda x: (-round(x[0], 9), tuple(sorted(x[1]))))[:b]
            for score, path in beam[:k]:
                yield ",".join(sorted(path)), float(score)

    spark.udtf.register("top_views", TopViews)


def register_regions(spark, found: list) -> None:
    """The table function regions(view, p): the p best of the regions that a search found for a view, counted from 1."""
    rows = [(f.view, f.cell, f.level, f.n, f.divergence) for f in found]

    @F.udtf(returnType="cell: string, depth: int, n: bigint, divergence: double")
    class Found:
        """The regions of a finished search: at most its beam a view."""

        def eval(self, view: int, p: int):
            for row in [r for r in rows if r[0] == view - 1][:p]:
                yield row[1:]

    spark.udtf.register("regions", Found)
