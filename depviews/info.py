"""Information measures as aggregates over counts; base 2 unless another is asked for."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def plogp(n: Column, base: float = 2.0) -> Column:
    """n log n, 0 for n = 0."""
    return F.when(n > 0, n * F.log2(n.cast("double"))).otherwise(F.lit(0.0)) / math.log2(base)


def entropy_of(total: Column, sum_plogp: Column, base: float = 2.0) -> Column:
    """Entropy from the sum of counts and the sum of n log n."""
    return F.when(total > 0, F.greatest(F.lit(0.0), F.log2(total.cast("double")) / math.log2(base) - sum_plogp / total))


def entropy(df: DataFrame, by: list[str], base: float = 2.0) -> DataFrame:
    """H of the joint distribution of columns: one row, column h."""
    c = df.groupBy(*by).agg(F.count(F.lit(1)).alias("n"))
    return c.agg(entropy_of(F.sum("n"), F.sum(plogp(F.col("n"), base)), base).alias("h"))


def conditional_entropy(df: DataFrame, t: str, given: list[str], base: float = 2.0) -> DataFrame:
    """H(t given columns) as the expectation over the groups of the within-group entropy."""
    c = df.groupBy(*given, t).agg(F.count(F.lit(1)).alias("n"))
    g = c.groupBy(*given).agg(F.sum("n").alias("m"), F.sum(plogp(F.col("n"), base)).alias("s"))
    return g.agg((F.sum(F.col("m") * entropy_of(F.col("m"), F.col("s"), base)) / F.sum("m")).alias("h"))


def mutual_information(df: DataFrame, xs: list[str], t: str, base: float = 2.0) -> DataFrame:
    """I(xs; t) with all three entropies rolled up from one count table."""
    c = df.groupBy(*xs, t).agg(F.count(F.lit(1)).alias("n"))
    x = c.groupBy(*xs).agg(F.sum("n").alias("n")).agg(F.sum(plogp(F.col("n"), base)).alias("sx"))
    y = c.groupBy(t).agg(F.sum("n").alias("n")).agg(F.sum(plogp(F.col("n"), base)).alias("sy"))
    z = c.agg(F.sum("n").alias("n"), F.sum(plogp(F.col("n"), base)).alias("sxy"))
    h = lambda s: entropy_of(F.col("n"), F.col(s), base)
    return z.join(x).join(y).select((h("sx") + h("sy") - h("sxy")).alias("mi"))


def conditional_mi(df: DataFrame, xj: str, t: str, given: list[str], base: float = 2.0) -> DataFrame:
    """I(xj; t given columns): H(g, j) + H(g, t) - H(g, j, t) - H(g)."""
    c = df.groupBy(*given, xj, t).agg(F.count(F.lit(1)).alias("n"))
    total = c.agg(F.sum("n").alias("n"), F.sum(plogp(F.col("n"), base)).alias("s0"))
    parts = [c.groupBy(*by).agg(F.sum("n").alias("n")).agg(F.sum(plogp(F.col("n"), base)).alias(f"s{i}")) for i, by in enumerate(([*given, xj], [*given, t], given), 1)]
    for x in parts:
        total = total.join(x)
    h = lambda s: entropy_of(F.col("n"), F.col(s), base)
    return total.select((h("s1") + h("s2") - h("s0") - h("s3")).alias("cmi"))


def conditional_mi_by_expectation(df: DataFrame, xj: str, t: str, given: str) -> DataFrame:
    """The same as the mean over the given column's values of the mutual information within each."""
    c = df.groupBy(given, xj, t).agg(F.count(F.lit(1)).alias("n"))
    s = lambda by, name: c.groupBy(given, *by).agg(F.sum("n").alias("n")).groupBy(given).agg(F.sum(plogp(F.col("n"))).alias(name))
    g = c.groupBy(given).agg(F.sum("n").alias("n"), F.sum(plogp(F.col("n"))).alias("sxy")).join(s([xj], "sx"), given).join(s([t], "sy"), given)
    h = lambda x: entropy_of(F.col("n"), F.col(x))
    return g.agg((F.sum(F.col("n") * (h("sx") + h("sy") - h("sxy"))) / F.sum("n")).alias("cmi"))


def kl(p: DataFrame, q: DataFrame, on: str, value: str = "p", by: tuple[str, ...] = ()) -> DataFrame:
    """KL(p || q) of two distributions given as (on, value); infinite where q lacks a value that p has.

    With by, p holds one distribution for each value of those columns, and so does the result.
    """
    j = p.select(*by, on, F.col(value).alias("_p")).where("_p > 0").join(q.select(on, F.col(value).alias("_q")), on, "left")
    term = F.when(F.coalesce("_q", F.lit(0.0)) > 0, F.col("_p") * F.log2(F.col("_p") / F.col("_q"))).otherwise(F.lit(float("inf")))
    return j.groupBy(*by).agg(F.sum(term).alias("kl"))


def differential_entropy_binned(df: DataFrame, column: str, bins: int) -> float:
    """H of the binned column plus the log of the bin width: tends to the differential entropy."""
    lo, hi = df.agg(F.min(column), F.max(column)).first()
    width = (hi - lo) / bins
    code = df.select(F.least(F.lit(bins - 1), F.floor((F.col(column) - lo) / width)).alias("b"))
    return entropy(code, ["b"]).first().h + math.log2(width)


def bias_term(cells: int, classes: int, n: int) -> float:
    """First-order bias of the plug-in mutual information, in bits."""
    return (cells - 1) * (classes - 1) / (2 * n * math.log(2)) if n else 0.0
