"""Every column becomes a small integer code. Missing values and NaN get a code of their own, the last."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from depviews.schema import ColumnRole, Problem


#: Levels that are compared as literals; more of them are joined.
LITERALS = 64


@dataclass(frozen=True)
class Bins:
    """Codes of one column. edges: (lo, hi) for equal width, inner cut points for equal depth; levels for nominal."""

    role: ColumnRole
    edges: tuple[float, ...] = ()
    levels: tuple = ()

    @property
    def card(self) -> int:
        """Number of codes, the missing one included."""
        if self.role.kind == "c":
            return len(self.levels) + 2
        return (self.role.bins if self.role.method == "width" else len(self.edges) + 1) + 1

    @property
    def joined(self) -> bool:
        """Whether the codes come from a join with the table of levels: attach() it first."""
        return len(self.levels) > LITERALS

    def code(self, depth: int = 1) -> Column:
        """The code as an expression; depth > 1 gives the grid of bins**depth equal-width cells."""
        x = F.col(self.role.name)
        if self.role.kind == "c":
            x, n = x.cast("string"), len(self.levels)
            if not n:
                return F.lit(1)
            found = F.coalesce(F.col(f"_at_{self.role.name}"), F.lit(0)) if self.joined else F.array_position(F.array(*[F.lit(v) for v in self.levels]), x)
            return F.when(x.isNull(), n + 1).when(found > 0, found - 1).otherwise(n).cast("int")
        missing = x.isNull() | F.isnan(x.cast("double"))
        x = x.cast("double")
        if self.role.method == "width":
            lo, hi = self.edges
            b = self.role.bins**depth
            place = F.floor((x - F.lit(lo)) / F.lit(hi - lo) * b) if hi > lo else F.lit(0)
            inside = F.when(x <= lo, 0).when(x >= hi, b - 1 if hi > lo else 0).otherwise(F.greatest(F.lit(0), F.least(F.lit(b - 1), place)))
            return F.when(missing, b).otherwise(inside).cast("int")
        return F.when(missing, len(self.edges) + 1).otherwise(sum(((x >= F.lit(e)).cast("int") for e in self.edges), F.lit(0))).cast("int")


def attach(df: DataFrame, bins: list[Bins]) -> DataFrame:
    """df with the places of the levels of columns that have many of them, by a join that the engine broadcasts only if small."""
    for b in bins:
        if b.joined:
            name = b.role.name
            levels = df.sparkSession.createDataFrame([(v, i + 1) for i, v in enumerate(b.levels)], f"`_level_{name}` string, `_at_{name}` long")
            df = df.join(levels, F.col(name).cast("string") == F.col(f"_level_{name}"), "left").drop(f"_level_{name}")
    return df


def fit_bins(p: Problem, accuracy: int = 10000) -> dict[str, Bins]:
    """Edges of all numeric columns and levels of all nominal ones: one pass for equal width, one more for equal depth.

    Nominal columns have a code for each level; with max_levels the most frequent ones, and the rest share one code.
    """
    roles = [*p.dims, p.target]
    deep = [r for r in roles if r.kind == "n" and r.method != "width"]
    out: dict[str, Bins] = {}

    def finite(r):
        x = F.col(r.name).cast("double")
        return F.when(~F.isnan(x) & (F.abs(x) < float("inf")), x)

    if deep:
        aggs = []
        for r in deep:
            shares = F.array(*[F.lit(i / r.bins) for i in range(1, r.bins)])
            aggs.append((F.percentile(finite(r), shares) if r.method == "depth" else F.percentile_approx(finite(r), shares, accuracy)).alias(r.name))
        row = p.df.agg(*aggs).first()
        out |= {r.name: Bins(r, tuple(sorted({v for v in row[r.name] or [] if v is not None}))) for r in deep}
    flat = [r for r in roles if r.name not in out]
    if flat:
        cells = F.array(*[F.struct(F.lit(i).alias("c"), (F.col(r.name).cast("string") if r.kind == "c" else F.lit(None).cast("string")).alias("v"), (finite(r) if r.kind == "n" else F.lit(None).cast("double")).alias("x")) for i, r in enumerate(flat)])
        counts = p.df.select(F.explode(cells).alias("x")).groupBy("x.c", "x.v").agg(F.count(F.lit(1)).alias("n"), F.min("x.x").alias("lo"), F.max("x.x").alias("hi"))
        if p.max_levels:
            counts = counts.withColumn("r", F.row_number().over(Window.partitionBy("c", F.col("v").isNull()).orderBy(F.desc("n"), "v"))).where(F.col("r") <= p.max_levels)
        got: dict[int, list] = {}
        for x in counts.select("c", "v", "lo", "hi").collect():  # a row a level and a row a numeric column
            got.setdefault(x.c, []).append(x)
        for i, r in enumerate(flat):
            if r.kind == "c":
                out[r.name] = Bins(r, levels=tuple(sorted((x.v for x in got.get(i, []) if x.v is not None), key=lambda v: v.encode())))
            else:
                lo, hi = next(((x.lo, x.hi) for x in got.get(i, [])), (None, None))
                out[r.name] = Bins(r, (0.0, 0.0) if lo is None else (lo, hi))
    return out


def apply_bins(p: Problem, bins: dict[str, Bins], keep: tuple[str, ...] = (), depth: int = 1) -> DataFrame:
    """One projection: kept columns, a code for each dimension, and the target's code t. Rows without a target go."""
    df = p.df.where(F.col(p.target.name).isNotNull())
    df = df.select(*keep, *[F.col(r.name).cast("string" if r.kind == "c" else "double").alias(r.name) for r in p.dims], F.col(p.target.name).cast("string" if p.target.kind == "c" else "double").alias("_t"))
    t = bins[p.target.name]
    target = Bins(ColumnRole("_t", t.role.kind, t.role.bins, t.role.method), t.edges, t.levels)
    code, df = target.code(), attach(df, [*(bins[r.name] for r in p.dims), target])
    return df.select(*keep, *[bins[r.name].code(depth if r.kind == "n" else 1).alias(r.name) for r in p.dims], code.alias("t"))


def catalog(spark, bins: dict[str, Bins]) -> DataFrame:
    """The codes of all columns as a table: column, code, kind, lo, hi, level."""
    rows = []
    for name, b in sorted(bins.items()):
        if b.role.kind == "c":
            rows += [(name, i, "c", None, None, v) for i, v in enumerate(b.levels)]
        elif b.role.method == "width":
            lo, hi = b.edges
            rows += [(name, i, "n", lo + (hi - lo) / b.role.bins * i, lo + (hi - lo) / b.role.bins * (i + 1), None) for i in range(b.role.bins)]
        else:
            cuts = [None, *b.edges, None]
            rows += [(name, i, "n", cuts[i], cuts[i + 1], None) for i in range(len(b.edges) + 1)]
    return spark.createDataFrame(rows, "column string, code int, kind string, lo double, hi double, level string")
