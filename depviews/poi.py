"""Points of interest: regions of a view where the target's distribution departs from its overall one.

A numeric dimension has a grid that is refined level by level (each edge into
b parts); at level l its cell is the prefix of a fine code. A nominal dimension is
selected by a level or by all but a level (`!code` in a cell's text); counts of the latter
are the cell without that dimension less the level's, so they cost no scan. All views
are counted together: one scan a level, in which rows
meet the surviving prefixes through a broadcast of at most K * beam rows.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from depviews.binning import Bins, attach, fit_bins
from depviews.contingency import View, target_distribution
from depviews.schema import ColumnRole, Problem
from depviews.sqlgen import region_sql

POI = "view_rank int, poi_rank int, region array<struct<dim:string,op:string,lo:double,hi:double,level:string>>, n bigint, share double, divergence double, weighted_divergence double, depth int, sql string"


@dataclass(frozen=True)
class Found:
    view: int
    cell: str
    level: int
    n: int
    divergence: float
    weighted: float


class Regions:
    """A table with fine codes, raw values for the bounds, and the target's code."""

    def __init__(self, p: Problem, views: list[View], b: int = 4, max_depth: int = 3):
        p = p.held()
        self.p, self.views, self.b, self.max_depth = p, views, b, max_depth
        roles = tuple(ColumnRole(r.name, r.kind, b, "width") for r in p.dims)
        self.fit = Problem(p.df, roles, p.target, p.name, p.max_levels)
        self.bins = fit_bins(self.fit)
        self.kind = {r.name: r.kind for r in roles}
        used = sorted({c for v in views for c in v})
        t = self.bins[p.target.name]
        target = Bins(ColumnRole("_t", t.role.kind, t.role.bins, t.role.method), t.edges, t.levels)
        df = p.df.where(F.col(p.target.name).isNotNull())
        df = df.select(*[F.col(c).cast("double" if self.kind[c] == "n" else "string").alias(c) for c in used], F.col(p.target.name).cast("string" if p.target.kind == "c" else "double").alias("_t"))
        df = attach(df, [*(self.bins[c] for c in used), target])
        codes = {f"code_{c}": self.bins[c].code(max_depth if self.kind[c] == "n" else 1) for c in used}
        self.rows = df.select(*used, *[v.alias(k) for k, v in codes.items()], target.code().alias("t")).persist()
        self.total = self.rows.count()
        self.q = target_distribution(self.rows).select("t", F.col("p").alias("q"))
        self.scans = 0

    def cell(self, view: View, level: int, kinds: str = "nc"):
        """Text of the prefix of a row's cell at a level, of dimensions of these kinds; nominal codes never split."""
        last, parts = self.b**self.max_depth, []
        for c in (c for c in view if self.kind[c] in kinds):
            code = F.col(f"code_{c}")
            if self.kind[c] == "n":
                width = self.b ** (self.max_depth - level)
                code = F.when(code == last, self.b**level).otherwise(F.floor(code / width))
            parts.append(code.cast("int").cast("string"))
        return F.concat_ws(",", *parts)

    def stem(self, view: int, cell: str) -> str:
        """The numeric dimensions' part of a cell's text."""
        return ",".join(x for c, x in zip(self.views[view], cell.split(",")) if self.kind[c] == "n")

    def with_complements(self, counts: DataFrame, drilled: bool) -> DataFrame:
        """counts (view, cell, parent, t, n) and those of `all but a level` for every nominal dimension and level that occur in a cell.

        drilled: also for levels that occur in other cells of the view, as a parent's complement goes on in cells without its level.
        """
        keys = ["view", "cell", "parent"]
        for j in range(max(map(len, self.views))):
            own = [i for i, v in enumerate(self.views) if j < len(v) and self.kind[v[j]] == "c"]
            if not own:
                continue
            put = lambda text, x, j=j: F.array_join(F.transform(F.split(text, ","), lambda y, i: F.when(i == j, x).otherwise(y)), ",")
            part = counts.where(F.col("view").isin(own)).withColumn("code", F.get(F.split("cell", ","), F.lit(j)))
            part = part.withColumns({"cell": put("cell", F.lit("*")), "parent": put("parent", F.lit("*"))})
            whole = part.groupBy(*keys, "t").agg(F.sum("n").alias("all"))
            codes = part.select("view", "code").distinct()
            grid = whole.join(codes, "view") if drilled else part.select(*keys, "code").distinct().join(whole, keys)
            rest = grid.join(part, [*keys, "code", "t"], "left").withColumn("n", F.col("all") - F.coalesce("n", F.lit(0))).where("n > 0")
            but = F.concat(F.lit("!"), "code")
            rest = rest.select("view", put("cell", but).alias("cell"), F.when(F.col("parent") == "", "").otherwise(put("parent", but)).alias("parent"), "t", "n")
            counts = counts.select("view", "cell", "parent", "t", "n").unionByName(rest)
        return counts

    def scored(self, level: int, among: DataFrame | None = None, min_count: int = 1, selectors: bool = False) -> DataFrame:
        """view, cell, n, divergence, weighted of the cells at a level; among: their parents (view, parent, stem). selectors: complements of levels as well."""
        self.scans += 1
        empty = F.lit("")
        cells = F.array(*[F.struct(F.lit(i).alias("view"), self.cell(v, level).alias("cell"), (self.cell(v, level - 1) if level > 1 else empty).alias("parent"), (self.cell(v, level - 1, "n") if level > 1 else empty).alias("stem")) for i, v in enumerate(self.views)])
        e = self.rows.select(F.explode(cells).alias("x"), "t").select("x.*", "t")
        if among is not None:
            e = e.join(F.broadcast(among.select("view", "stem" if selectors else "parent").distinct()), ["view", "stem" if selectors else "parent"], "left_semi")
        counts = e.groupBy("view", "cell", "parent", "t").agg(F.count(F.lit(1)).alias("n"))
        if selectors:
            counts = self.with_complements(counts, among is not None)
            if among is not None:
                counts = counts.join(F.broadcast(among.select("view", "parent")), ["view", "parent"], "left_semi")
        sums = counts.groupBy("view", "cell").agg(F.sum("n").alias("m"), F.collect_list(F.struct("t", "n")).alias("ts"))
        flat = sums.where(F.col("m") >= min_count).select("view", "cell", "m", F.explode("ts").alias("x")).select("view", "cell", "m", "x.t", "x.n")
        share = F.col("n") / F.col("m")
        out = flat.join(F.broadcast(self.q), "t").groupBy("view", "cell").agg(F.first("m").alias("n"), F.sum(share * F.log2(share / F.col("q"))).alias("divergence"))
        return out.withColumn("divergence", F.greatest(F.lit(0.0), "divergence")).withColumn("weighted", F.col("n") / F.lit(float(self.total)) * F.col("divergence"))

    def best(self, scored: DataFrame, beam: int, score: str, level: int) -> list[Found]:
        by = Window.partitionBy("view").orderBy(F.round(score, 9).desc(), "cell")
        top = scored.withColumn("r", F.row_number().over(by)).where(F.col("r") <= beam)
        return [Found(r.view, r.cell, level, r.n, r.divergence, r.weighted) for r in top.collect()]  # at most beam rows a view

    def search(self, P: int, beam: int, score: str = "divergence", min_count: int = 1) -> list[Found]:
        """Refines the best cells until no child enters a beam, or the finest grid is reached."""
        key = lambda f: (f.view, -round(getattr(f, score), 9), f.level, f.cell)
        keep = sorted(self.best(self.scored(1, None, min_count, True), beam, score, 1), key=key)
        for level in range(2, self.max_depth + 1):
            parents = [(f.view, f.cell, self.stem(f.view, f.cell)) for f in keep if f.level == level - 1 and any(self.kind[c] == "n" for c in self.views[f.view])]
            if not parents:
                break
            spark = self.rows.sparkSession
            children = self.best(self.scored(level, spark.createDataFrame(parents, "view int, parent string, stem string"), min_count, True), beam, score, level)
            merged = sorted([*keep, *children], key=key)
            seen: dict[int, int] = {}
            keep = [f for f in merged if (seen.__setitem__(f.view, seen.get(f.view, 0) + 1) or seen[f.view] <= beam)]
        seen = {}
        return [f for f in keep if (seen.__setitem__(f.view, seen.get(f.view, 0) + 1) or seen[f.view] <= P)]

    def bounded(self, found: list[Found]) -> dict[tuple[int, str, int], list[dict]]:
        """The regions' conditions with the bounds that their rows have: one aggregate for all."""
        spark, out = self.rows.sparkSession, {}
        if not found:
            return out
        nominal = lambda f: [x for c, x in zip(self.views[f.view], f.cell.split(",")) if self.kind[c] == "c"]
        wanted = spark.createDataFrame([(f.view, f.cell, f.level, self.stem(f.view, f.cell), nominal(f)) for f in found], "view int, cell string, level int, stem string, chosen array<string>")
        used = sorted({c for v in self.views for c in v if self.kind[c] == "n"})
        levels = lambda v: F.array(*[F.col(f"code_{c}").cast("string") for c in v if self.kind[c] == "c"]).cast("array<string>")
        cells = F.array(*[F.struct(F.lit(i).alias("view"), self.cell(v, level, "n").alias("stem"), levels(v).alias("levels"), F.lit(level).alias("level")) for i, v in enumerate(self.views) for level in sorted({f.level for f in found if f.view == i})])
        e = self.rows.select(F.explode(cells).alias("x"), *used).select("x.*", *used).join(F.broadcast(wanted), ["view", "stem", "level"])
        e = e.where(F.forall(F.arrays_zip("chosen", "levels"), lambda z: F.when(z["chosen"].startswith("!"), z["chosen"] != F.concat(F.lit("!"), z["levels"])).otherwise(z["chosen"] == z["levels"])))
        self.scans += 1
        clean = lambda c: F.when(~F.isnan(c), F.col(c))
        for r in e.groupBy("view", "cell", "level").agg(F.count(F.lit(1)).alias("n"), *[F.min(clean(c)).alias(f"lo_{c}") for c in used], *[F.max(clean(c)).alias(f"hi_{c}") for c in used]).collect():
            region = []
            for c, code in zip(self.views[r.view], r.cell.split(",")):
                if self.kind[c] == "n":
                    lo, hi = r[f"lo_{c}"], r[f"hi_{c}"]
                    region.append({"dim": c, "op": "missing" if lo is None else "between", "lo": lo, "hi": hi, "level": None})
                else:
                    levels, at = self.bins[c].levels, int(code.lstrip("!"))
                    op = ("<>" if at < len(levels) else "present") if code[0] == "!" else "=" if at < len(levels) else "missing"
                    region.append({"dim": c, "op": op, "lo": None, "hi": None, "level": levels[at] if at < len(levels) else None})
            out[r.view, r.cell, r.level] = region
        return out

    def close(self) -> None:
        self.rows.unpersist()
        self.p.df.unpersist()


def top_regions(p: Problem, views: list[View], P: int, b: int = 4, beam: int | None = None, score: str = "divergence", min_count: int = 1, max_depth: int = 3, disjoint: bool = False) -> DataFrame:
    """The P most divergent regions of each view, as rows with their SQL."""
    r = Regions(p, views, b, max_depth)
    beam = beam or 2 * max(P, len(views))
    found = r.search(P if not disjoint else beam, beam, score, min_count)
    while disjoint:  # an option: no two regions of a view share a row; the beam grows until there are P, or no more cells
        chosen = _disjoint(r, found, P)
        short = {i for i in range(len(views)) if sum(f.view == i for f in chosen) < P}
        beam *= 4
        wider = r.search(beam, beam, score, min_count) if short else found
        if len(wider) == len(found):
            found = chosen
            break
        found = wider
    regions = r.bounded(found)
    rows, rank = [], {}
    for f in found:
        rank[f.view] = rank.get(f.view, 0) + 1
        region = regions[f.view, f.cell, f.level]
        rows.append((f.view + 1, rank[f.view], [tuple(c[k] for k in ("dim", "op", "lo", "hi", "level")) for c in region], f.n, f.n / r.total, f.divergence, f.weighted, f.level, region_sql(views[f.view], region, p.target.name, p.name)))
    r.close()
    return p.df.sparkSession.createDataFrame(rows, POI)


def _disjoint(r: Regions, found: list[Found], P: int) -> list[Found]:
    out: list[Found] = []
    for f in found:
        def meets(g: Found) -> bool:
            for c, x, y in zip(r.views[f.view], f.cell.split(","), g.cell.split(",")):
                if r.kind[c] == "n":
                    small, large = (int(x), int(y)) if f.level >= g.level else (int(y), int(x))
                    last = r.b ** max(f.level, g.level)
                    if (small // r.b ** abs(f.level - g.level) if small < last else r.b ** min(f.level, g.level)) != large:
                        return False
                elif x != y and (x[0] != "!" and y[0] != "!" or x == f"!{y}" or y == f"!{x}"):
                    return False
            return True

        if sum(g.view == f.view for g in out) < P and not any(g.view == f.view and meets(g) for g in out):
            out.append(f)
    return out


def divergence(bt: DataFrame, predicate) -> DataFrame:
    """n, divergence of the rows of a coded table that a condition selects; 0 rows give null."""
    part = bt.where(predicate).groupBy("t").agg(F.count(F.lit(1)).alias("n"))
    part = part.join(F.broadcast(part.agg(F.sum("n").alias("m"))))
    q = target_distribution(bt).select("t", F.col("p").alias("q"))
    return part.join(F.broadcast(q), "t").agg(F.sum("n").alias("n"), F.sum(F.col("n") / F.col("m") * F.log2(F.col("n") / F.col("m") / F.col("q"))).alias("divergence"))


def nominal_selectors(bt: DataFrame, dims: list[str]) -> DataFrame:
    """dim, op, code, n, divergence of `= level` and `<> level` for every level; complements by subtraction."""
    cells = F.array(*[F.struct(F.lit(c).alias("dim"), F.col(c).alias("code")) for c in dims])
    counts = bt.select(F.explode(cells).alias("x"), "t").groupBy("x.dim", "x.code", "t").agg(F.count(F.lit(1)).alias("n"))
    whole = target_distribution(bt).select("t", F.col("n").alias("all_n"), F.col("p").alias("q"))
    keys = counts.select("dim", "code").distinct()
    grid = keys.join(F.broadcast(whole)).join(counts, ["dim", "code", "t"], "left").withColumn("n", F.coalesce("n", F.lit(0)))
    both = grid.select("dim", "code", "q", F.explode(F.array(F.struct(F.lit("=").alias("op"), F.col("n").alias("k")), F.struct(F.lit("<>").alias("op"), (F.col("all_n") - F.col("n")).alias("k")))).alias("x")).select("dim", "code", "q", "x.op", "x.k")
    m = F.sum("k").over(Window.partitionBy("dim", "code", "op"))
    share = F.col("k") / F.col("m")
    out = both.withColumn("m", m).where("m > 0").groupBy("dim", "op", "code").agg(F.first("m").alias("n"), F.sum(F.when(F.col("k") > 0, share * F.log2(share / F.col("q"))).otherwise(0.0)).alias("divergence"))
    return out


def full_space_regions(bt: DataFrame, dims: dict[str, str], count: int, depth: int, beam: int, score: str = "divergence", min_count: int = 1) -> list[dict]:
    """Subgroup search over all columns at once: conjunctions grown by one condition a level.

    Conditions are `= code` for every column and `<> code` for nominal ones. A level is one scan: rows are
    copied once for every beam conjunction that holds and every column.
    """
    names = list(dims)
    total = bt.count()
    whole = {r.t: r.p for r in target_distribution(bt).collect()}
    holds = lambda conj: reduce(lambda a, c: a & (F.col(c[0]) == c[2] if c[1] == "=" else F.col(c[0]) != c[2]), conj, F.lit(True))
    import math

    def figures(k: dict) -> dict:
        m = sum(k.values())
        d = max(0.0, sum(v / m * math.log2(v / m / whole[t]) for t, v in k.items() if v)) if m else 0.0
        return {"n": m, "divergence": d, "weighted": m / total * d}

    level_beam: list[tuple] = [()]
    best: dict[tuple, dict] = {}
    for _ in range(depth):
        match = F.array_compact(F.array(*[F.when(holds(conj), F.lit(i)) for i, conj in enumerate(level_beam)]))
        cells = F.array(*[F.struct(F.lit(i).alias("dim"), F.col(c).alias("code")) for i, c in enumerate(names)])
        rows = bt.select("t", F.explode(match).alias("g"), *names).select("t", "g", F.explode(cells).alias("x"))
        counts = rows.groupBy("g", "x.dim", "x.code", "t").agg(F.count(F.lit(1)).alias("n")).collect()  # beam * columns * codes * classes
        by: dict[tuple, dict] = {}
        parent: dict[int, dict] = {}
        for r in counts:
            by.setdefault((r.g, r.dim, r.code), {})[r.t] = r.n
            if r.dim == 0:
                parent.setdefault(r.g, {})
                parent[r.g][r.t] = parent[r.g].get(r.t, 0) + r.n
        new: dict[tuple, dict] = {}
        for (g, dim, code), k in by.items():
            name, conj = names[dim], level_beam[g]
            if any(c[0] == name and c[1] == "=" for c in conj):
                continue
            options = [("=", k)]
            if dims[name] == "c":
                options.append(("<>", {t: n - k.get(t, 0) for t, n in parent[g].items()}))
            for op, kk in options:
                key = tuple(sorted({*conj, (name, op, code)}))
                f = figures(kk)
                if len(key) == len(conj) + 1 and f["n"] >= min_count:
                    new[key] = f
        order = sorted(new.items(), key=lambda x: (-round(x[1][score], 9), x[0]))[:beam]
        if not order:
            break
        best |= dict(order)
        level_beam = [k for k, _ in order]
    return [{"region": k, **f} for k, f in sorted(best.items(), key=lambda x: (-round(x[1][score], 9), x[0]))[:count]]


def explore(p: Problem, K: int, D: int, P: int, B: int | None = None, b: int = 4, max_depth: int = 2, min_count: int = 10, score: str = "divergence", search=None) -> DataFrame:
    """The whole method: K views, then P regions in each, as SQL."""
    from depviews.beam import Search, search_views

    s = search or Search(p)
    views = [c.key for c, _ in search_views(s, K, D, B)]
    out = top_regions(s.problem, views, P, b, 2 * K, score, min_count, max_depth)
    if search is None:
        s.close()
    return out


def heatmap(p: Problem, x: str, y: str, mark: int = 3, b: int = 4) -> DataFrame:
    """Codes of two columns, rows and the mean of a numeric target in each cell, and whether the cell is one of the `mark` most divergent."""
    r = Regions(Problem(p.df, tuple(c for c in p.dims if c.name in (x, y)), p.target, p.name), [(x, y)], b, 1)
    best = r.best(r.scored(1), mark, "divergence", 1)
    means = p.df.where(F.col(p.target.name).isNotNull())
    means = attach(means, [r.bins[x], r.bins[y]]).select(r.bins[x].code().alias(x), r.bins[y].code().alias(y), F.col(p.target.name).cast("double").alias("v"))
    out = means.groupBy(x, y).agg(F.count(F.lit(1)).alias("n"), F.avg("v").alias("mean"))
    r.close()
    return out.withColumn("poi", F.concat_ws(",", x, y).isin([f.cell for f in best]))
