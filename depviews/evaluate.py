"""Measures over methods and parameters."""

from __future__ import annotations

import math
import threading
import time
import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from depviews import dedup
from depviews.baselines import random_views
from depviews.beam import Search, search_views
from depviews.binning import apply_bins, attach
from depviews.poi import Regions
from depviews.predictors import fold, knn_counts, naive_bayes_counts, scores


def _beta_fraction(a: float, b: float, x: float) -> float:
    """Continued fraction of the incomplete beta function (modified Lentz)."""
    tiny, c, d = 1e-300, 1.0, 1 - (a + b) * x / (a + 1)
    d = 1 / (d if abs(d) > tiny else tiny)
    h = d
    for m in range(1, 400):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + num * d
            d = 1 / (d if abs(d) > tiny else tiny)
            c = 1 + num / c
            c = c if abs(c) > tiny else tiny
            h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return h


def student_p(t: float, df: int) -> float:
    """Two-sided p-value of Student's t."""
    x = df / (df + t * t)
    a, b = df / 2, 0.5
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x)) if 0 < x < 1 else 0.0
    if x >= 1:
        return 1.0
    return front * _beta_fraction(a, b, x) / a if x < (a + 1) / (a + b + 2) else 1 - front * _beta_fraction(b, a, 1 - x) / b


def regression(points: DataFrame, y: str, x: str) -> DataFrame:
    """slope, intercept, r2, n of y on x."""
    c = lambda n: F.col(n).cast("double")
    return points.agg(F.regr_slope(c(y), c(x)).alias("slope"), F.regr_intercept(c(y), c(x)).alias("intercept"), F.regr_r2(c(y), c(x)).alias("r2"), F.regr_count(c(y), c(x)).alias("n"))


def _some(df: DataFrame, key: str, dims: list[str], sample_rows: int | None) -> DataFrame:
    """df with an id of its own for every row, equal rows told apart by number; with sample_rows, so many rows by the id's hash."""
    same = F.xxhash64(key, *dims, "t")
    df = df.withColumn("id", same).withColumn("id", F.xxhash64("id", F.row_number().over(Window.partitionBy("id").orderBy(key))))
    return df.orderBy(F.xxhash64("id", F.lit(2))).limit(sample_rows) if sample_rows else df


def with_folds(s: Search, sample_rows: int | None = None) -> DataFrame:
    """Codes of all rows with a row id and a fold from the table's key; sample_rows limits them (an option, off by default)."""
    key = s.problem.extra[0]
    return _some(apply_bins(s.problem, s.bins, keep=(key,)).withColumn("fold", fold(F.col(key))), key, s.dims, sample_rows)


def raw_with_folds(s: Search, sample_rows: int | None = None) -> DataFrame:
    """The same with raw columns."""
    key = s.problem.extra[0]
    df = s.problem.df.select(key, *s.dims, s.problem.target.name).where(F.col(s.problem.target.name).isNotNull())
    t = s.bins[s.problem.target.name]
    df = attach(df, [t])
    return _some(df.withColumn("t", t.code()).select(key, *s.dims, "t").withColumn("fold", fold(F.col(key))), key, s.dims, sample_rows).drop(key)


def strength_vs_accuracy(s: Search, count: int = 500, most: int = 3, rows: int | None = None, classifier: str = "nb", seed: int = 1) -> dict:
    """Random views: accuracy on strength, with slope, R2 and the slope's p-value."""
    views = random_views(s.dims, count, 1, most, seed)
    strength = s.exact(views)
    if classifier == "nb":
        got = scores(naive_bayes_counts(with_folds(s, rows).persist(), views, s.cards)).collect()
    else:
        got = scores(knn_counts(raw_with_folds(s, rows).persist(), views, {r.name: r.kind for r in s.problem.dims})).collect()
    spark = s.problem.df.sparkSession
    points = spark.createDataFrame([(",".join(views[r.view]), strength[views[r.view]]["strength"], r.accuracy) for r in got], "view string, strength double, accuracy double")
    f = regression(points, "accuracy", "strength").first()
    r2 = min(f.r2 if f.r2 is not None else 0.0, 1 - 1e-15)
    t = math.sqrt(r2 / (1 - r2) * (f.n - 2)) if f.n > 2 else 0.0
    return {"points": points, "slope": f.slope, "r2": r2, "p": student_p(t, f.n - 2) if f.n > 2 else 1.0, "n": f.n}


def selection_quality(s: Search, methods: dict[str, list], rows: int | None = None) -> DataFrame:
    """method, view, accuracy, f1: the better of Naive Bayes and 5-NN for every view of every method."""
    spark = s.problem.df.sparkSession
    views = sorted({v for vs in methods.values() for v in vs})
    nb = scores(naive_bayes_counts(with_folds(s, rows).persist(), views, s.cards))
    nn = scores(knn_counts(raw_with_folds(s, rows).persist(), views, {r.name: r.kind for r in s.problem.dims}))
    best = nb.union(nn).groupBy("view").agg(F.max("accuracy").alias("accuracy"), F.max("f1").alias("f1"))
    named = spark.createDataFrame([(m, i + 1, views.index(v), ",".join(v)) for m, vs in methods.items() for i, v in enumerate(vs)], "method string, view_rank int, view int, dims string")
    return named.join(best, "view").select("method", "view_rank", "dims", "accuracy", "f1")


def spread(df: DataFrame, by: list[str], value: str) -> DataFrame:
    """Median, least and greatest of a score by method."""
    return df.groupBy(*by).agg(F.percentile(value, F.lit(0.5)).alias("median"), F.min(value).alias("least"), F.max(value).alias("greatest"))


def timed(run, budget: float | None = None, spark=None) -> tuple[object, float, bool]:
    """Result, seconds, and whether the budget was kept. With a session, a run over budget is cut: its jobs are cancelled and the result is None."""
    t = time.perf_counter()
    if budget is None or spark is None:
        out = run()
        took = time.perf_counter() - t
        return out, took, budget is None or took <= budget
    over, context, tag = threading.Event(), spark.sparkContext, f"timed-{uuid.uuid4().hex}"

    def stop() -> None:
        while not over.wait(1):
            if time.perf_counter() - t > budget:
                context.cancelJobsWithTag(tag)  # again and again: the run may go on with another job

    watch = threading.Thread(target=stop, daemon=True)
    context.addJobTag(tag)
    watch.start()
    try:
        out = run()
    except Exception:
        if time.perf_counter() - t <= budget:
            raise
        out = None
    finally:
        over.set()
        watch.join()
        context.removeJobTag(tag)
    took = time.perf_counter() - t
    return (out, took, True) if took <= budget else (None, took, False)


def beam_sweep(p, K: int, D: int, widths: list[int]) -> list[dict]:
    """Strength and cost by beam width, on one binned table and graph."""
    s = Search(p)
    s.with_graph()
    out = []
    for b in widths:
        before = (s.trace.exact, s.trace.looked_up, s.trace.scans)
        got, took, _ = timed(lambda: search_views(s, K, D, b))
        figures = sorted(f["strength"] for _, f in got)
        out.append({"beam": b, "best": figures[-1], "median": figures[len(figures) // 2], "least": figures[0], "seconds": took, "exact": s.trace.exact - before[0], "looked_up": s.trace.looked_up - before[1], "scans": s.trace.scans - before[2]})
    s.close()
    return out


def dedup_sweep(p, K: int, D: int, B: int, levels: list[float]) -> list[dict]:
    """Diversity and strength by level of deduplication."""
    s = Search(p)
    out = []
    for level in levels:
        got = search_views(s, K, D, B, dedup_level=level)
        out.append({"level": level, "mean_distance": dedup.mean_distance([c.key for c, _ in got]), "mean_strength": sum(f["strength"] for _, f in got) / max(1, len(got))})
    s.close()
    return out


def poi_quality(p, K: int, D: int, P: int, b: int = 4, min_count: int = 10, max_depth: int = 2, score: str = "divergence") -> dict:
    """Divergences and seconds of the two-step search and of the whole-space search."""
    from depviews.poi import full_space_regions

    def two_step():
        s = Search(p)
        views = [c.key for c, _ in search_views(s, K, D)]
        s.close()
        r = Regions(p, views, b, max_depth)
        found = r.search(P, 2 * K, score, min_count)
        r.close()
        return found

    def whole():
        s = Search(p)
        out = full_space_regions(s.bt, {r.name: r.kind for r in p.dims}, K * P, D, 2 * K, score, min_count)
        s.close()
        return out

    (a, a_s, _), (w, w_s, _) = timed(two_step), timed(whole)
    return {"two_step": [getattr(f, score) for f in a], "full_space": [f[score] for f in w], "two_step_s": a_s, "full_space_s": w_s}
