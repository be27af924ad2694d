"""The experiments on the given tables: python -m depviews.experiments SF_DIR [SECONDS] prints a report.

Numbers of views, columns and beams are those of the experiments that are re-expressed (`PAPER`); SECONDS is the time
that a single run may take before its jobs are cancelled (by default 3,600 for selections and 7,200 for regions).
"""

from __future__ import annotations

import sys

from depviews import baselines, beam, dedup, evaluate, flatten

#: The experiments' parameters.
PAPER = {"showcase": {"K": 100, "D": 3}, "views": 500, "sweep": {"K": 25, "D": 5, "widths": [25, 50, 100, 250]}, "dedup": {"K": 25, "D": 5, "levels": [0, 25, 50, 75, 100]}, "poi": {"K": 25, "D": 5, "P": 10}, "limits": (3600, 7200)}


def stand_ins(spark, d):
    """Flat tables that take the place of the eight public data sets."""
    vec = [f"e{i:02d}" for i in range(64)]
    sixteen = ("quantity", "extendedprice", "discount", "tax", "linenumber", "totalprice", "lag_days", "size", "retailprice", "cust_acctbal", "supp_acctbal", "returnflag", "linestatus", "orderstatus", "segment", "brand")
    make = flatten.problem
    return {
        "vectors": make(spark, d, "vectors"),
        "sales": make(spark, d, "sales"),
        "docs": make(spark, d, "docs", bins=4),
        "vectors, 16": make(spark, d, "vectors", dims=tuple(vec[:16])),
        "orders": make(spark, d, "orders"),
        "sales, 16": make(spark, d, "sales", "unit_price", dims=sixteen, target_method="depth"),
        "events": make(spark, d, "events"),
        "pages": make(spark, d, "pages"),
        "turns": make(spark, d, "turns"),
    }


def middle(values):
    return sorted(values)[len(values) // 2] if values else 0.0


def showcase(spark, tables, names, limit):
    """The strongest views with and without deduplication."""
    yield "| table | views | deduplication | best | median | mean distance | seconds |"
    yield "|---|---|---|---|---|---|---|"
    for name in names:
        for level in (None, 50):
            s = beam.Search(tables[name])
            got, took, kept = evaluate.timed(lambda s=s, level=level: beam.search_views(s, PAPER["showcase"]["K"], PAPER["showcase"]["D"], dedup_level=level), limit, spark)
            if kept:
                x = sorted(f["norm"] for _, f in got)
                yield f"| {name} | {len(got)} | {'none' if level is None else f'{level} %'} | {x[-1]:.3f} | {middle(x):.3f} | {dedup.mean_distance([c.key for c, _ in got]):.3f} | {took:.1f} |"
            else:
                yield f"| {name} | - | {'none' if level is None else f'{level} %'} | cut | | | over {limit} |"
            s.close()


def accuracy(spark, tables, names, limit):
    """Accuracy of Naive Bayes and of nearest neighbours on strength over random views."""
    yield "| table | classifier | views | slope | R2 | p | seconds |"
    yield "|---|---|---|---|---|---|---|"
    for name in names:
        for kind in ("nb", "knn"):
            s = beam.Search(tables[name])
            f, took, kept = evaluate.timed(lambda s=s, kind=kind: evaluate.strength_vs_accuracy(s, PAPER["views"], classifier=kind), limit, spark)
            yield f"| {name} | {kind} | {f['n']} | {f['slope']:.3f} | {f['r2']:.2f} | {f['p']:.1e} | {took:.1f} |" if kept else f"| {name} | {kind} | | cut | | | over {limit} |"
            s.close()


def chosen(spark, p, method, K, D):
    """A method's views, and its search."""
    s = beam.Search(p)
    B = max(2 * K, 50)
    if method == "hybrid":
        got = [c.key for c, _ in beam.search_views(s, K, D, B)]
    elif method == "exact":
        got = [c.key for c, _ in baselines.exact_beam(s, K, D, B)]
    elif method == "clique":
        g = s.with_graph()
        pairs = spark.createDataFrame([(a, b, w) for (a, b), w in g.pairs.items()], "a string, b string, strength double")
        got = [tuple(r.dims) for r in baselines.clique_views(pairs, B, D, K).collect()]
    elif method == "unsupervised":
        got = list(baselines.correlated_groups(s.bt, s.dims, s.cards)["groups"])[:K]
    elif method == "random":
        got = baselines.random_views(s.dims, K, D, D)
    else:
        raw = evaluate.raw_with_folds(s).persist()
        got = [v for v, _ in baselines.wrapper_views(raw, {r.name: r.kind for r in p.dims}, K, D)]
        raw.unpersist()
    s.close()
    return [tuple(sorted(v)) for v in got] or [tuple(s.dims[:1])], s.trace


def selection(spark, tables, names, limit):
    """Quality and time of every method; numbers of views and columns come from the unsupervised groups."""
    yield "| table | K, D | method | scored exactly | by lookup | seconds | median strength | median F1 |"
    yield "|---|---|---|---|---|---|---|---|"
    for name in names:
        p = tables[name]
        s = beam.Search(p)
        found = baselines.correlated_groups(s.bt, s.dims, s.cards)
        s.close()
        K, D = found["K"], found["D"]
        methods, costs = {}, {}
        for method in ("hybrid", "exact", "clique", "unsupervised", "random", "wrapper"):
            out, took, kept = evaluate.timed(lambda method=method: chosen(spark, p, method, K, D), limit, spark)
            if kept:
                methods[method], costs[method] = out[0], (out[1].exact, out[1].looked_up, took)
            else:
                yield f"| {name} | {K}, {D} | {method} | | | cut, over {limit} | | |"
        s = beam.Search(p)
        strength = s.exact([v for vs in methods.values() for v in vs])
        rated, _, kept = evaluate.timed(lambda: {r.method: r.median for r in evaluate.spread(evaluate.selection_quality(s, methods), ["method"], "f1").collect()}, limit, spark)
        for m, vs in methods.items():
            yield f"| {name} | {K}, {D} | {m} | {costs[m][0]} | {costs[m][1]} | {costs[m][2]:.1f} | {middle([strength[v]['strength'] for v in vs]):.3f} | {f'{rated.get(m, 0):.3f}' if kept else 'cut'} |"
        s.close()


def beams(spark, tables, names, limit):
    yield "| table | beam | best | median | seconds | lookups |"
    yield "|---|---|---|---|---|---|"
    for name in names:
        rows, _, kept = evaluate.timed(lambda name=name: evaluate.beam_sweep(tables[name], PAPER["sweep"]["K"], PAPER["sweep"]["D"], PAPER["sweep"]["widths"]), limit, spark)
        for x in rows if kept else ():
            yield f"| {name} | {x['beam']} | {x['best']:.3f} | {x['median']:.3f} | {x['seconds']:.1f} | {x['looked_up']} |"
        if not kept:
            yield f"| {name} | | cut | | over {limit} | |"


def diversity(spark, tables, names, limit):
    yield "| table | deduplication | mean distance | mean strength |"
    yield "|---|---|---|---|"
    for name in names:
        rows, _, kept = evaluate.timed(lambda name=name: evaluate.dedup_sweep(tables[name], PAPER["dedup"]["K"], PAPER["dedup"]["D"], 50, PAPER["dedup"]["levels"]), limit, spark)
        for x in rows if kept else ():
            yield f"| {name} | {x['level']} % | {x['mean_distance']:.3f} | {x['mean_strength']:.3f} |"
        if not kept:
            yield f"| {name} | | cut, over {limit} | |"


def regions(spark, tables, names, limit):
    yield "| table | regions | two-step, median | whole space, median | two-step s | whole space s |"
    yield "|---|---|---|---|---|---|"
    for name in names:
        k = PAPER["poi"]
        q, _, kept = evaluate.timed(lambda name=name: evaluate.poi_quality(tables[name], k["K"], k["D"], k["P"]), limit, spark)
        if kept:
            yield f"| {name} | {len(q['two_step'])} | {middle(q['two_step']):.4f} | {middle(q['full_space']):.4f} | {q['two_step_s']:.1f} | {q['full_space_s']:.1f} |"
        else:
            yield f"| {name} | | cut | | over {limit} | |"


FOUR = ("docs", "orders", "sales, 16", "vectors, 16")
PARTS = {"showcase": (showcase, ("docs", "sales, 16", "vectors, 16")), "accuracy": (accuracy, ("docs", "turns", "sales, 16")), "beams": (beams, FOUR), "diversity": (diversity, FOUR), "selection": (selection, None), "regions": (regions, None)}


def run(spark, d, limit=None, parts=tuple(PARTS), names=None):
    """Lines of the report. limit: seconds of a run; names: tables instead of each part's own."""
    tables = stand_ins(spark, d)
    for part in parts:
        f, own = PARTS[part]
        yield from f(spark, tables, names or own or tuple(tables), limit or PAPER["limits"][part == "regions"])
        yield ""


def main() -> None:
    from pyspark.sql import SparkSession

    spark = SparkSession.builder.master("local[8]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    for line in run(spark, sys.argv[1], float(sys.argv[2]) if len(sys.argv) > 2 else None, sys.argv[3].split(",") if len(sys.argv) > 3 else tuple(PARTS)):
        print(line, flush=True)


if __name__ == "__main__":
    main()
