"""Identities, planted and determined targets, brute force, and odd inputs of the view search."""

import math
import random
from itertools import combinations, permutations

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from depviews import baselines, beam, dedup, evaluate, flatten, graph, info, poi, predictors, registry, strength, streaming, udx
from depviews.binning import apply_bins, catalog, fit_bins
from depviews.contingency import count_cells, count_cells_arrow, count_cells_by_sets, merge_counts
from depviews.schema import ColumnRole, Problem, infer_roles
from depviews.sqlgen import region_sql

SMALL, SF = "/root/testdata/sf0.001", "/root/testdata/sf0.01"


def literal(spark, rows, names, target="t", kind="c", bins=4, kinds=None):
    df = spark.createDataFrame(rows, [*names, target])
    return Problem(df, tuple(ColumnRole(c, (kinds or {}).get(c, "c"), bins) for c in names), ColumnRole(target, kind, bins))


def plug_in(rows, i):
    """I(columns i; last column) of tuples, in bits."""
    n, a, b, c = len(rows), {}, {}, {}
    for r in rows:
        x, t = tuple(r[k] for k in i), r[-1]
        a[x], b[t], c[x, t] = a.get(x, 0) + 1, b.get(t, 0) + 1, c.get((x, t), 0) + 1
    return sum(k / n * math.log2(k * n / (a[x] * b[t])) for (x, t), k in c.items())


def random_rows(n=300, seed=1):
    rng = random.Random(seed)
    out = []
    for _ in range(n):
        x = [rng.choice("abc"), rng.choice("uv"), rng.choice("pqrs"), rng.choice("xy")]
        t = "1" if (x[0] == "a") != (x[1] == "u") or rng.random() < 0.1 else "0"
        out.append((*x, t))
    return out


def test_exact_strength_and_lemmas(spark):
    rows = random_rows()
    s = beam.Search(literal(spark, rows, ["x1", "x2", "x3", "x4"]))
    views = [v for n in (1, 2, 3, 4) for v in combinations(sorted(s.dims), n)]
    got = s.exact(views)
    for v in views:
        assert got[v]["strength"] == pytest.approx(plug_in(rows, [int(c[1]) - 1 for c in v]), abs=1e-9)
    cells = {views[r.view]: r.strength for r in strength.strength_by_cells(s.bt, views, s.cards).collect()}
    assert cells == pytest.approx({v: got[v]["strength"] for v in views}, abs=1e-9)
    for v in (x for x in views if len(x) > 1):
        cmi = info.conditional_mi(s.bt, v[-1], "t", list(v[:-1])).first().cmi
        assert got[v]["strength"] == pytest.approx(got[v[:-1]]["strength"] + cmi, abs=1e-9)
        assert cmi > -1e-9 and got[v]["strength"] >= got[v[:-1]]["strength"] - 1e-9
    h = info.entropy(s.bt, ["t"]).first().h
    assert all(-1e-12 <= got[v]["strength"] <= h + 1e-9 for v in views)
    mi = info.mutual_information(s.bt, ["x1"], "t").first().mi
    back = info.mutual_information(s.bt.withColumnsRenamed({"x1": "y", "t": "x"}), ["x"], "y").first().mi
    assert mi == pytest.approx(back, abs=1e-9)


def test_three_ways_of_counting(spark):
    p = flatten.problem(spark, SMALL, "turns")
    bins = fit_bins(p)
    bt, cards = apply_bins(p, bins), {r.name: bins[r.name].card for r in p.dims}
    views = list(combinations(sorted(cards), 2))
    a = {tuple(r) for r in count_cells(bt, views, cards).collect()}
    assert a == {tuple(r) for r in count_cells_arrow(bt, views, cards).collect()}
    assert sum(r.n for r in count_cells_by_sets(bt, views).collect()) == sum(x[3] for x in a)
    twice = merge_counts(count_cells(bt, views, cards), count_cells(bt, views, cards))
    assert {(*k[:3], 2 * k[3]) for k in a} == {tuple(r) for r in twice.select("view", "cell", "t", "n").collect()}
    wide = {c: 1 << 40 for c in cards}
    assert sorted(x[3] for x in a) == sorted(r.n for r in count_cells(bt, views, wide).collect())


def test_divergence_of_distributions(spark):
    a = spark.createDataFrame([("x", 0.5), ("y", 0.5)], "t string, p double")
    b = spark.createDataFrame([("x", 0.25), ("y", 0.75)], "t string, p double")
    c = spark.createDataFrame([("x", 1.0)], "t string, p double")
    assert info.kl(a, a, "t").first().kl == 0
    assert info.kl(a, b, "t").first().kl == pytest.approx(0.5 * math.log2(2) + 0.5 * math.log2(0.5 / 0.75))
    assert info.kl(a, c, "t").first().kl == math.inf
    p = flatten.problem(spark, SMALL, "turns")
    bt = apply_bins(p, fit_bins(p))
    assert poi.divergence(bt, F.lit(True)).first().divergence == pytest.approx(0, abs=1e-12)


def test_bins_converge_for_gaussians(spark):
    rng = np.random.default_rng(1)
    rho = 0.8
    x = rng.normal(size=20000)
    y = rho * x + math.sqrt(1 - rho**2) * rng.normal(size=20000)
    df = spark.createDataFrame([(float(a), float(b)) for a, b in zip(x, y)], ["x", "t"])
    got = []
    for b in (4, 8, 16, 32):
        got.append(beam.Search(Problem(df, (ColumnRole("x", "n", b),), ColumnRole("t", "n", b))).exact([("x",)])[("x",)]["strength"])
    true = -0.5 * math.log2(1 - rho**2)
    assert got == sorted(got) and abs(got[-1] - true) < abs(got[0] - true) and abs(got[-1] - true) < 0.05
    assert info.differential_entropy_binned(df, "x", 64) == pytest.approx(0.5 * math.log2(2 * math.pi * math.e), abs=0.05)


def test_graph_edge_and_orders():
    singles = {f"x{i}": 0.1 * i for i in range(1, 6)}
    edges = {(a, b): 0.05 for a, b in permutations(singles, 2)} | {("x4", "x5"): 0.5}
    path = ("x1", "x2", "x3", "x4", "x5")
    assert strength.approx_increment(edges, path[:4], "x5", "last") == 0.5
    assert strength.approx_increment(edges, path[:4], "x5", "min") == 0.05
    low, high = strength.order_sensitivity(singles, edges, ("x3", "x4", "x5"))
    assert low < high


def test_graph_round_trip(spark, tmp_path):
    s = beam.Search(flatten.problem(spark, SMALL, "turns"))
    g = s.with_graph()
    built = graph.build_graph(s.bt, s.dims, s.cards)
    assert built.edges == pytest.approx(g.edges)
    assert all(w >= 0 for w in g.edges.values())
    graph.save_graph(spark, g, f"file://{tmp_path}/g", "mark")
    assert graph.load_graph(spark, f"file://{tmp_path}/g", "mark").edges == pytest.approx(g.edges)
    with pytest.raises(ValueError):
        graph.load_graph(spark, f"file://{tmp_path}/g", "other")


def by_hand(s, K, D, B, rule):
    """The hybrid rule in plain loops over known strengths."""
    g, level = s.with_graph(), {(c,): s.with_graph().singles[c] for c in s.dims}
    keep = sorted(level.items(), key=lambda x: (-round(x[1], 9), tuple(sorted(x[0]))))[:B]
    trace = [[tuple(sorted(p)) for p, _ in keep]]
    for d in range(2, D + 1):
        best = {}
        for p, v in keep:
            for c in s.dims:
                if c not in p:
                    key = tuple(sorted((*p, c)))
                    new = g.pairs[key] if d == 2 else v + (min(g.edges[x, c] for x in p) if rule == "min" else g.edges[p[-1], c])
                    if key not in best or new > best[key][1]:
                        best[key] = ((*p, c), new)
        keep = sorted(best.values(), key=lambda x: (-round(x[1], 9), tuple(sorted(x[0]))))[:B]
        trace.append([tuple(sorted(p)) for p, _ in keep])
    return trace


@pytest.mark.parametrize("rule", ["min", "last"])
def test_beam_levels_against_plain_loops(spark, rule):
    s = beam.Search(flatten.problem(spark, SF, "docs", bins=4))
    beam.search_views(s, 1, 3, 2, rule=rule)
    want = by_hand(s, 1, 3, 2, rule)
    assert s.trace.levels == want[: len(s.trace.levels)] and len(s.trace.levels) >= 2


def test_wide_beam_is_exhaustive(spark):
    s = beam.Search(flatten.problem(spark, SMALL, "turns"))
    every = [v for v, _ in beam.all_views(s, 3) if len(v) == 3]
    for how in ({"scoring": "exact"}, {}):
        assert [c.key for c, _ in beam.search_views(s, 4, 3, 50, **how)] == every[:4]
    pool = [c.key for c, _ in beam.search_views(s, 3, 2, 50, scoring="exact", pool="all")]
    assert pool == [v for v, _ in beam.all_views(s, 2)][:3]


def test_hybrid_costs_three_passes(spark):
    s = beam.Search(flatten.problem(spark, SMALL, "docs", bins=4))
    beam.search_views(s, 5, 4, 10)
    assert s.trace.scans <= 3
    exact = beam.Search(flatten.problem(spark, SMALL, "docs", bins=4))
    baselines.exact_beam(exact, 5, 4, 10)
    assert exact.trace.exact > s.trace.exact


def test_planted_views(spark):
    rng = random.Random(3)
    rows = []
    for _ in range(400):
        a, b, c = rng.choice("uv"), rng.choice("xy"), rng.choice("pq")
        t = "1" if (a == "u") != (b == "x") else "0"
        rows.append((a, b, t if rng.random() < 0.2 else c, t))
    xor = beam.Search(literal(spark, rows, ["x1", "x2", "decoy"]))
    found = {b: [c.key for c, _ in beam.search_views(xor, 1, 2, b)] for b in (1, 3)}
    assert found[3] == [("x1", "x2")] and "decoy" in found[1][0]
    assert beam.search_views(xor, 1, 2, 1, level2="all_pairs")[0][0].key == ("x1", "x2")
    s = beam.Search(registry.sales(spark, SF, "parity"))
    assert beam.search_views(s, 1, 2, 6)[0][0].key == ("linestatus", "quantity")
    assert s.exact([("linestatus", "quantity")])[("linestatus", "quantity")]["strength"] == pytest.approx(1, abs=0.01)
    r = beam.Search(registry.sales(spark, SF))
    assert beam.search_views(r, 1, 2, 6)[0][0].key == ("discount", "extendedprice")
    o = beam.Search(registry.orders(spark, SF))
    assert o.exact([("nation",)])[("nation",)]["share"] == pytest.approx(1)


def test_control_stays_within_the_null(spark):
    s = beam.Search(registry.docs(spark, SF, "toxic"))
    views = [(c,) for c in s.dims]
    real = max(x["strength"] for x in s.exact(views).values())
    nulls = [max(x["strength"] for x in strength.strength_null(s.bt, views, s.cards, seed).values()) for seed in range(12)]
    assert real <= 1.5 * max(nulls)
    assert info.bias_term(9, 2, 1000) == pytest.approx(8 / (2000 * math.log(2)))


def test_medoids(spark):
    rng = np.random.default_rng(5)
    points = rng.normal(size=(9, 2))
    dist = np.sqrt(((points[:, None] - points[None]) ** 2).sum(-1))
    best = min((dist[list(m)].min(axis=0).sum(), m) for m in combinations(range(9), 3))
    got = dedup.pam(dist, 3)
    assert dist[got].min(axis=0).sum() <= best[0] * 1.05
    assert dedup.pam(dist, 9) == list(range(9))
    assert dedup.jaccard_similarity("ab", "bc") == pytest.approx(1 / 3)
    assert (dedup.b_prime(0, 10, 5), dedup.b_prime(100, 10, 5)) == (5, 50)
    s = beam.Search(flatten.problem(spark, SF, "docs", bins=4))
    plain, same = (beam.search_views(s, 5, 3, 8, dedup_level=x) for x in (None, 0))
    assert [c.key for c, _ in plain] == [c.key for c, _ in same]
    diverse = beam.search_views(s, 5, 3, 8, dedup_level=100)
    assert dedup.mean_distance([c.key for c, _ in diverse]) >= dedup.mean_distance([c.key for c, _ in plain])


def test_region_grid_and_drill_against_brute_force(spark):
    p = flatten.problem(spark, SF, "docs", bins=4, dims=("symbol_share", "uppers"))
    rows = p.df.select("symbol_share", "uppers", "quality").collect()
    lo, hi = ([min(r[i] for r in rows) for i in (0, 1)], [max(r[i] for r in rows) for i in (0, 1)])
    n = len(rows)
    q = {t: sum(r[2] == t for r in rows) / n for t in (0, 1)}

    def cells(level):
        out = {}
        for r in rows:
            fine = tuple(min(15, int((r[i] - lo[i]) / (hi[i] - lo[i]) * 16)) // 4 ** (2 - level) for i in (0, 1))
            out.setdefault(fine, []).append(r[2])
        return {k: (len(v), sum(v.count(t) / len(v) * math.log2(v.count(t) / len(v) / q[t]) for t in (0, 1) if v.count(t))) for k, v in out.items()}

    reg = poi.Regions(p, [("symbol_share", "uppers")], 4, 2)
    for level in (1, 2):
        got = {tuple(map(int, r.cell.split(","))): (r.n, r.divergence) for r in reg.scored(level).collect()}
        want = cells(level)
        assert set(got) == set(want)
        assert all(got[k][0] == want[k][0] and got[k][1] == pytest.approx(want[k][1], abs=1e-9) for k in want)
    found = reg.search(10, 10**6, "weighted")
    both = sorted((c[0] / n * c[1] for level in (1, 2) for c in cells(level).values()), reverse=True)[:10]
    assert [f.weighted for f in found] == pytest.approx(both, abs=1e-9)


def test_region_sql_runs_in_two_engines(spark):
    p = flatten.problem(spark, SF, "docs", bins=4)
    got = poi.top_regions(p, [("lang", "symbol_share"), ("newlines", "uppers")], 6, min_count=5).collect()
    assert len(got) == 12
    flat_docs = p.df.toPandas()  # noqa: F841  DuckDB reads it by name
    for r in got:
        assert len(duckdb.sql(r.sql)) == r.n
    assert all(x.sql.startswith("select") for x in got)
    assert region_sql(["it's"], [{"dim": 'a"b', "op": "=", "level": "o'x"}], "t", "f") == "select \"it's\", \"t\" from \"f\" where \"a\"\"b\" = 'o''x'"


def test_full_space_finds_planted_region(spark):
    rows = [(a, b, c, "1" if a == "a" and b == "u" else "0") for a in "abcd" for b in "uvw" for c in "xy" for _ in range(5)]
    s = beam.Search(literal(spark, rows, ["x1", "x2", "x3"]))
    best = poi.full_space_regions(s.bt, dict.fromkeys(s.dims, "c"), 1, 2, 10, "divergence", 5)[0]
    assert {(c[0], c[1]) for c in best["region"]} == {("x1", "="), ("x2", "=")} and best["n"] == 10
    only = {(r.op, r.code): r.n for r in poi.nominal_selectors(s.bt, ["x1"]).collect()}
    assert only["=", 0] == 30 and only["<>", 0] == 90


def test_cliques(spark):
    pairs = [("a", "b", 0.9), ("a", "c", 0.8), ("b", "c", 0.7), ("c", "d", 0.6), ("b", "d", 0.5), ("a", "d", 0.1)]
    df = spark.createDataFrame(pairs, "a string, b string, strength double")
    got = [r.dims for r in baselines.clique_views(df, 5, 4, 3).collect()]
    assert got == [["a", "b", "c"], ["b", "c", "d"], ["a", "b"]]
    assert baselines.clique_views(df, 6, 4, 1).first().dims == ["a", "b", "c", "d"]


def test_predictors_and_wrapper(spark):
    s = beam.Search(flatten.problem(spark, SF, "turns"))
    kinds = {r.name: r.kind for r in s.problem.dims}
    raw = evaluate.raw_with_folds(s, 200).persist()
    got = baselines.wrapper_views(raw, kinds, 2, 2)
    single = {("turn",): 0, ("words",): 0, ("chars",): 0, ("conv_bucket",): 0}
    views = sorted(single)
    acc = {views[r.view]: r.accuracy for r in predictors.scores(predictors.knn_cv(raw, views, kinds)).collect()}
    assert got[0][1] >= max(acc.values())
    out = evaluate.strength_vs_accuracy(s, 14, rows=400)
    assert out["slope"] > 0 and 0 <= out["p"] <= 1
    nn = evaluate.strength_vs_accuracy(s, 6, rows=150, classifier="knn")
    assert nn["n"] == 6


def test_predictors_take_all_rows(spark):
    s = beam.Search(flatten.problem(spark, SF, "turns"))
    views, n = [("turn",), ("turn", "words"), ("chars", "conv_bucket")], s.bt.count()
    bt, raw = evaluate.with_folds(s).persist(), evaluate.raw_with_folds(s).persist()
    assert n == bt.count() == bt.select("id").distinct().count() == raw.count() == raw.select("id").distinct().count() > 400
    one = predictors.naive_bayes_cv(bt, views, s.cards).groupBy("view", "t", "predicted").count().collect()
    assert sorted(map(tuple, one)) == sorted(map(tuple, predictors.naive_bayes_counts(bt, views, s.cards).collect()))
    kinds = {r.name: r.kind for r in s.problem.dims}
    whole, blocks = ({(r.view, r.id): r.predicted for r in predictors.knn_cv(raw, views, kinds, block=b).collect()} for b in (4096, 50))
    assert whole == blocks and len(whole) == n * len(views)
    x = raw.toPandas().sort_values("id")
    v = x["words"].astype(float).to_numpy()
    v = (v - v.min()) / (v.max() - v.min())
    got = {r.id: r.predicted for r in predictors.knn_cv(raw, [("words",)], kinds).collect()}
    ids, folds, ts = x["id"].tolist(), x["fold"].tolist(), x["t"].tolist()
    for i in range(0, n, 7):
        near = sorted((round((v[i] - v[j]) ** 2, 9), ids[j], ts[j]) for j in range(n) if folds[j] != folds[i])[:5]
        votes = [t for _, _, t in near]
        assert got[ids[i]] == max(set(votes), key=lambda t: (votes.count(t), -t))


def test_student_p():
    assert evaluate.student_p(0.0, 10) == pytest.approx(1)
    assert evaluate.student_p(2.228, 10) == pytest.approx(0.05, abs=1e-3)
    assert evaluate.student_p(3.169, 10) == pytest.approx(0.01, abs=1e-3)


def test_macro_f1(spark):
    p = spark.createDataFrame([(0, 1, 1), (0, 1, 0), (0, 0, 0), (0, 0, 0)], "view int, t int, predicted int")
    r = predictors.scores(p).first()
    assert r.accuracy == 0.75 and r.f1 == pytest.approx((2 / 3 + 4 / 5) / 2)


def test_sweeps_and_quality(spark):
    p = flatten.problem(spark, SMALL, "docs", bins=4)
    rows = evaluate.beam_sweep(p, 4, 3, [5, 20])
    assert rows[0]["looked_up"] <= rows[1]["looked_up"]
    q = evaluate.poi_quality(flatten.problem(spark, SMALL, "docs", bins=4, dims=("symbol_share", "uppers", "lang")), 2, 2, 3)
    assert q["two_step"] and q["full_space"]
    e = beam.approx_error(beam.Search(p), list(combinations(["lang", "symbol_share", "uppers", "blanks"], 3)))
    assert -1 <= e["spearman"] <= 1


def test_odd_columns(spark):
    inf, nan = math.inf, math.nan
    rows = [(1.0, "a", 1.0, None, "x"), (nan, None, 1.0, None, "y"), (None, "b", 1.0, None, "x"), (inf, "b", 1.0, None, "y"), (-inf, "a", 1.0, None, None), (3.0, "a", 1.0, None, "x")]
    df = spark.createDataFrame(rows, "v double, c string, same double, none double, t string")
    p = Problem(df, tuple(ColumnRole(c, "c" if c == "c" else "n", 4) for c in ("v", "c", "same", "none")), ColumnRole("t", "c"))
    bins = fit_bins(p)
    got = [r.asDict() for r in apply_bins(p, bins).collect()]
    assert len(got) == 5 and sorted(r["v"] for r in got) == [0, 3, 3, 4, 4]
    assert {r["same"] for r in got} == {0} and {r["none"] for r in got} == {4}
    assert catalog(spark, bins).count() == 3 * 4 + 2 + 2
    s = beam.Search(p)
    assert beam.top_views(p, 10, 9, 12).count() >= 1
    assert s.exact([("same",)])[("same",)]["strength"] == 0
    empty = Problem(df.where("false"), p.dims, p.target)
    assert beam.top_views(empty, 3, 2, 6).count() == 0 or all(r.strength == 0 for r in beam.top_views(empty, 3, 2, 6).collect())
    assert {r.name: r.kind for r in infer_roles(df, skip=("t",))}["c"] == "c"


def test_results_do_not_depend_on_partitions(spark):
    p = flatten.problem(spark, SMALL, "docs", bins=4)
    other = Problem(p.df.repartition(7).orderBy("n_chars"), p.dims, p.target, p.name, extra=p.extra)
    a, b = ([(r.dims, round(r.strength, 9)) for r in beam.top_views(x, 5, 3).collect()] for x in (p, other))
    assert a == b


def test_hot_path_stays_in_the_engine(spark):
    p = flatten.problem(spark, SMALL, "sales", "parity", dims=("quantity", "linestatus", "tax"))
    bt = apply_bins(p, fit_bins(p))
    plan = count_cells(bt, [("quantity", "linestatus")], {"quantity": 9, "linestatus": 4})._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    scan = next(line for line in plan.split("\n") if "lineitem.parquet" in line)
    assert "l_shipdate" not in scan and "l_quantity" in scan


def test_functions_for_sql(spark):
    region = F.array(F.struct(F.lit("a").alias("dim"), F.lit("between").alias("op"), F.lit(1.0).alias("lo"), F.lit(2.0).alias("hi"), F.lit(None).cast("string").alias("level")))
    df = spark.createDataFrame([("1.5",), ("3",), (None,)], "a string").select(udx.region_contains(region, F.create_map(F.lit("a"), F.col("a"))).alias("x"))
    assert [r.x for r in df.collect()] == [True, False, False]
    s = beam.Search(flatten.problem(spark, SMALL, "turns"))
    udx.register(spark, s)
    got = [r.dims for r in spark.sql("select dims from top_views(2, 3, 20)").collect()]
    assert got == [",".join(c.key) for c, _ in beam.search_views(s, 2, 3, 20, scoring="approx")]


def test_stream_equals_batch(spark):
    from depviews.sources import table

    got = {tuple(r) for r in streaming.drained(streaming.contingency(streaming.events(spark, SMALL)), "complete").collect()}
    batch = table(spark, SMALL, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    assert got == {tuple(r) for r in streaming.contingency(batch).collect()}


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("set timezone = 'UTC'")
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    return con


def shown(v):
    return "-" if v is None or v != v else f"{v:.5f}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_against_sql(spark, duck, name):
    got = registry.queries()[name](spark, SMALL).toPandas()
    want = duck.execute(registry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns) and len(got) == len(want)
    for c in got.columns:
        if "f" in (got[c].dtype.kind, want[c].dtype.kind):
            got[c], want[c] = got[c].astype(float), want[c].astype(float)
    a, b = (sorted(tuple(shown(getattr(v, "item", lambda v=v: v)()) for v in row) for row in f[sorted(f.columns)].itertuples(index=False)) for f in (got, want))
    off = [(x, y) for x, y in zip(a, b) if x != y]
    assert not off, off[:3]


def test_registry_runs_without_the_training_operators():
    import subprocess
    import sys

    code = "import sys; sys.modules['depviews.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; assert e.queries() and not any(k.startswith('op1_') for k in e.queries()); from pyspark.sql import SparkSession; s = SparkSession.builder.master('local[2]').config('spark.ui.enabled', 'false').getOrCreate(); assert e.entry(s).count() and e.queries()['op_topk'](s, '/root/testdata/sf0.001').count()"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=str(__import__("pathlib").Path(__file__).resolve().parents[1]))


def test_many_levels_are_joined_and_none_is_lost(spark):
    from depviews.binning import apply_bins, fit_bins
    from depviews.schema import ColumnRole, Problem

    df = spark.createDataFrame([(f"l{i % 1500}", i % 1500 % 2, float(i)) for i in range(4500)] + [(None, 1, None)], "c string, t int, x double")
    p = Problem(df, (ColumnRole("c", "c"), ColumnRole("x")), ColumnRole("t", "c"))
    bins = fit_bins(p)
    assert bins["c"].joined and len(bins["c"].levels) == 1500
    rows = apply_bins(p, bins).groupBy("c").count().collect()
    assert len(rows) == 1501 and sorted(r["count"] for r in rows) == [1] + [3] * 1500
    few = fit_bins(Problem(df, p.dims, p.target, max_levels=10))
    assert len(few["c"].levels) == 10
    s = beam.Search(p)
    assert s.exact([("c",)])[("c",)]["strength"] == pytest.approx(1.0, abs=1e-3)
    s.close()
    assert s not in beam.OPEN


def test_every_candidate_counts_in_deduplication():
    from itertools import combinations

    from depviews import dedup

    views = [tuple(v) for v in combinations("abcdefgh", 3)]
    assert len(dedup.diverse(views, 5)) == 5
    some = dedup.diverse(views, 5, most=20)
    assert len(some) == 5 and any(v not in views[:20] for v in some)


def test_regions_of_all_but_a_level(spark):
    rows = [("a", 1), ("a", 1), ("b", 0), ("b", 0), ("c", 0), ("c", 0), (None, 0), ("a", 1)] * 5
    from depviews.schema import ColumnRole, Problem

    p = Problem(spark.createDataFrame(rows, "c string, t int"), (ColumnRole("c", "c"),), ColumnRole("t", "c"))
    got = poi.top_regions(p, [("c",)], 8, min_count=1, max_depth=1).collect()
    ops = {(r.region[0].op, r.region[0].level): r.n for r in got}
    assert ops[("<>", "a")] == 25 and ops[("=", "a")] == 15 and ops[("present", None)] == 35
    p.df.createOrReplaceTempView("flat")
    for r in got:
        assert spark.sql(r.sql.replace('"', "`")).count() == r.n
    apart = poi.top_regions(p, [("c",)], 4, min_count=1, max_depth=1, disjoint=True).collect()
    assert sum(r.n for r in apart) <= len(rows) and len(apart) >= 2


def test_a_run_over_its_limit_is_cut(spark):
    import time

    start = time.perf_counter()
    out, took, kept = evaluate.timed(lambda: spark.range(0, 10**13, 1, 4).selectExpr("sum(xxhash64(id) % 7)").collect(), 3, spark)
    assert out is None and not kept and time.perf_counter() - start < 60
    assert evaluate.timed(lambda: spark.range(5).count(), 60, spark)[0] == 5


def test_paced_stream(spark):
    assert streaming.paced(spark).isStreaming and streaming.paced(spark).columns == ["event_id", "ts", "event_type"]


def test_neighbours_of_near_blocks(spark):
    rng = random.Random(7)
    rows = [(i * 37 % 1009, rng.randrange(5), rng.choice([None, float("nan"), *map(float, range(40))]), rng.gauss(0, 1) if i % 3 else 0.5, rng.choice([None, "", "u", "v"]), rng.randrange(3)) for i in range(400)]
    df, kinds = spark.createDataFrame(rows, "id long, fold int, a double, b double, c string, t int"), {"a": "n", "b": "n", "c": "c"}
    views = [("a",), ("c",), ("a", "b"), ("b", "c"), ("a", "b", "c")]
    a = [r[2] for r in rows if r[2] is not None and r[2] == r[2]]
    rows = [(*r[:2], r[2] if r[2] is None or r[2] == r[2] else None, *r[3:]) for r in rows]
    df = df.withColumn("a", F.nanvl("a", F.lit(None)))
    lo, hi = {"a": min(a), "b": min(r[3] for r in rows)}, {"a": max(a), "b": max(r[3] for r in rows)}

    def gap(x, y, c):
        if c == "c":
            return float(x[4] != y[4])
        p, q = x["ab".index(c) + 2], y["ab".index(c) + 2]
        return 1.0 if p is None or q is None else ((p - lo[c]) / (hi[c] - lo[c]) - (q - lo[c]) / (hi[c] - lo[c])) ** 2

    expected = {}
    for j, v in enumerate(views):
        for x in rows:
            near = sorted((round(sum(gap(x, y, c) for c in v) * 1e9), y[0], y[5]) for y in rows if y[1] != x[1])[:5]
            votes = [t for _, _, t in near]
            expected[j, x[0]] = max(set(votes), key=lambda t: (votes.count(t), -t))
    for block in (7, 1024):
        assert {(r.view, r.id): r.predicted for r in predictors.knn_cv(df, views, kinds, block=block).collect()} == expected
    by_class = df.select("id", F.col("t").alias("real")).join(predictors.knn_cv(df, views, kinds), "id").groupBy("view", "t", "predicted").count()
    assert sorted(map(tuple, by_class.collect())) == sorted(map(tuple, predictors.knn_counts(df, views, kinds, block=16).collect()))
    assert predictors.knn_counts(df.where("fold = 1"), views, kinds).count() == 0


def test_far_blocks_do_not_meet():
    import pyarrow as pa

    n = 4000
    rows = {"view": np.zeros(n, np.int32), "fold": np.arange(n, dtype=np.int32) % 5, "c0": np.arange(n) / (n - 1), "id": np.arange(n), "t": np.zeros(n, np.int32), "asks": np.ones(n, bool), "z": np.zeros(n, np.int64)}
    blocks = list(predictors._blocks([[0]], [True], 50)([pa.RecordBatch.from_pydict(rows)]))
    boxes = {0: list(zip(blocks[0]["block"].to_pylist(), blocks[0]["box"].to_pylist()))}
    asked = sum(b.num_rows for b in predictors._questions([[0]], [True], 5, boxes)(blocks))
    assert len(boxes[0]) == 80 <= asked <= 3 * 80


def filled(spark, d):
    """The distinct sets of numeric columns over zero, taken row by row on the driver."""
    rows = flatten.flat_docs(spark, d).select(*registry.DOCS_N).collect()
    return sorted({tuple(c for c in registry.DOCS_N if r[c] is not None and r[c] > 0) for r in rows})


def plan_reads(df, name):
    return f"/{name}.parquet" in df._jdf.queryExecution().executedPlan().toString()


def test_diversity_mean_of_the_table(spark):
    views = filled(spark, SMALL)
    far = [1 - dedup.jaccard_similarity(a, b) for a, b in combinations(views, 2)]
    assert len(views) > 3 and plan_reads(registry.filled_views(spark, SMALL), "documents")
    assert sorted(tuple(r.dims) for r in registry.filled_views(spark, SMALL).collect()) == views
    assert registry.queries()["diversity_mean"](spark, SMALL).first().mean_distance == pytest.approx(sum(far) / len(far), abs=1e-6)


def test_graph_of_five_columns_of_the_table(spark):
    s = beam.Search(flatten.problem(spark, SMALL, "docs", "quality", 4, tuple(registry.FIVE)))
    last = registry.FIVE[-1]
    got = s.exact([(c,) for c in registry.FIVE] + [tuple(sorted((c, last))) for c in registry.FIVE[:-1]])
    edge = {c: max(0.0, got[tuple(sorted((c, last)))]["strength"] - got[c,]["strength"]) for c in registry.FIVE[:-1]}
    rows = {r.path: (r.last_added, r.pessimistic) for r in registry.queries()["graph_five_nodes"](spark, SMALL).collect()}
    assert set(rows) == {",".join(p) for p in registry.FIVE_PATHS}
    for p in registry.FIVE_PATHS:
        assert rows[",".join(p)] == pytest.approx((edge[p[-1]], min(edge[c] for c in p)), abs=1e-6)


def test_jaccard_views_of_the_table(spark):
    bit = {c: 1 << i for i, c in enumerate(registry.DOCS_N)}
    views = sorted((sum(bit[c] for c in v), v) for v in filled(spark, SMALL))
    expected = {(i, j): round(dedup.jaccard_similarity(a, b), 6) for (i, a), (j, b) in combinations(views, 2) if set(a) & set(b)}
    got = registry.queries()["jaccard_views"](spark, SMALL)
    assert {(r.i, r.j): r.similarity for r in got.collect()} == pytest.approx(expected) and expected
    assert plan_reads(got, "documents")


def test_recursion_over_the_table(spark):
    months = [r.m for r in spark.read.parquet(f"{SMALL}/orders.parquet").select(F.month("o_orderdate").alias("m")).collect()]
    got = registry.queries()["op_recursive"](spark, SMALL)
    assert sorted(map(tuple, got.collect())) == [(n, sum(m <= n for m in months)) for n in range(1, 13)]
    assert got.columns == ["n", "f"]


def test_random_views_with_their_strengths(spark):
    s = beam.Search(flatten.problem(spark, SMALL, "docs", "quality", 4, tuple(registry.DOCS)))
    views = baselines.random_views(registry.DOCS, 50)
    expected = {",".join(v): x["strength"] for v, x in s.exact(views).items()}
    rows = registry.queries()["random_views"](spark, SMALL).collect()
    assert len(rows) == 50 and {r.dims: r.strength for r in rows} == pytest.approx(expected, abs=1e-6)


def test_udx_jaccard_of_the_table(spark):
    bit = {c: 1 << i for i, c in enumerate(registry.DOCS_N)}
    views = sorted((sum(bit[c] for c in v), v) for v in filled(spark, SMALL))
    got = registry.queries()["udx_jaccard"](spark, SMALL)
    assert {(r.i, r.j): r.similarity for r in got.collect()} == pytest.approx({(i, j): round(dedup.jaccard_similarity(a, b), 6) for (i, a), (j, b) in combinations(views, 2)})
    assert plan_reads(got, "documents")
