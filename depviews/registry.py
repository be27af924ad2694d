"""The library's queries and their SQL. Doubles are rounded to six digits on both sides."""

from __future__ import annotations

import uuid
from itertools import combinations, permutations

from pyspark.sql import functions as F

from depviews import baselines, beam, dedup, evaluate, flatten, info, ops, poi, predictors, streaming, strength, udx
from depviews.binning import apply_bins, catalog, fit_bins
from depviews.contingency import count_cells, count_cells_arrow, merge_counts, target_distribution
from depviews.duck import FLAT, coded, h, mi, pairs, r6, strengths
from depviews.sources import shared_folder, table, write, write_bucketed
from depviews.sqlgen import region_sql

DOCS_N, DOCS_C = ["n_chars", "blanks", "newlines", "digits", "uppers", "symbol_share", "punct_share"], ["lang", "source"]
DOCS = [*DOCS_N, *DOCS_C]
TURNS_N, TURNS_C = ["turn", "chars", "words"], ["conv_bucket"]
TURNS = [*TURNS_N, *TURNS_C]
ORDERS = ["totalprice", "acctbal", "status", "priority", "month", "segment", "nation"]
SALES_N = ["quantity", "extendedprice", "discount", "tax"]
SALES = [*SALES_N, "returnflag", "linestatus"]
SQL_DOCS = coded("docs", DOCS_N, DOCS_C, "quality", 4)
SQL_TURNS = coded("turns", TURNS_N, TURNS_C, "role", 8)
SQL_ORDERS = coded("orders", ["totalprice", "acctbal"], ORDERS[2:], "region", 8)


def sql_sales(target: str, numeric: bool) -> str:
    return coded("sales", SALES_N, SALES[4:], target, 8, numeric)


Q: dict = {}
SQL: dict[str, str] = {}


def closing(f):
    """f, with the searches that it left open closed where its result no longer reads from them."""

    def run(s, d):
        before = len(beam.OPEN)
        out = f(s, d)
        if "LogicalRDD" in (plan := out._jdf.queryExecution().logical().toString()) or "LocalRelation" in plan:
            if not any(x in plan for x in ("Relation parquet", "UnresolvedRelation")):
                for search in beam.OPEN[before:]:
                    search.close()
        return out

    return run


def query(name: str, sql: str | None = None):
    def add(f):
        Q[name] = closing(f)
        if sql:
            SQL[name] = sql
        return f

    return add


def docs(s, d, target="quality", bins=4, dims=tuple(DOCS)):
    return flatten.problem(s, d, "docs", target, bins, dims)


def turns(s, d):
    return flatten.problem(s, d, "turns", bins=8)


def orders(s, d):
    return flatten.problem(s, d, "orders", bins=8, dims=tuple(ORDERS))


def sales(s, d, target="revenue", **k):
    return flatten.problem(s, d, "sales", target, 8, tuple(c for c in SALES if c != target), **k)


def r(x):
    return round(max(0.0, x), 6) + 0.0


def coded_table(p):
    bins = fit_bins(p)
    return apply_bins(p, bins, keep=p.extra), {c.name: bins[c.name].card for c in p.dims}


def exact_rows(s, problem, views, columns=("strength",)):
    search = beam.Search(problem)
    got = search.exact([tuple(v) for v in views])
    rows = [(",".join(v), *(r(got[tuple(v)][c]) for c in columns)) for v in views]
    search.close()
    return s.createDataFrame(rows, "dims string, " + ", ".join(f"{ {'norm': 'strength_norm', 'share': 'strength_share'}.get(c, c) } double" for c in columns))


def view_rows(s, got):
    return s.createDataFrame([(i, ",".join(c.key), r(f["strength"])) for i, (c, f) in enumerate(got, 1)], "rank long, dims string, strength double")


def flagship(spark, sf_dir):
    return beam.top_views(docs(spark, sf_dir), 10, 3)


# Binning -------------------------------------------------------------------------------------


@query("bins_equal_width", f"with {coded('docs', DOCS_N, [], 'quality', 8, key='doc_id')} select doc_id, {', '.join(DOCS_N)} from bt")
def _(s, d):
    p = docs(s, d, bins=8)
    return apply_bins(p, fit_bins(p), keep=("doc_id",)).select("doc_id", *DOCS_N)


@query("bins_equal_depth", f"with f as ({FLAT['docs']}), q as (select " + ", ".join(f"list_sort(list_distinct(quantile_cont({c}, [0.125, 0.25, 0.375, 0.5, 0.625, 0.75, 0.875]))) as q_{c}" for c in DOCS_N) + " from f) select doc_id, " + ", ".join(f"len(list_filter(q_{c}, lambda x: f.{c} >= x))::int as {c}" for c in DOCS_N) + " from f, q")
def _(s, d):
    p = flatten.problem(s, d, "docs", bins=8, dims=tuple(DOCS_N), method="depth")
    return apply_bins(p, fit_bins(p), keep=("doc_id",)).select("doc_id", *DOCS_N)


@query("bins_equal_depth_approx")
def _(s, d):
    p = flatten.problem(s, d, "docs", bins=8, dims=tuple(DOCS_N), method="depth_approx")
    return apply_bins(p, fit_bins(p), keep=("doc_id",)).select("doc_id", *DOCS_N)


@query("bin_edges", f"with {coded('docs', DOCS_N, [], 'quality', 4)} " + " union all ".join(f"select '{c}' as \"column\", i::int as code, round(lo_{c} + (hi_{c} - lo_{c}) / 4 * i, 6) as lo, round(lo_{c} + (hi_{c} - lo_{c}) / 4 * (i + 1), 6) as hi from e, range(4) t(i)" for c in DOCS_N))
def _(s, d):
    return catalog(s, fit_bins(docs(s, d, dims=tuple(DOCS_N)))).where("kind = 'n'").select("column", "code", F.round("lo", 6).alias("lo"), F.round("hi", 6).alias("hi"))


@query("bins_nominal", f"with {coded('docs', [], DOCS_C, 'quality', 4, key='doc_id')} select doc_id, (dense_rank() over (order by lang) - 1)::int as lang, (dense_rank() over (order by source) - 1)::int as source from bt")
def _(s, d):
    p = docs(s, d, dims=tuple(DOCS_C))
    return apply_bins(p, fit_bins(p), keep=("doc_id",)).select("doc_id", *DOCS_C)


@query("bin_convergence", " union all ".join(f"select * from (with {coded('turns', ['turn', 'words'], [], 'role', b)} select {b}::bigint as bins, {r6(mi(('turn', 'words')))} as strength)" for b in (2, 4, 8, 16, 32)))
def _(s, d):
    rows = []
    for b in (2, 4, 8, 16, 32):
        p = flatten.problem(s, d, "turns", bins=b, dims=("words", "turn"))
        got = beam.Search(p).exact([("turn", "words")])
        rows.append((b, r(got["turn", "words"]["strength"])))
    return s.createDataFrame(rows, "bins long, strength double")


# Information ---------------------------------------------------------------------------------


@query("kl_cells", f"with {SQL_DOCS}, q as (select t, count(*)::double / (select count(*) from bt) as q from bt group by t), p as (select lang, t, count(*)::double / sum(count(*)) over (partition by lang) as p from bt group by lang, t) select lang, {r6('sum(p * log2(p / q))')} as kl from p join q using (t) group by lang")
def _(s, d):
    p = docs(s, d, dims=("lang",))
    bins = fit_bins(p)
    bt = apply_bins(p, bins)
    c = bt.groupBy("lang", "t").agg(F.count(F.lit(1)).alias("n"))
    c = c.join(c.groupBy("lang").agg(F.sum("n").alias("m")), "lang").select("lang", "t", (F.col("n") / F.col("m")).alias("p"))
    levels = F.array(*[F.lit(x) for x in bins["lang"].levels])
    return info.kl(c, target_distribution(bt), "t", by=("lang",)).select(F.get(levels, F.col("lang")).alias("lang"), F.round(F.greatest(F.lit(0.0), "kl"), 6).alias("kl"))


@query("differential_entropy", " union all ".join(f"select {b}::bigint as bins, (with f as (select length(text)::double as x from conversations), e as (select min(x) as lo, (max(x) - min(x)) / {b} as w from f), c as (select count(*)::double as n from f, e group by least({b - 1}, floor((x - lo) / w))) select round(log2(sum(n)) - sum(n * log2(n)) / sum(n) + (select log2(w) from e), 6) from c) as h" for b in (4, 16, 64)))
def _(s, d):
    chars = table(s, d, "conversations").select(F.length("text").cast("double").alias("x"))
    return s.createDataFrame([(b, round(info.differential_entropy_binned(chars, "x", b), 6)) for b in (4, 16, 64)], "bins long, h double")


@query("entropy_single", f"with {SQL_DOCS} " + " union all ".join(f"select '{c}' as dim, {r6(h(c))} as h" for c in [*DOCS, "t"]))
def _(s, d):
    bt, _ = coded_table(docs(s, d))
    bt = bt.persist()
    out = None
    for c in [*DOCS, "t"]:
        one = info.entropy(bt, [c]).select(F.lit(c).alias("dim"), F.round("h", 6).alias("h"))
        out = one if out is None else out.union(one)
    return out


@query("entropy_joint", f"with {SQL_TURNS} select {r6(h(', '.join(TURNS)))} as h")
def _(s, d):
    return info.entropy(coded_table(turns(s, d))[0], TURNS).select(F.round("h", 6).alias("h"))


@query("entropy_conditional", f"with {SQL_TURNS} select {r6(h('words, turn, t') + ' - ' + h('words, turn'))} as h")
def _(s, d):
    return info.conditional_entropy(coded_table(turns(s, d))[0], "t", ["words", "turn"]).select(F.round("h", 6).alias("h"))


@query("mutual_information_all", f"with {SQL_TURNS} " + strengths([[c] for c in TURNS]))
def _(s, d):
    bt, _ = coded_table(turns(s, d))
    out = None
    for c in TURNS:
        one = info.mutual_information(bt, [c], "t").select(F.lit(c).alias("dims"), F.round(F.greatest(F.lit(0.0), "mi"), 6).alias("strength"))
        out = one if out is None else out.union(one)
    return out


@query("conditional_mi_pairs", f"with {SQL_TURNS} " + " union all ".join(f"select '{a}' as given, '{b}' as dim, {r6(mi([a, b]) + ' - ' + mi([a]))} as cmi" for a, b in permutations(TURNS, 2)))
def _(s, d):
    bt, _ = coded_table(turns(s, d))
    bt = bt.persist()
    out = None
    for a, b in permutations(TURNS, 2):
        one = info.conditional_mi_by_expectation(bt, b, "t", a).select(F.lit(a).alias("given"), F.lit(b).alias("dim"), F.round(F.greatest(F.lit(0.0), "cmi"), 6).alias("cmi"))
        out = one if out is None else out.union(one)
    return out


# Strength ------------------------------------------------------------------------------------


@query("strength_views", f"with {SQL_DOCS} " + strengths(pairs(DOCS)))
def _(s, d):
    return exact_rows(s, docs(s, d), pairs(DOCS))


@query("strength_views_arrow", f"with {SQL_DOCS} " + strengths(pairs(DOCS)))
def _(s, d):
    bt, cards = coded_table(docs(s, d))
    views = pairs(DOCS)
    names = F.array(*[F.lit(",".join(v)) for v in views])
    return strength.strengths_of(count_cells_arrow(bt, views, cards)).select(F.get(names, F.col("view")).alias("dims"), F.round("strength", 6).alias("strength"))


@query("strength_by_cells", f"with {SQL_DOCS} " + strengths(pairs(DOCS)))
def _(s, d):
    bt, cards = coded_table(docs(s, d))
    views = pairs(DOCS)
    names = F.array(*[F.lit(",".join(v)) for v in views])
    return strength.strength_by_cells(bt, views, cards).select(F.get(names, F.col("view")).alias("dims"), (F.round(F.greatest(F.lit(0.0), "strength"), 6) + 0.0).alias("strength"))


TRIPLES = list(combinations(sorted(TURNS), 3))


@query("chain_rule_check", f"with {SQL_TURNS} " + " union all ".join(f"select '{','.join(v)}' as dims, {r6(mi(v))} as strength, {r6(mi(v[:2]))} as base, {r6(mi(v) + ' - ' + mi(v[:2]))} as increment" for v in TRIPLES))
def _(s, d):
    bt, cards = coded_table(turns(s, d))
    bt = bt.persist()
    search = beam.Search(turns(s, d))
    got = search.exact(TRIPLES + [v[:2] for v in TRIPLES])
    rows = [(",".join(v), r(got[v]["strength"]), r(got[v[:2]]["strength"]), r(info.conditional_mi(bt, v[2], "t", list(v[:2])).first().cmi)) for v in TRIPLES]
    return s.createDataFrame(rows, "dims string, strength double, base double, increment double")


@query("strength_normalised", f"with {SQL_DOCS} " + strengths(pairs(DOCS), lambda v: f", round(greatest(0.0, {mi(v)}) / {h(', '.join(v))}, 6) as strength_norm"))
def _(s, d):
    return exact_rows(s, docs(s, d), pairs(DOCS), ("strength", "norm"))


@query("strength_share", f"with {SQL_DOCS} " + strengths(pairs(DOCS), lambda v: f", round(greatest(0.0, {mi(v)}) / {h('t')}, 6) as strength_share"))
def _(s, d):
    return exact_rows(s, docs(s, d), pairs(DOCS), ("strength", "share"))


@query("strength_null")
def _(s, d):
    bt, cards = coded_table(docs(s, d))
    views = [(c,) for c in DOCS]
    got = strength.strength_null(bt, views, cards)
    return s.createDataFrame([(v[0], r(x["strength"]), info.bias_term(x["cells"], 2, x["n"])) for v, x in got.items()], "dim string, strength double, bias double")


def _graph_query(name, problem, dims, sql):
    @query(f"graph_edges_{name}", f"with {sql} " + " union all ".join(f"select '{a}' as src, '{b}' as dst, {r6(mi(sorted([a, b])) + ' - ' + mi([a]))} as w" for a, b in permutations(dims, 2)))
    def _(s, d):
        search = beam.Search(problem(s, d))
        return search.with_graph().edge_rows(s).select("src", "dst", F.round("w", 6).alias("w"))


_graph_query("docs", docs, DOCS, SQL_DOCS)
_graph_query("turns", turns, TURNS, SQL_TURNS)
_graph_query("orders", orders, ORDERS, SQL_ORDERS)


@query("graph_pairs", f"with {SQL_ORDERS} " + strengths(pairs(ORDERS)))
def _(s, d):
    search = beam.Search(orders(s, d))
    return s.createDataFrame([(",".join(v), r(x)) for v, x in search.with_graph().pairs.items()], "dims string, strength double")


PATHS = [("symbol_share", "lang", "n_chars"), ("lang", "symbol_share", "uppers", "punct_share"), ("uppers", "blanks", "source")]


def _approx_sql(rule):
    def one(path):
        terms = [mi([path[0]])]
        for i in range(1, len(path)):
            given = [path[i - 1]] if rule == "last" else path[:i]
            edge = [f"greatest(0.0, {mi(sorted([g, path[i]]))} - {mi([g])})" for g in given]
            terms.append(edge[0] if len(edge) == 1 else f"least({', '.join(edge)})")
        return f"select '{','.join(path)}' as path, {r6(' + '.join(terms))} as strength"

    return f"with {SQL_DOCS} " + " union all ".join(map(one, PATHS))


for _rule, _name in (("last", "approx_strength_last"), ("min", "approx_strength_pessimistic")):

    @query(_name, _approx_sql(_rule))
    def _(s, d, rule=_rule):
        g = beam.Search(docs(s, d)).with_graph()
        return s.createDataFrame([(",".join(p), r(strength.approx_strength(g.singles, g.edges, p, rule))) for p in PATHS], "path string, strength double")


@query("counts_merged", f"with {SQL_TURNS} " + strengths(pairs(TURNS)))
def _(s, d):
    bt, cards = coded_table(turns(s, d))
    views = pairs(TURNS)
    half = lambda k: count_cells(bt.where(F.col("conv_bucket") % 2 == k), views, cards)
    got = strength.strengths_of(merge_counts(half(0), half(1)))
    names = F.array(*[F.lit(",".join(v)) for v in views])
    return got.select(F.get(names, F.col("view")).alias("dims"), F.round(F.greatest(F.lit(0.0), "strength"), 6).alias("strength"))


ORDERED = [("lang", "symbol_share", "uppers"), ("blanks", "source", "uppers")]


def _orders_sql(view):
    sums = [" + ".join([mi([p[0]]), *(f"greatest(0.0, {mi(sorted(e))} - {mi([e[0]])})" for e in zip(p, p[1:]))]) for p in permutations(view)]
    return f"select '{','.join(view)}' as dims, round(least({', '.join(sums)}), 6) as least_order, round(greatest({', '.join(sums)}), 6) as greatest_order"


@query("order_sensitivity", f"with {SQL_DOCS} " + " union all ".join(map(_orders_sql, ORDERED)))
def _(s, d):
    g = beam.Search(docs(s, d)).with_graph()
    return s.createDataFrame([(",".join(v), *map(r, strength.order_sensitivity(g.singles, g.edges, v))) for v in ORDERED], "dims string, least_order double, greatest_order double")


#: Five columns, and paths to which the fifth is added.
FIVE = ["n_chars", "blanks", "lang", "symbol_share", "uppers"]
FIVE_PATHS = [("lang", "symbol_share"), ("blanks", "symbol_share"), ("n_chars", "blanks", "symbol_share")]


def _increments_sql(path):
    edge = [f"greatest(0.0, {mi(sorted([c, FIVE[-1]]))} - {mi([c])})" for c in path]
    return f"select '{','.join(path)}' as path, {r6(edge[-1])} as last_added, {r6(f'least({', '.join(edge)})')} as pessimistic"


@query("graph_five_nodes", f"with {SQL_DOCS} " + " union all ".join(map(_increments_sql, FIVE_PATHS)))
def _(s, d):
    edges = beam.Search(docs(s, d, dims=tuple(FIVE))).with_graph().edges
    rows = [(",".join(p), *(r(strength.approx_increment(edges, p, FIVE[-1], rule)) for rule in ("last", "min"))) for p in FIVE_PATHS]
    return s.createDataFrame(rows, "path string, last_added double, pessimistic double")


@query("approx_error")
def _(s, d):
    search = beam.Search(docs(s, d))
    e = beam.approx_error(search, list(combinations(sorted(DOCS), 3)))
    low, high = strength.order_sensitivity(search.graph.singles, search.graph.edges, ("lang", "symbol_share", "uppers"))
    return s.createDataFrame([(e["mean_error"], e["spearman"], e["top5"], low, high)], "mean_error double, spearman double, top5 int, least_order double, greatest_order double")


# Search --------------------------------------------------------------------------------------


def _top_sql(ctes, views, k):
    return f"with {ctes}, s as ({strengths(views)}) select row_number() over (order by strength desc, dims) as rank, dims, strength from s order by strength desc, dims limit {k}"


TURN_TRIPLES = _top_sql(SQL_TURNS, TRIPLES, 3)


@query("top_pairs", _top_sql(SQL_TURNS, pairs(TURNS), 4))
def _(s, d):
    return view_rows(s, beam.search_views(beam.Search(turns(s, d)), 4, 2, 100, scoring="exact"))


@query("beam_exact", TURN_TRIPLES)
def _(s, d):
    return view_rows(s, baselines.exact_beam(beam.Search(turns(s, d)), 3, 3, 100))


@query("beam_hybrid", TURN_TRIPLES)
def _(s, d):
    return view_rows(s, beam.search_views(beam.Search(turns(s, d)), 3, 3, 100))


@query("beam_hybrid_docs", _top_sql(SQL_DOCS, list(combinations(sorted(DOCS), 4)), 10))
def _(s, d):
    return view_rows(s, beam.search_views(beam.Search(docs(s, d)), 10, 4, 20))


@query("beam_approx")
def _(s, d):
    return view_rows(s, beam.search_views(beam.Search(docs(s, d)), 10, 4, 20, scoring="approx"))


@query("beam_approx_last")
def _(s, d):
    return view_rows(s, beam.search_views(beam.Search(docs(s, d)), 10, 4, 20, scoring="approx", rule="last"))


@query("all_views_exhaustive", _top_sql(SQL_TURNS, [v for n in (1, 2, 3) for v in combinations(sorted(TURNS), n)], 100))
def _(s, d):
    got = beam.all_views(beam.Search(turns(s, d)), 3)
    rows = sorted(((",".join(v), r(x["strength"])) for v, x in got), key=lambda x: (-x[1], x[0]))
    return s.createDataFrame([(i, *x) for i, x in enumerate(rows, 1)], "rank long, dims string, strength double")


PARITY = [["linestatus"], ["quantity"], ["linestatus", "quantity"]]


@query("limit_case_parity", f"with {sql_sales('parity', False)} " + strengths(PARITY))
def _(s, d):
    return exact_rows(s, sales(s, d, "parity"), PARITY)


UNIT = [["quantity"], ["extendedprice"], ["extendedprice", "quantity"]]


@query("limit_case_unit_price", f"with {sql_sales('unit_price', True)} " + strengths(UNIT))
def _(s, d):
    return exact_rows(s, sales(s, d, "unit_price"), UNIT)


REVENUE = [["extendedprice"], ["discount", "extendedprice"], ["extendedprice", "tax"]]


@query("planted_revenue", f"with {sql_sales('revenue', True)} " + strengths(REVENUE))
def _(s, d):
    return exact_rows(s, sales(s, d), REVENUE)


@query("limit_case_search")
def _(s, d):
    wide = (*SALES, "totalprice", "lag_days", "size", "retailprice", "cust_acctbal", "supp_acctbal", "orderstatus", "orderpriority", "segment", "brand", "cust_nation")
    search = beam.Search(flatten.problem(s, d, "sales", "parity", 8, wide))
    out = [(b, ",".join(c.key), r(f["strength"])) for b in (1, 4, 17) for c, f in beam.search_views(search, 1, 2, b)]
    return s.createDataFrame(out, "beam long, dims string, strength double")


@query("determined_region", f"with {SQL_ORDERS} select {r6(mi(['nation']))} as strength, {r6(h('t'))} as h")
def _(s, d):
    bt, _ = coded_table(orders(s, d))
    return info.mutual_information(bt, ["nation"], "t").join(info.entropy(bt, ["t"])).select(F.round("mi", 6).alias("strength"), F.round("h", 6).alias("h"))


@query("determined_page_language", f"with {coded('pages', [], ['path_lang', 'scheme', 'tld', 'has_query'], 'html_lang', 8)} " + strengths([["path_lang"], ["scheme"], ["tld"], ["has_query"]]))
def _(s, d):
    return exact_rows(s, flatten.problem(s, d, "pages", dims=("path_lang", "scheme", "tld", "has_query")), [["path_lang"], ["scheme"], ["tld"], ["has_query"]])


@query("control_events", f"with {coded('events', ['k'], ['event_type', 'hour', 'weekday', 'user_bucket'], 'value', 8, True)} " + strengths([["k"], ["event_type"], ["hour"], ["weekday"], ["user_bucket"]]))
def _(s, d):
    return exact_rows(s, flatten.problem(s, d, "events", bins=8, dims=("k", "event_type", "hour", "weekday", "user_bucket")), [["k"], ["event_type"], ["hour"], ["weekday"], ["user_bucket"]])


@query("vectors_strength", f"with {coded('vectors', [f'e{i:02d}' for i in range(8)], [], 'label', 8)} " + strengths([[f"e{i:02d}"] for i in range(8)]))
def _(s, d):
    return exact_rows(s, flatten.problem(s, d, "vectors", dims=tuple(f"e{i:02d}" for i in range(8))), [[f"e{i:02d}"] for i in range(8)])


# Diversity -----------------------------------------------------------------------------------

FILLED_SQL = (
    f"f as ({FLAT['docs']}), v as (select distinct "
    + " + ".join(f"case when {c} > 0 then {1 << i} else 0 end" for i, c in enumerate(DOCS_N))
    + " as id, list_filter(["
    + ", ".join(f"case when {c} > 0 then '{c}' end" for c in DOCS_N)
    + "], lambda x: x is not null) as dims from f), p as (select a.id as i, b.id as j, len(list_intersect(a.dims, b.dims))::double / len(list_distinct(list_concat(a.dims, b.dims))) as similarity from v a join v b on a.id < b.id)"
)


def filled_views(s, d):
    """id, dims: the sets of numeric columns that are over zero in one and the same labelled document. At most one a subset of the seven columns; id has a bit a column."""
    bits = [F.when(F.col(c) > 0, F.lit(1 << i)).otherwise(F.lit(0)) for i, c in enumerate(DOCS_N)]
    ids = flatten.flat_docs(s, d).select(sum(bits[1:], bits[0]).cast("long").alias("id")).distinct()
    return ids.select("id", F.array_compact(F.array(*[F.when(F.col("id").bitwiseAND(1 << i) > 0, F.lit(c)) for i, c in enumerate(DOCS_N)])).alias("dims"))


@query("jaccard_views", f"with {FILLED_SQL} select i::bigint as i, j::bigint as j, round(similarity, 6) as similarity from p where similarity > 0")
def _(s, d):
    return dedup.jaccard_pairs(filled_views(s, d).persist()).select("i", "j", F.round("similarity", 6).alias("similarity"))


@query("diversity_mean", f"with {FILLED_SQL} select round(avg(1 - similarity), 6) as mean_distance from p")
def _(s, d):
    return s.createDataFrame([(round(dedup.mean_distance([v.dims for v in filled_views(s, d).collect()]), 6),)], "mean_distance double")


@query("dedup_views")
def _(s, d):
    return view_rows(s, beam.search_views(beam.Search(docs(s, d)), 5, 3, 10, dedup_level=50))


# Regions -------------------------------------------------------------------------------------


def _cells_sql(ctes, view, having="n >= 1", extra=""):
    v = ", ".join(view)
    return f"with {ctes}, q as (select t, count(*)::double / (select count(*) from bt) as q from bt group by t), c as (select {v}, t, count(*)::double as n from bt group by {v}, t), m as (select {v}, sum(n) as m from c group by {v}), g as (select {v}, max(m) as n, sum(n / m * log2(n / m / q)) as divergence from c join m using ({v}) join q using (t) group by {v}) select {v}, n::bigint as n, {r6('divergence')} as divergence{extra} from g where {having}"


def _cells(s, p, view):
    """Cells of one view with their nominal values restored."""
    reg = poi.Regions(p, [tuple(view)], 4, 1)
    cells = reg.scored(1)
    parts = F.split("cell", ",")
    out = []
    for i, c in enumerate(view):
        code = F.get(parts, F.lit(i)).cast("int")
        out.append((code if reg.kind[c] == "n" else F.get(F.array(*[F.lit(x) for x in reg.bins[c].levels]), code)).alias(c))
    return cells.select(*out, "n", F.round("divergence", 6).alias("divergence"), F.round("weighted", 6).alias("weighted"))


@query("cell_divergence", _cells_sql(SQL_DOCS, ["symbol_share", "lang"]))
def _(s, d):
    return _cells(s, docs(s, d), ["symbol_share", "lang"]).drop("weighted")


@query("region_weighted", _cells_sql(SQL_DOCS, ["symbol_share", "lang"], extra=", round(n / (select count(*) from bt) * greatest(0.0, divergence), 6) as weighted"))
def _(s, d):
    return _cells(s, docs(s, d), ["symbol_share", "lang"])


@query("region_min_count", _cells_sql(SQL_DOCS, ["symbol_share", "lang"], having="n >= 20"))
def _(s, d):
    return _cells(s, docs(s, d), ["symbol_share", "lang"]).where("n >= 20").drop("weighted")


@query("regions_level0", f"with x as ({_cells_sql(SQL_DOCS, ['symbol_share', 'uppers'])}) select symbol_share, uppers, n, divergence from x order by divergence desc, cast(symbol_share as varchar) || ',' || cast(uppers as varchar) limit 5")
def _(s, d):
    reg = poi.Regions(docs(s, d), [("symbol_share", "uppers")], 4, 1)
    rows = [(*map(int, f.cell.split(",")), f.n, r(f.divergence)) for f in reg.best(reg.scored(1), 5, "divergence", 1)]
    return s.createDataFrame(rows, "symbol_share int, uppers int, n long, divergence double")


_FINE = coded("docs", ["symbol_share", "uppers"], [], "quality", 4, depth=2)


@query("regions_drill", f"with {_FINE}, q as (select t, count(*)::double / (select count(*) from bt) as q from bt group by t), c as (select symbol_share, uppers, t, count(*)::double as n from bt where symbol_share // 4 = 0 and uppers // 4 = 0 group by all), m as (select symbol_share, uppers, sum(n) as m from c group by all) select symbol_share, uppers, max(m)::bigint as n, {r6('sum(n / m * log2(n / m / q))')} as divergence from c join m using (symbol_share, uppers) join q using (t) group by all")
def _(s, d):
    reg = poi.Regions(docs(s, d), [("symbol_share", "uppers")], 4, 2)
    parent = s.createDataFrame([(0, "0,0")], "view int, parent string")
    cells = F.split("cell", ",")
    return reg.scored(2, parent).select(F.get(cells, F.lit(0)).cast("int").alias("symbol_share"), F.get(cells, F.lit(1)).cast("int").alias("uppers"), "n", F.round("divergence", 6).alias("divergence"))


@query("region_divergence", f"with {SQL_DOCS}, q as (select t, count(*)::double / (select count(*) from bt) as q from bt group by t), k as (select t, count(*)::double as n from bt where symbol_share >= 1 and lang <> 'en' group by t) select sum(n)::bigint as n, round(sum(n / (select sum(n) from k) * log2(n / (select sum(n) from k) / q)), 6) as divergence from k join q using (t)")
def _(s, d):
    p = docs(s, d)
    bins = fit_bins(p)
    en = bins["lang"].levels.index("en")
    return poi.divergence(apply_bins(p, bins), (F.col("symbol_share") >= 1) & (F.col("lang") != en)).select("n", F.round("divergence", 6).alias("divergence"))


@query("regions_nominal", f"with {SQL_DOCS}, q as (select t, count(*)::double as a, count(*)::double / (select count(*) from bt) as q from bt group by t), l as (select distinct lang from bt), k as (select l.lang, q.t, q.q, q.a, (select count(*) from bt where bt.lang = l.lang and bt.t = q.t)::double as n from l, q), b as (select lang, '=' as op, q, n as k from k union all select lang, '<>', q, a - n from k), m as (select lang, op, sum(k) as m from b group by all) select lang, op, max(m)::bigint as n, {r6('sum(case when k > 0 then k / m * log2(k / m / q) else 0 end)')} as divergence from b join m using (lang, op) group by all")
def _(s, d):
    p = docs(s, d)
    bins = fit_bins(p)
    levels = F.array(*[F.lit(x) for x in bins["lang"].levels])
    return poi.nominal_selectors(apply_bins(p, bins), ["lang"]).select(F.get(levels, F.col("code")).alias("lang"), "op", "n", F.round("divergence", 6).alias("divergence"))


def _selected_sql():
    """Second level of the grid under three parents: a level, and all but a level, of lang."""
    fine = coded("docs", ["symbol_share"], ["lang"], "quality", 4, depth=2)
    code = "(select count(distinct b.lang) from bt b where b.lang < bt.lang)"
    chosen = "(values ('0', 0, true), ('!0', 0, false), ('!1', 1, false)) w(name, code, same)"
    return f"""with {fine}, q as (select t, count(*)::double / (select count(*) from bt) as q from bt group by t), k as (select symbol_share, t, {code} as lc from bt where symbol_share // 4 = 0),
c as (select symbol_share, name as lang, t, count(*)::double as n from k join {chosen} on (lc = code) = same group by all), m as (select symbol_share, lang, sum(n) as m from c group by all)
select symbol_share::int as symbol_share, lang, max(m)::bigint as n, round(greatest(0.0, sum(n / m * log2(n / m / q))), 6) as divergence from c join m using (symbol_share, lang) join q using (t) group by symbol_share, lang"""


def _poi_rows(df):
    return df.select("view_rank", "poi_rank", "n", F.round("divergence", 6).alias("divergence"), F.round("weighted_divergence", 6).alias("weighted_divergence"), "depth", "sql")


@query("explore_docs")
def _(s, d):
    return _poi_rows(poi.explore(docs(s, d), 5, 3, 5))


@query("explore_revenue")
def _(s, d):
    return _poi_rows(poi.explore(sales(s, d), 3, 3, 5, score="weighted"))


@query("regions_disjoint")
def _(s, d):
    return _poi_rows(poi.top_regions(docs(s, d), [("symbol_share", "uppers")], 5, min_count=5, disjoint=True))


@query("region_sql_roundtrip_same", "select 10 as regions, 10 as same")
def _(s, d):
    back = Q["region_sql_roundtrip"](s, d)
    return back.agg(F.count(F.lit(1)).cast("int").alias("regions"), F.sum((F.col("n") == F.col("again")).cast("int")).cast("int").alias("same"))


@query("region_sql_roundtrip")
def _(s, d):
    p = docs(s, d)
    found = poi.top_regions(p, [("lang", "symbol_share"), ("newlines", "uppers")], 5, min_count=5, score="weighted").collect()
    p.df.createOrReplaceTempView(p.name)
    rows = [(f.view_rank, f.poi_rank, f.n, s.sql(region_sql([c.dim for c in f.region], [c.asDict() for c in f.region], "quality", p.name, ticks=True)).count()) for f in found]
    return s.createDataFrame(rows, "view_rank int, poi_rank int, n long, again long")


@query("full_space_regions")
def _(s, d):
    p = docs(s, d)
    got = poi.full_space_regions(apply_bins(p, fit_bins(p)), {c.name: c.kind for c in p.dims}, 10, 3, 10, "weighted", 5)
    return s.createDataFrame([(str(f["region"]), f["n"], r(f["divergence"]), r(f["weighted"])) for f in got], "region string, n long, divergence double, weighted double")


_HEAT = _cells_sql(SQL_DOCS, ["symbol_share", "uppers"])


@query("heatmap", f"with g as ({_HEAT}), k as (select *, row_number() over (order by round(divergence, 9) desc, cast(symbol_share as varchar) || ',' || cast(uppers as varchar)) <= 3 as poi from g), m as (with {SQL_DOCS} select symbol_share, uppers, round(avg(t::double), 6) as mean from bt group by all) select symbol_share, uppers, n::bigint as n, mean, poi from k join m using (symbol_share, uppers)")
def _(s, d):
    return poi.heatmap(docs(s, d, dims=("symbol_share", "uppers")), "symbol_share", "uppers").withColumn("mean", F.round("mean", 6))


@query("regions_selected", _selected_sql())
def _(s, d):
    reg = poi.Regions(docs(s, d), [("symbol_share", "lang")], 4, 2)
    parents = s.createDataFrame([(0, f"0,{x}", "0") for x in ("0", "!0", "!1")], "view int, parent string, stem string")
    cells = F.split("cell", ",")
    return reg.scored(2, parents, selectors=True).select(F.get(cells, F.lit(0)).cast("int").alias("symbol_share"), F.get(cells, F.lit(1)).alias("lang"), "n", F.round("divergence", 6).alias("divergence"))


# Baselines and evaluation --------------------------------------------------------------------


@query("clique_views", f"with {SQL_DOCS}, s as ({strengths(pairs(DOCS))}), ed as (select split_part(dims, ',', 1) as a, split_part(dims, ',', 2) as b, strength from s order by strength desc, a, b limit 12), c as (select dims, 2 as size, strength as mean from (select a || ',' || b as dims, strength from ed) union all select x.a || ',' || x.b || ',' || y.b, 3, (x.strength + y.strength + z.strength) / 3 from ed x join ed y on x.b = y.a join ed z on z.a = x.a and z.b = y.b) select dims, size::bigint as size, round(mean, 5) as mean_strength from c order by size desc, mean desc, dims limit 10")
def _(s, d):
    g = beam.Search(docs(s, d)).with_graph()
    p = s.createDataFrame([(a, b, r(w)) for (a, b), w in g.pairs.items()], "a string, b string, strength double")
    return baselines.clique_views(p, 12, 3, 10).select(F.array_join("dims", ",").alias("dims"), F.col("size").cast("long").alias("size"), F.round("mean_strength", 5).alias("mean_strength"))


NB_VIEW = ["turn", "words"]
FOLD = "(conv_id % 1000003 * 7919 % 104729) % 5"
NB_SQL = f"""with {coded('turns', ['turn', 'words'], [], 'role', 8, key='conv_id')}, r as (select row_number() over () as id, {FOLD} as fold, turn, words, t from bt),
k as (select distinct fold as held from r), cl as (select distinct t from r),
pr as (select held, cl.t, ln((count(*) filter (r.t = cl.t and r.fold <> held) + 1)::double / (count(*) filter (r.fold <> held) + (select count(*) from cl))) as lp, count(*) filter (r.t = cl.t and r.fold <> held) as nt from r, k, cl group by held, cl.t),
x as (select id, fold as held, t as truth, 'turn' as dim, turn as code from r union all select id, fold, t, 'words', words from r),
cc as (select k.held, x.dim, x.code, x.truth as t, count(*) as n from x join k on x.held <> k.held group by all),
ll as (select x.id, x.truth, pr.held, pr.t, sum(ln((coalesce(cc.n, 0) + 1)::double / (pr.nt + 9))) + max(pr.lp) as v from x join pr on pr.held = x.held left join cc on cc.held = x.held and cc.dim = x.dim and cc.code = x.code and cc.t = pr.t group by all),
b as (select id, truth, arg_max(t, v) as said from ll group by id, truth)
select count(*) as n, round(avg((truth = said)::int), 6) as accuracy from b"""


@query("nb_cv", NB_SQL)
def _(s, d):
    p = flatten.problem(s, d, "turns", bins=8, dims=("turn", "words"))
    bins = fit_bins(p)
    bt = apply_bins(p, bins, keep=("conv_id",)).withColumn("fold", predictors.fold(F.col("conv_id"))).withColumn("id", F.monotonically_increasing_id())
    got = predictors.naive_bayes_cv(bt.persist(), [tuple(NB_VIEW)], {c: bins[c].card for c in NB_VIEW})
    return got.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((F.col("t") == F.col("predicted")).cast("int")), 6).alias("accuracy"))


KNN_SQL = """with f as (select d.doc_id as id, (d.doc_id % 1000003 * 7919 % 104729) % 5 as fold, cast(length(text) - length(regexp_replace(text, '[A-Z]', '', 'g')) as double) as uppers, cast(length(text) - length(regexp_replace(text, '[#$%&*|]', '', 'g')) as double) / greatest(1, length(text)) as symbol_share, lang, quality as t from documents d join labels l on d.doc_id = l.doc_id),
e as (select min(uppers) as lu, max(uppers) as hu, min(symbol_share) as ls, max(symbol_share) as hs from f),
g as (select id, fold, t, lang, (uppers - lu) / (hu - lu) as u, (symbol_share - ls) / (hs - ls) as sy from f, e),
p as (select a.id, a.t, b.id as oid, b.t as ot, row_number() over (partition by a.id order by round(power(a.u - b.u, 2) + power(a.sy - b.sy, 2) + (a.lang <> b.lang)::int, 9), b.id) as r from g a join g b on a.fold <> b.fold),
v as (select id, t, ot, count(*) as n from p where r <= 5 group by all),
b as (select id, t, arg_max(ot, n * 10 - ot) as said from v group by id, t)
select count(*) as n, round(avg((t = said)::int), 6) as accuracy from b"""


@query("knn_cv", KNN_SQL)
def _(s, d):
    df = flatten.flat_docs(s, d).select(F.col("doc_id").alias("id"), predictors.fold(F.col("doc_id")).alias("fold"), "uppers", "symbol_share", "lang", F.col("quality").alias("t"))
    got = predictors.knn_cv(df.persist(), [("uppers", "symbol_share", "lang")], {"uppers": "n", "symbol_share": "n", "lang": "c"})
    return got.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((F.col("t") == F.col("predicted")).cast("int")), 6).alias("accuracy"))


@query("wrapper_views")
def _(s, d):
    search = beam.Search(turns(s, d))
    got = baselines.wrapper_views(evaluate.raw_with_folds(search).persist(), {c.name: c.kind for c in search.problem.dims}, 2, 3)
    return s.createDataFrame([(",".join(v), round(a, 6)) for v, a in got], "dims string, accuracy double")


@query("correlated_pairs", f"with {SQL_DOCS} " + " union all ".join(f"select '{a}' as a, '{b}' as b, round(case when least({h(a)}, {h(b)}) > 1e-12 then greatest(0.0, {h(a)} + {h(b)} - {h(a + ', ' + b)}) / least({h(a)}, {h(b)}) else 0 end, 6) as score" for a, b in pairs(DOCS)))
def _(s, d):
    bt, cards = coded_table(docs(s, d))
    got = baselines.correlated_groups(bt.persist(), DOCS, cards)
    return s.createDataFrame([(a, b, round(v, 6) + 0.0) for (a, b), v in got["scores"].items()], "a string, b string, score double")


@query("correlated_groups")
def _(s, d):
    bt, cards = coded_table(docs(s, d))
    got = baselines.correlated_groups(bt.persist(), DOCS, cards)
    return s.createDataFrame([(",".join(g), got["K"], got["D"]) for g in got["groups"]], "dims string, k int, d int")


RANDOM = baselines.random_views(DOCS, 50)


@query("random_views", f"with {SQL_DOCS} " + strengths(RANDOM))
def _(s, d):
    return exact_rows(s, docs(s, d), RANDOM)


@query("strength_vs_accuracy")
def _(s, d):
    got = evaluate.strength_vs_accuracy(beam.Search(turns(s, d)), 14)
    return s.createDataFrame([(got["slope"], got["r2"], got["p"], got["n"])], "slope double, r2 double, p double, n long")


@query("selection_quality")
def _(s, d):
    search = beam.Search(docs(s, d, dims=("symbol_share", "uppers", "blanks", "lang", "newlines")))
    methods = {"hybrid": [c.key for c, _ in beam.search_views(search, 3, 2, 8)], "exact": [c.key for c, _ in baselines.exact_beam(search, 3, 2, 8)], "random": baselines.random_views(search.dims, 3, 2, 2)}
    return evaluate.spread(evaluate.selection_quality(search, methods), ["method"], "f1")


@query("beam_sweep")
def _(s, d):
    rows = evaluate.beam_sweep(docs(s, d), 5, 4, [6, 12, 25, 50])
    return s.createDataFrame([(x["beam"], r(x["best"]), r(x["median"]), x["exact"], x["looked_up"], x["scans"]) for x in rows], "beam long, best double, median double, exact long, looked_up long, scans long")


@query("dedup_sweep")
def _(s, d):
    rows = evaluate.dedup_sweep(docs(s, d), 5, 3, 8, [0, 50, 100])
    return s.createDataFrame([(float(x["level"]), round(x["mean_distance"], 6), r(x["mean_strength"])) for x in rows], "level double, mean_distance double, mean_strength double")


@query("poi_quality")
def _(s, d):
    got = evaluate.poi_quality(docs(s, d, dims=("symbol_share", "uppers", "lang", "newlines")), 2, 2, 5)
    return s.createDataFrame([(m, i, r(v)) for m in ("two_step", "full_space") for i, v in enumerate(got[m])], "method string, i long, weighted double")


# Functions and streams -----------------------------------------------------------------------


@query("udx_mi_of_counts", f"with {SQL_TURNS} " + strengths(pairs(TURNS)))
def _(s, d):
    bt, cards = coded_table(turns(s, d))
    views = pairs(TURNS)
    names = F.array(*[F.lit(",".join(v)) for v in views])
    return udx.mi_of_counts(count_cells(bt, views, cards)).select(F.get(names, F.col("view")).alias("dims"), F.round("mi", 6).alias("strength"))


@query("udx_jaccard", f"with {FILLED_SQL} select i::bigint as i, j::bigint as j, round(similarity, 6) as similarity from p")
def _(s, d):
    udx.register(s)
    filled_views(s, d).persist().createOrReplaceTempView("filled_views")
    return s.sql("select a.id as i, b.id as j, round(jaccard(a.dims, b.dims), 6) as similarity from filled_views a join filled_views b on a.id < b.id")


@query("udx_top_views")
def _(s, d):
    udx.register(s, beam.Search(turns(s, d)))
    return s.sql("select * from top_views(3, 3, 10)")


@query("udx_regions", f"with x as ({_cells_sql(SQL_DOCS, ['symbol_share', 'uppers'])}) select cast(symbol_share as varchar) || ',' || cast(uppers as varchar) as cell, n, divergence from x order by divergence desc, cell limit 3")
def _(s, d):
    reg = poi.Regions(docs(s, d), [("symbol_share", "uppers")], 4, 1)
    udx.register_regions(s, reg.search(5, 5))
    reg.close()
    return s.sql("select cell, n, round(divergence, 6) as divergence from regions(1, 3)")


@query("op_partitioned_write", "select o_orderstatus as status, count(*) as n, round(sum(o_totalprice), 2) as total from orders where o_orderstatus <> 'F' group by 1")
def _(s, d):
    path = f"{shared_folder(s)}/orders_{uuid.uuid4().hex}"
    write(table(s, d, "orders").withColumn("status", F.col("o_orderstatus")), path, by=("status",))
    return s.read.parquet(path).where("status <> 'F'").groupBy("status").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("op_bucketed_join", "select c_mktsegment as segment, count(*) as n from orders join customer on o_custkey = c_custkey group by 1")
def _(s, d):
    names = [f"depviews_{x}_{uuid.uuid4().hex}" for x in ("orders", "customer")]
    write_bucketed(table(s, d, "orders").select("o_orderkey", "o_custkey"), names[0], 8, "o_custkey", path=f"{shared_folder(s)}/{names[0]}")
    write_bucketed(table(s, d, "customer").select("c_custkey", "c_mktsegment"), names[1], 8, "c_custkey", path=f"{shared_folder(s)}/{names[1]}")
    both = s.table(names[0]).join(s.table(names[1]), F.expr("o_custkey = c_custkey"))
    return both.groupBy(F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("n"))


@query("udx_entropy_term", "with c as (select o_orderstatus as k, count(*)::double as n from orders group by 1) select round(sum(-(n / m) * log2(n / m)), 6) as h from c, (select sum(n) as m from c)")
def _(s, d):
    c = table(s, d, "orders").groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    return c.join(F.broadcast(c.agg(F.sum("n").alias("m")))).agg(F.round(F.sum(udx.entropy_term(F.col("n"), F.col("m"))), 6).alias("h"))


@query("stream_daily_counts", "select strftime(date_trunc('day', ts), '%Y-%m-%d') as start, event_type, count(*) as n, round(sum(value), 4) as total from events group by 1, 2")
def _(s, d):
    got = streaming.drained(streaming.tumbling(streaming.events(s, d)), "complete")
    return got.select(F.date_format("start", "yyyy-MM-dd").alias("start"), "event_type", "n", F.round("total", 4).alias("total"))


@query("stream_sliding", "select strftime(to_timestamp(k * 21600) at time zone 'UTC', '%Y-%m-%d %H') as start, count(*) as n from (select unnest([floor(epoch(ts) / 21600)::bigint - 3, floor(epoch(ts) / 21600)::bigint - 2, floor(epoch(ts) / 21600)::bigint - 1, floor(epoch(ts) / 21600)::bigint]) as k from events) group by 1")
def _(s, d):
    return streaming.drained(streaming.sliding(streaming.events(s, d)), "complete").select(F.date_format("start", "yyyy-MM-dd HH").alias("start"), "n")


@query("stream_session", "with e as (select user_id, ts, coalesce(ts >= lag(ts) over w + interval 6 hours, true)::int as fresh from events window w as (partition by user_id order by ts)), g as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as g from e) select user_id, min(epoch(ts))::double as start, count(*) as n from g group by user_id, g")
def _(s, d):
    got = streaming.drained(streaming.sessions(streaming.events(s, d)), "complete")
    return got.select("user_id", (F.unix_micros("start") / 1e6).alias("start"), "n")


@query("stream_contingency", "select hour(ts)::int as cell, event_type as t, count(*) as n from events group by 1, 2")
def _(s, d):
    return streaming.drained(streaming.contingency(streaming.events(s, d)), "complete")


@query("stream_contingency_by_batch", "select hour(ts)::int as cell, event_type as t, count(*) as n from events group by 1, 2")
def _(s, d):
    import uuid

    from depviews.sources import shared_folder

    return streaming.contingency_by_batch(s, d, f"{shared_folder(s)}/counts-{uuid.uuid4().hex}")


@query("stream_deduplicated", "select count(distinct event_id) as n from events")
def _(s, d):
    return streaming.drained(streaming.deduplicated(streaming.events(s, d)).select("event_id", "ts"), "append").agg(F.count(F.lit(1)).alias("n"))


@query("stream_static_join", "select count(*) as n from events where event_type in ('view', 'click')")
def _(s, d):
    static = s.createDataFrame([("view", 0), ("click", 1)], "event_type string, code int")
    return streaming.drained(streaming.with_static(streaming.events(s, d), static, "event_type").select("event_id"), "append").agg(F.count(F.lit(1)).alias("n"))


@query("stream_followed", "select v.event_id as left_id, c.event_id as right_id from events v join events c on v.user_id = c.user_id and c.ts >= v.ts and c.ts <= v.ts + interval 1 hour where v.event_type = 'view' and c.event_type = 'click'")
def _(s, d):
    e = streaming.events(s, d)
    return streaming.drained(streaming.followed(e.where("event_type = 'view'"), streaming.events(s, d).where("event_type = 'click'"), "user_id"), "append")


@query("stream_drift")
def _(s, d):
    return streaming.drift_of_users(s, d)


for _name, (_f, _sql) in ops.ALL.items():
    query(_name, _sql)(_f)


def queries() -> dict:
    return dict(Q)


def oracle_sql() -> dict:
    return dict(SQL)
