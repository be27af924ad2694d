"""The operators around the methods: each a small plan over the given tables, with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from depviews.sources import table

ALL: dict[str, tuple] = {}


def op(name: str, sql: str):
    def add(f):
        ALL[f"op_{name}"] = (f, sql)
        return f

    return add


def asof_join(left, right, on: str, at: str, right_columns: list[str]):
    """Each left row with the last right row of its key at or before it: one sort over the union, no range join.

    left and right have columns on and at; right columns of the match get the prefix prev_.
    """
    l = left.select(on, at, F.lit(1).alias("_side"), F.struct(*left.columns).alias("_l"), F.lit(None).cast(right.select(F.struct(*right.columns)).schema[0].dataType).alias("_r"))
    r = right.select(on, at, F.lit(0).alias("_side"), F.lit(None).cast(left.select(F.struct(*left.columns)).schema[0].dataType).alias("_l"), F.struct(*right.columns).alias("_r"))
    w = Window.partitionBy(on).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = l.unionByName(r).withColumn("_m", F.last("_r", ignorenulls=True).over(w)).where("_side = 1")
    return both.select("_l.*", *[F.col(f"_m.{c}").alias(f"prev_{c}") for c in right_columns])


@op("asof_join", "select c.event_id, v.event_id as prev_event_id from (select * from events where event_type = 'click') c asof left join (select user_id, ts, max(event_id) as event_id from events where event_type = 'view' group by 1, 2) v on c.user_id = v.user_id and c.ts >= v.ts")
def _(s, d):
    e = table(s, d, "events")
    views = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("event_id").alias("event_id"))
    return asof_join(e.where("event_type = 'click'").select("user_id", "ts", "event_id"), views, "user_id", "ts", ["event_id"]).select("event_id", "prev_event_id")


def interval_join(left, right, on: str, at: str, hours: int):
    """Pairs of one key within hours after the left row: an equi-join on key and time bucket, so no key is one task's cross product."""
    sec = hours * 3600
    bucket = lambda: F.floor(F.unix_seconds(F.col(at).cast("timestamp")) / sec)
    a = left.withColumn("_b", F.explode(F.array(bucket(), bucket() + 1))).alias("a")
    b = right.withColumn("_b", bucket()).alias("b")
    return a.join(b, F.expr(f"a.{on} = b.{on} and a._b = b._b and b.{at} >= a.{at} and b.{at} <= a.{at} + interval {hours} hours"))


@op("interval_join", "select v.event_id as view_id, c.event_id as click_id from events v join events c on v.user_id = c.user_id and c.ts >= v.ts and c.ts <= v.ts + interval 1 hour where v.event_type = 'view' and c.event_type = 'click'")
def _(s, d):
    e = table(s, d, "events")
    return interval_join(e.where("event_type = 'view'"), e.where("event_type = 'click'"), "user_id", "ts", 1).select(F.col("a.event_id").alias("view_id"), F.col("b.event_id").alias("click_id"))


@op("range_join", "with b as (select i as code, i * 10000.0 as lo, (i + 1) * 10000.0 as hi from range(60) t(i)) select code::bigint as code, count(*) as n from orders join b on o_totalprice >= lo and o_totalprice < hi group by 1")
def _(s, d):
    b = s.range(60).select(F.col("id").alias("code"), (F.col("id") * 10000.0).alias("lo"), ((F.col("id") + 1) * 10000.0).alias("hi"))
    return table(s, d, "orders").join(F.broadcast(b), F.expr("o_totalprice >= lo and o_totalprice < hi")).groupBy("code").agg(F.count(F.lit(1)).alias("n"))


@op("semi", "select doc_id from documents where doc_id in (select doc_id from labels where toxic = 1)")
def _(s, d):
    return table(s, d, "documents").join(table(s, d, "labels").where("toxic = 1"), "doc_id", "left_semi").select("doc_id")


@op("anti", "select doc_id from documents where doc_id not in (select doc_id from labels)")
def _(s, d):
    return table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left_anti").select("doc_id")


@op("outer_joins", "select c_custkey, o_orderkey from customer full join (select * from orders where o_totalprice > 300000) o on c_custkey = o_custkey")
def _(s, d):
    return table(s, d, "customer").join(table(s, d, "orders").where("o_totalprice > 300000"), F.expr("c_custkey = o_custkey"), "full").select("c_custkey", "o_orderkey")


@op("merge_join", "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by 1")
def _(s, d):
    return table(s, d, "customer").join(table(s, d, "nation").hint("merge"), F.expr("c_nationkey = n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@op("shuffle_hash_join", "select p_brand, count(*) as n from lineitem join part on l_partkey = p_partkey group by 1")
def _(s, d):
    return table(s, d, "lineitem").join(table(s, d, "part").hint("shuffle_hash"), F.expr("l_partkey = p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


@op("aggregates", "select l_returnflag, count(*) as n, round(sum(l_quantity), 4) as total, round(avg(l_tax), 6) as mean, min(l_shipdate)::varchar as first, max(l_discount) as most, round(stddev(l_quantity), 6) as sd, round(corr(l_quantity, l_extendedprice), 6) as r, round(covar_samp(l_quantity, l_tax), 6) as cov, round(quantile_cont(l_extendedprice, 0.5), 4) as median, count(distinct l_suppkey) as suppliers, count(*) filter (l_tax > 0.04) as taxed, bool_and(l_quantity > 0) as positive from lineitem group by 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 4).alias("total"), F.round(F.avg("l_tax"), 6).alias("mean"), F.date_format(F.min("l_shipdate"), "yyyy-MM-dd HH:mm:ss").alias("first"), F.max("l_discount").alias("most"),
        F.round(F.stddev("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.covar_samp("l_quantity", "l_tax"), 6).alias("cov"), F.round(F.percentile("l_extendedprice", F.lit(0.5)), 4).alias("median"),
        F.count_distinct("l_suppkey").alias("suppliers"), F.count_if(F.col("l_tax") > 0.04).alias("taxed"), F.bool_and(F.col("l_quantity") > 0).alias("positive"),
    )


@op("cube", "select l_returnflag, l_linestatus, grouping(l_returnflag, l_linestatus)::bigint as gid, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")
def _(s, d):
    return table(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), F.count(F.lit(1)).alias("n")).select("l_returnflag", "l_linestatus", "gid", "n")


@op("rollup", "select o_orderstatus, o_orderpriority, count(*) as n from orders group by rollup (o_orderstatus, o_orderpriority)")
def _(s, d):
    return table(s, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@op("grouping_sets", "select l_returnflag, l_linestatus, l_linenumber, count(*) as n from lineitem group by grouping sets ((l_returnflag, l_linestatus), (l_linenumber))")
def _(s, d):
    return table(s, d, "lineitem").groupingSets([["l_returnflag", "l_linestatus"], ["l_linenumber"]], "l_returnflag", "l_linestatus", "l_linenumber").agg(F.count(F.lit(1)).alias("n"))


@op("pivot", "select l_returnflag, count(*) filter (l_linestatus = 'F') as F, count(*) filter (l_linestatus = 'O') as O from lineitem group by 1")
def _(s, d):
    return table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1)))


@op("unpivot", "select s_suppkey, name, value from (select s_suppkey, s_acctbal, s_nationkey::double as s_nationkey from supplier) unpivot (value for name in (s_acctbal, s_nationkey))")
def _(s, d):
    return table(s, d, "supplier").select("s_suppkey", "s_acctbal", F.col("s_nationkey").cast("double").alias("s_nationkey")).unpivot("s_suppkey", ["s_acctbal", "s_nationkey"], "name", "value")


@op("regression", "select l_linestatus, round(regr_slope(l_extendedprice, l_quantity), 6) as slope, round(regr_intercept(l_extendedprice, l_quantity), 4) as intercept, round(regr_r2(l_extendedprice, l_quantity), 6) as r2 from lineitem group by 1")
def _(s, d):
    y, x = F.col("l_extendedprice"), F.col("l_quantity")
    return table(s, d, "lineitem").groupBy("l_linestatus").agg(F.round(F.regr_slope(y, x), 6).alias("slope"), F.round(F.regr_intercept(y, x), 4).alias("intercept"), F.round(F.regr_r2(y, x), 6).alias("r2"))


@op("window_rank", "select o_orderkey, row_number() over w as rn, rank() over v as rk, dense_rank() over v as dr, ntile(4) over w as q, round(percent_rank() over v, 6) as pr, round(cume_dist() over v, 6) as cd from orders window w as (partition by o_custkey order by o_totalprice, o_orderkey), v as (partition by o_custkey order by o_orderpriority)")
def _(s, d):
    w, v = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    i = lambda c: c.cast("long")
    return table(s, d, "orders").select("o_orderkey", i(F.row_number().over(w)).alias("rn"), i(F.rank().over(v)).alias("rk"), i(F.dense_rank().over(v)).alias("dr"), i(F.ntile(4).over(w)).alias("q"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"))


@op("window_analytic", "select event_id, lag(event_id) over w as prev, lead(event_type, 1, 'none') over w as next_type, first_value(event_id) over w as first_id, nth_value(event_id, 2) over (partition by user_id order by ts, event_id rows between unbounded preceding and unbounded following) as second_id from events window w as (partition by user_id order by ts, event_id)")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("prev"), F.lead("event_type", 1, "none").over(w).alias("next_type"), F.first("event_id").over(w).alias("first_id"), F.nth_value("event_id", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second_id"))


@op("window_frame", "select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows between 2 preceding and current row), 6) as moving, round(sum(value) over (partition by user_id order by ts, event_id rows unbounded preceding), 4) as running from events")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(s, d, "events").select("event_id", F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 6).alias("moving"), F.round(F.sum("value").over(w.rowsBetween(Window.unboundedPreceding, 0)), 4).alias("running"))


@op("topk", "select o_orderkey, o_totalprice from orders order by o_totalprice desc, o_orderkey limit 10")
def _(s, d):
    return table(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey", "o_totalprice")


@op("topk_group", "select c_nationkey, c_custkey from customer qualify row_number() over (partition by c_nationkey order by c_acctbal desc, c_custkey) <= 3")
def _(s, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(s, d, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_nationkey", "c_custkey")


@op("set_operations", "select 'union' as op, count(*) as n from (select l_orderkey from lineitem union select o_orderkey from orders) union all select 'intersect', count(*) from (select l_orderkey from lineitem intersect select o_orderkey from orders where o_orderstatus = 'F') union all select 'except', count(*) from (select o_orderkey from orders except select l_orderkey from lineitem) union all select 'except_all', count(*) from (select l_orderkey from lineitem except all select o_orderkey from orders)")
def _(s, d):
    line, orders = table(s, d, "lineitem").select("l_orderkey"), table(s, d, "orders").select("o_orderkey")
    parts = {"union": line.union(orders).distinct(), "intersect": line.intersect(table(s, d, "orders").where("o_orderstatus = 'F'").select("o_orderkey")), "except": orders.subtract(line), "except_all": line.exceptAll(orders)}
    out = None
    for k, v in parts.items():
        one = v.agg(F.count(F.lit(1)).alias("n")).select(F.lit(k).alias("op"), "n")
        out = one if out is None else out.union(one)
    return out


@op("distinct", "select distinct o_orderstatus, o_orderpriority from orders")
def _(s, d):
    return table(s, d, "orders").select("o_orderstatus", "o_orderpriority").distinct()


@op("subqueries", "select c_custkey from customer c where c_acctbal > (select avg(c_acctbal) from customer) and exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 200000)")
def _(s, d):
    c = table(s, d, "customer")
    mean = c.agg(F.avg("c_acctbal").alias("m"))
    rich = c.join(F.broadcast(mean), F.expr("c_acctbal > m"))
    return rich.join(table(s, d, "orders").where("o_totalprice > 200000"), F.expr("o_custkey = c_custkey"), "left_semi").select("c_custkey")


@op("recursive", "with recursive c as (select month(o_orderdate) as n, count(*) as c from orders group by 1), m as (select i::int as n, coalesce(c, 0) as c from range(1, 13) t(i) left join c on n = i), r(n, f) as (select n, c from m where n = 1 union all select r.n + 1, r.f + m.c from r join m on m.n = r.n + 1) select n, f from r")
def _(s, d):
    """Orders up to and with every month of the year, a month a step."""
    c = table(s, d, "orders").groupBy(F.month("o_orderdate").alias("n")).agg(F.count(F.lit(1)).alias("c"))
    m = s.range(1, 13).select(F.col("id").cast("int").alias("n")).join(c, "n", "left").select("n", F.coalesce("c", F.lit(0)).alias("c"))
    return s.sql("with recursive r(n, f) as (select n, c from {m} where n = 1 union all select r.n + 1, r.f + m.c from r join {m} m on m.n = r.n + 1) select n, f from r", m=m.persist())  # twelve rows, read at every step


@op("filters", "select p_partkey from part where p_size between 5 and 20 and p_brand in ('Brand#11', 'Brand#12', 'Brand#23') or p_name like 'a%' or regexp_matches(p_type, 'STEEL$') or p_retailprice is null")
def _(s, d):
    c = F.col
    return table(s, d, "part").where(c("p_size").between(5, 20) & c("p_brand").isin("Brand#11", "Brand#12", "Brand#23") | c("p_name").like("a%") | c("p_type").rlike("STEEL$") | c("p_retailprice").isNull()).select("p_partkey")


@op("math", "select o_orderkey, round(log2(o_totalprice), 6) as l2, round(ln(o_totalprice), 6) as l, round(sqrt(o_totalprice), 6) as root, floor(o_totalprice / 100)::bigint as f, ceil(o_totalprice / 100)::bigint as c, sign(o_totalprice - 150000)::double as s, greatest(o_totalprice, 100000.0) as g, o_orderkey % 7 as m from orders")
def _(s, d):
    t = F.col("o_totalprice")
    return table(s, d, "orders").select("o_orderkey", F.round(F.log2(t), 6).alias("l2"), F.round(F.ln(t), 6).alias("l"), F.round(F.sqrt(t), 6).alias("root"), F.floor(t / 100).alias("f"), F.ceil(t / 100).alias("c"), F.signum(t - 150000).alias("s"), F.greatest(t, F.lit(100000.0)).alias("g"), F.pmod("o_orderkey", F.lit(7)).alias("m"))


@op("string", "select doc_id, lower(substr(text, 1, 5)) as u, length(trim(text))::bigint as n, split_part(text, ' ', 2) as w, replace(substr(text, 1, 20), 'e', '_') as r, regexp_extract(text, '([a-z]{3})', 1) as x, md5(text) as h, instr(text, 'th')::bigint as i, concat_ws('-', lang, source) as j from documents")
def _(s, d):
    t = F.col("text")
    return table(s, d, "documents").select("doc_id", F.lower(F.substring(t, 1, 5)).alias("u"), F.length(F.trim(t)).cast("long").alias("n"), F.split_part(t, F.lit(" "), F.lit(2)).alias("w"), F.replace(F.substring(t, 1, 20), F.lit("e"), F.lit("_")).alias("r"), F.regexp_extract(t, "([a-z]{3})", 1).alias("x"), F.md5(t).alias("h"), F.instr(t, "th").cast("long").alias("i"), F.concat_ws("-", "lang", "source").alias("j"))


@op("date", "select event_id, hour(ts)::bigint as h, (isodow(ts) - 1)::bigint as wd, day(ts)::bigint as dom, month(ts)::bigint as mo, year(ts)::bigint as y, strftime(date_trunc('day', ts), '%Y-%m-%d') as dt, epoch_us(ts)::bigint as us from events")
def _(s, d):
    t = F.col("ts").cast("timestamp")
    i = lambda c: c.cast("long")
    return table(s, d, "events").select("event_id", i(F.hour(t)).alias("h"), i(F.weekday(t)).alias("wd"), i(F.dayofmonth(t)).alias("dom"), i(F.month(t)).alias("mo"), i(F.year(t)).alias("y"), F.date_format(F.date_trunc("day", t), "yyyy-MM-dd").alias("dt"), F.unix_micros(t).alias("us"))


@op("array", "select vec_id, len(embedding)::bigint as n, round(list_sum(list_transform(embedding, lambda x: x::double * x::double)), 6) as sq, len(list_filter(embedding, lambda x: x > 0))::bigint as pos, embedding[3]::double as third from embeddings")
def _(s, d):
    e = F.col("embedding")
    return table(s, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("n"), F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 6).alias("sq"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"), F.element_at(e, 3).cast("double").alias("third"))


@op("map", "select o_custkey, count(distinct o_orderpriority) as kinds, round(sum(o_totalprice) filter (o_orderstatus = 'F'), 2) as filled from orders group by 1")
def _(s, d):
    t = table(s, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.sum("o_totalprice").alias("v"), F.collect_set("o_orderpriority").alias("p"))
    m = t.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "v"))).alias("m"), F.array_distinct(F.flatten(F.collect_list("p"))).alias("p"))
    return m.select("o_custkey", F.size("p").cast("long").alias("kinds"), F.round(F.try_element_at("m", F.lit("F")), 2).alias("filled"))


@op("json", "select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@op("conditional", "select l_orderkey, l_linenumber, case when l_quantity > 25 then 'high' else 'low' end as size, nullif(l_returnflag, 'N') as flag, coalesce(nullif(l_returnflag, 'N'), '-') as shown, round(l_extendedprice / nullif(l_tax, 0), 4) as per_tax from lineitem")
def _(s, d):
    return table(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.when(F.col("l_quantity") > 25, "high").otherwise("low").alias("size"), F.nullif("l_returnflag", F.lit("N")).alias("flag"), F.coalesce(F.nullif("l_returnflag", F.lit("N")), F.lit("-")).alias("shown"), F.round(F.try_divide("l_extendedprice", "l_tax"), 4).alias("per_tax"))


@op("stratified", "select count(*) filter (o_orderkey * 7919 % 104729 % 10 = 0) as n from orders")
def _(s, d):
    """Deterministic share of rows by arithmetic on the key; sample() and sampleBy() are the random ones."""
    return table(s, d, "orders").agg(F.count_if(F.col("o_orderkey") * 7919 % 104729 % 10 == 0).alias("n"))


@op("formats", "select n_nationkey, n_name, n_regionkey from nation")
def _(s, d):
    """CSV, JSON and ORC round trips of one table, intersected."""
    from depviews.sources import read, shared_folder, write

    t, base = table(s, d, "nation"), shared_folder(s)
    out = None
    for form in ("csv", "json", "orc"):
        write(t, f"{base}/formats/{form}", form)
        got = read(s, f"{base}/formats/{form}", form, t.schema).select(*t.columns)
        out = got if out is None else out.intersect(got)
    return out
