"""The given tables as flat tables: star joins and derived dimensions, done once upstream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from depviews.schema import ColumnRole, Problem
from depviews.sources import table

TS = "cast({} as timestamp)"


def _less(text: str, pattern: str) -> str:
    """Number of characters of a class."""
    return f"cast(length({text}) - length(regexp_replace({text}, '{pattern}', '')) as double)"


def flat_docs(spark: SparkSession, d: str) -> DataFrame:
    """Labelled documents with the shape of their texts."""
    docs = table(spark, d, "documents").join(table(spark, d, "labels"), "doc_id")
    return docs.selectExpr(
        "doc_id", "lang", "source", "cast(n_chars as double) n_chars", f"{_less('text', ' ')} blanks", f"{_less('text', '[\\n]')} newlines",
        f"{_less('text', '[0-9]')} digits", f"{_less('text', '[A-Z]')} uppers", f"{_less('text', '[#$%&*|]')} / greatest(1, length(text)) symbol_share",
        f"{_less('text', '[.,;:!?]')} / greatest(1, length(text)) punct_share", "quality", "toxic",
    )


def flat_turns(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "conversations").selectExpr("conv_id", "cast(turn as double) turn", "cast(length(text) as double) chars", f"{_less('text', ' ')} + 1 words", "cast(conv_id % 10 as string) conv_bucket", "role")


def flat_sales(spark: SparkSession, d: str) -> DataFrame:
    """The star around lineitem; small dimension tables join by the engine's own choice of strategy."""
    nation = table(spark, d, "nation").join(table(spark, d, "region"), F.expr("n_regionkey = r_regionkey"))
    line, orders = table(spark, d, "lineitem"), table(spark, d, "orders")
    customer = table(spark, d, "customer").join(nation.selectExpr("n_nationkey k", "n_name cust_nation", "r_name cust_region"), F.expr("c_nationkey = k")).drop("k")
    supplier = table(spark, d, "supplier").join(nation.selectExpr("n_nationkey k", "n_name supp_nation", "r_name supp_region"), F.expr("s_nationkey = k")).drop("k")
    star = line.join(orders, F.expr("l_orderkey = o_orderkey")).join(customer, F.expr("o_custkey = c_custkey")).join(table(spark, d, "part"), F.expr("l_partkey = p_partkey")).join(supplier, F.expr("l_suppkey = s_suppkey"))
    ship, order = (f"cast(unix_seconds({TS.format(c)}) as double)" for c in ("l_shipdate", "o_orderdate"))
    return star.selectExpr(
        "l_orderkey orderkey", "l_quantity quantity", "l_extendedprice extendedprice", "l_discount discount", "l_tax tax", "cast(l_linenumber as double) linenumber", "l_returnflag returnflag", "l_linestatus linestatus",
        "cast(month(l_shipdate) as string) ship_month", f"{ship} ship_epoch", "o_orderstatus orderstatus", "o_totalprice totalprice", "o_orderpriority orderpriority", f"{order} order_epoch", f"({ship} - {order}) / 86400 lag_days",
        "p_brand brand", "p_type type", "cast(p_size as double) size", "p_retailprice retailprice", "split_part(p_name, ' ', 1) colour", "split_part(p_name, ' ', 2) noun", "c_mktsegment segment", "c_acctbal cust_acctbal", "cust_nation", "cust_region",
        "s_acctbal supp_acctbal", "supp_nation", "supp_region", "l_extendedprice * (1 - l_discount) * (1 + l_tax) revenue", "l_extendedprice / l_quantity unit_price",
        "cast((l_linestatus = 'O') <> (l_quantity > 25) as int) parity", "cast((l_linestatus = 'O') <> (l_discount >= 0.05) as int) easy_parity",
    )


def flat_orders(spark: SparkSession, d: str) -> DataFrame:
    nation = table(spark, d, "nation").join(table(spark, d, "region"), F.expr("n_regionkey = r_regionkey"))
    star = table(spark, d, "orders").join(table(spark, d, "customer"), F.expr("o_custkey = c_custkey")).join(nation, F.expr("c_nationkey = n_nationkey"))
    return star.selectExpr("o_orderkey orderkey", "o_orderstatus status", "o_totalprice totalprice", "o_orderpriority priority", f"cast(unix_seconds({TS.format('o_orderdate')}) as double) order_epoch", "cast(month(o_orderdate) as string) month", "c_acctbal acctbal", "c_mktsegment segment", "n_name nation", "r_name region")


def flat_events(spark: SparkSession, d: str) -> DataFrame:
    ts = TS.format("ts")
    return table(spark, d, "events").selectExpr("event_id", "event_type", f"cast(hour({ts}) as string) hour", f"cast(weekday({ts}) as string) weekday", f"cast(unix_seconds({ts}) div 86400 as double) day", "cast(user_id % 10 as string) user_bucket", "cast(get_json_object(props, '$.k') as double) k", "value")


def flat_vectors(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "embeddings").select("vec_id", *[F.element_at("embedding", i + 1).cast("double").alias(f"e{i:02d}") for i in range(64)], "label")


def flat_pages(spark: SparkSession, d: str) -> DataFrame:
    host = "regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)"
    return table(spark, d, "pages").selectExpr(
        "page_id", "split_part(url, ':', 1) scheme", f"split_part({host}, '.', 1) subdomain", f"regexp_extract({host}, '([a-z]+)$', 1) tld", "regexp_extract(url, '^[a-z]+://[^/]+/([a-z]+)/', 1) path_lang",
        "cast(length(html) as double) length", f"{_less('html', '<')} tags", "cast((length(html) - length(replace(html, '<a ', ''))) / 3 as double) links", "cast(contains(url, '?') as string) has_query", "regexp_extract(html, '<html lang=\"([a-z]+)\"', 1) html_lang",
    )


def flat_parts(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").selectExpr("p_partkey partkey", "p_brand brand", "p_type type", "split_part(p_name, ' ', 1) colour", "split_part(p_name, ' ', 2) noun", "cast(p_size as double) size", "p_retailprice retailprice")


def flat_suppliers(spark: SparkSession, d: str) -> DataFrame:
    nation = table(spark, d, "nation").join(table(spark, d, "region"), F.expr("n_regionkey = r_regionkey"))
    return table(spark, d, "supplier").join(nation, F.expr("s_nationkey = n_nationkey")).selectExpr("s_suppkey suppkey", "s_acctbal acctbal", "n_name nation", "r_name region")


#: Dimensions of each flat table: numeric ones and nominal ones, and the row key.
DIMS = {
    "docs": ("n_chars blanks newlines digits uppers symbol_share punct_share", "lang source", "doc_id"),
    "turns": ("turn chars words", "conv_bucket", "conv_id"),
    "sales": ("quantity extendedprice discount tax linenumber ship_epoch totalprice order_epoch lag_days size retailprice cust_acctbal supp_acctbal", "returnflag linestatus ship_month orderstatus orderpriority brand type colour noun segment cust_nation cust_region supp_nation supp_region", "orderkey"),
    "orders": ("totalprice order_epoch acctbal", "status priority month segment nation", "orderkey"),
    "events": ("day k value", "event_type hour weekday user_bucket", "event_id"),
    "vectors": (" ".join(f"e{i:02d}" for i in range(64)), "", "vec_id"),
    "pages": ("length tags links", "scheme subdomain tld path_lang has_query", "page_id"),
    "parts": ("size retailprice", "brand type colour noun", "partkey"),
    "suppliers": ("acctbal", "nation", "suppkey"),
}
BUILDERS = {"docs": flat_docs, "turns": flat_turns, "sales": flat_sales, "orders": flat_orders, "events": flat_events, "vectors": flat_vectors, "pages": flat_pages, "parts": flat_parts, "suppliers": flat_suppliers}
#: Target of each flat table, and whether it is numeric.
TARGETS = {"docs": ("quality", False), "turns": ("role", False), "sales": ("revenue", True), "orders": ("region", False), "events": ("value", True), "vectors": ("label", False), "pages": ("html_lang", False), "parts": ("retailprice", True), "suppliers": ("region", False)}


def problem(spark: SparkSession, d: str, name: str, target: str | None = None, bins: int = 8, dims: tuple[str, ...] | None = None, method: str = "width", numeric_target: bool | None = None, target_method: str = "width") -> Problem:
    """A flat table as a problem; the target never is a dimension."""
    numeric, nominal, key = (x for x in DIMS[name])
    goal, is_numeric = TARGETS[name]
    if target and target != goal:
        goal, is_numeric = target, target in (*numeric.split(), "revenue", "unit_price", "ship_epoch") if numeric_target is None else numeric_target
    kinds = {c: "n" for c in numeric.split()} | {c: "c" for c in nominal.split()}
    chosen = [c for c in (dims or kinds) if c != goal]
    return Problem(BUILDERS[name](spark, d), tuple(ColumnRole(c, kinds[c], bins, method) for c in chosen), ColumnRole(goal, "n" if is_numeric else "c", bins, target_method), f"flat_{name}", extra=(key,))
