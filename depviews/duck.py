"""The flat tables and measures as standard SQL, written apart from the engine, for comparison."""

from __future__ import annotations

from itertools import combinations


def _less(text: str, chars: str) -> str:
    return f"cast(length({text}) - length(regexp_replace({text}, '{chars}', '', 'g')) as double)"


FLAT = {
    "docs": f"""select d.doc_id, lang, source, cast(n_chars as double) as n_chars, {_less('text', '[ ]')} as blanks, {_less('text', '[\\n]')} as newlines, {_less('text', '[0-9]')} as digits, {_less('text', '[A-Z]')} as uppers,
        {_less('text', '[#$%&*|]')} / greatest(1, length(text)) as symbol_share, {_less('text', '[.,;:!?]')} / greatest(1, length(text)) as punct_share, quality, toxic from documents d join labels l on d.doc_id = l.doc_id""",
    "turns": f"select conv_id, cast(turn as double) as turn, cast(length(text) as double) as chars, {_less('text', '[ ]')} + 1 as words, cast(conv_id % 10 as varchar) as conv_bucket, role from conversations",
    "sales": """select l_orderkey as orderkey, l_quantity as quantity, l_extendedprice as extendedprice, l_discount as discount, l_tax as tax, l_returnflag as returnflag, l_linestatus as linestatus, o_orderstatus as orderstatus, o_totalprice as totalprice,
        epoch(l_shipdate)::double as ship_epoch, epoch(o_orderdate)::double as order_epoch, (epoch(l_shipdate)::double - epoch(o_orderdate)::double) / 86400 as lag_days,
        l_extendedprice * (1 - l_discount) * (1 + l_tax) as revenue, l_extendedprice / l_quantity as unit_price, cast((l_linestatus = 'O') <> (l_quantity > 25) as int) as parity, cast((l_linestatus = 'O') <> (l_discount >= 0.05) as int) as easy_parity
        from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey""",
    "orders": "select o_orderkey as orderkey, o_orderstatus as status, o_totalprice as totalprice, o_orderpriority as priority, cast(month(o_orderdate) as varchar) as month, c_acctbal as acctbal, c_mktsegment as segment, n_name as nation, r_name as region from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey",
    "pages": """select page_id, split_part(url, ':', 1) as scheme, regexp_extract(url, '^[a-z]+://[^/]+/([a-z]+)/', 1) as path_lang, regexp_extract(regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1), '([a-z]+)$', 1) as tld, cast(contains(url, '?') as varchar) as has_query, regexp_extract(html, '<html lang="([a-z]+)"', 1) as html_lang from pages""",
    "events": "select event_id, event_type, cast(hour(ts) as varchar) as hour, cast(isodow(ts) - 1 as varchar) as weekday, cast(user_id % 10 as varchar) as user_bucket, cast(json_extract_string(props, '$.k') as double) as k, value from events",
    "vectors": "select vec_id, label, " + ", ".join(f"embedding[{i + 1}]::double as e{i:02d}" for i in range(8)) + " from embeddings",
}


def width_code(x: str, lo: str, hi: str, b: int) -> str:
    return f"cast(case when {x} is null or isnan({x}) then {b} when {x} <= {lo} then 0 when {x} >= {hi} then case when {hi} > {lo} then {b - 1} else 0 end else greatest(0, least({b - 1}, floor(({x} - {lo}) / ({hi} - {lo}) * {b}))) end as int)"


def coded(name: str, numeric: list[str], nominal: list[str], target: str, bins: int, numeric_target: bool = False, key: str = "", depth: int = 1) -> str:
    """CTEs f (flat), e (edges) and bt (codes; nominal values as they are; t the target)."""
    binned = [*numeric, *([target] if numeric_target else [])]
    edges = ", ".join(f"min({c}) as lo_{c}, max({c}) as hi_{c}" for c in binned) or "count(*) as one"
    cols = [*([key] if key else []), *(f"{width_code(c, f'lo_{c}', f'hi_{c}', bins**depth)} as {c}" for c in numeric), *nominal]
    t = width_code(target, f"lo_{target}", f"hi_{target}", bins) if numeric_target else f"cast({target} as varchar)"
    return f"f as ({FLAT[name]}), e as (select {edges} from f), bt as (select {', '.join(cols)}, {t} as t from f, e where {target} is not null)"


def h(columns: str, source: str = "bt") -> str:
    return f"(select log2(sum(n)) - sum(n * log2(n)) / sum(n) from (select count(*)::double as n from {source} group by {columns}))"


def mi(view, source: str = "bt") -> str:
    v = ", ".join(view)
    return f"({h(v, source)} + {h('t', source)} - {h(v + ', t', source)})"


def r6(x: str) -> str:
    return f"round(greatest(0.0, {x}), 6)"


def strengths(views, extra=lambda v: "") -> str:
    return " union all ".join(f"select '{','.join(v)}' as dims, {r6(mi(v))} as strength{extra(v)}" for v in views)


def pairs(dims) -> list:
    return list(combinations(sorted(dims), 2))
