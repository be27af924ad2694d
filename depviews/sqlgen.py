"""Findings as SQL that runs again and returns exactly the region's rows."""

from __future__ import annotations


def quoted(name: str) -> str:
    return '"' + name.replace('"', '""') + '"'


def literal(v) -> str:
    return "'" + v.replace("'", "''") + "'" if isinstance(v, str) else repr(v)


def region_sql(view, region: list[dict], target: str, table: str, ticks: bool = False) -> str:
    """A select of the view's columns and the target with one condition a dimension.

    Numeric conditions are inclusive between the least and greatest value seen inside the
    region, so no half-open bin edge is lost. ticks: Spark's quoting instead of the standard's.
    """
    q = (lambda n: f"`{n}`") if ticks else quoted
    where = []
    for c in region:
        if c["op"] == "between":
            where.append(f"{q(c['dim'])} between {literal(c['lo'])} and {literal(c['hi'])}")
        elif c["op"] == "missing":
            where.append(f"{q(c['dim'])} is null")
        elif c["op"] == "present":
            where.append(f"{q(c['dim'])} is not null")
        elif c["op"] == "<>":  # rows without a value are among the others
            where.append(f"{q(c['dim'])} is distinct from {literal(c['level'])}")
        else:
            where.append(f"{q(c['dim'])} {c['op']} {literal(c['level'])}")
    return f"select {', '.join(q(c) for c in [*view, target])} from {q(table)}" + (f" where {' and '.join(where)}" if where else "")
