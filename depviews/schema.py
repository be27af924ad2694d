"""Columns with roles, and the problem that they make together."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class ColumnRole:
    """How a column is discretised. kind: 'n' numeric (binned), 'c' nominal (one code a level)."""

    name: str
    kind: str = "n"
    bins: int = 8
    method: str = "width"  # width, depth (exact), depth_approx


@dataclass(frozen=True)
class Problem:
    """One flat table, its dimensions and the target column."""

    df: DataFrame
    dims: tuple[ColumnRole, ...]
    target: ColumnRole
    name: str = "flat"
    max_levels: int | None = None
    extra: tuple[str, ...] = field(default=())


    def held(self) -> Problem:
        """The same problem on its own columns alone, kept in memory: made once, however many passes read it. Release it with df.unpersist()."""
        names = list(dict.fromkeys([*self.extra, *(r.name for r in self.dims), self.target.name]))
        return replace(self, df=self.df.select(*names).persist())


def infer_roles(df: DataFrame, skip: tuple[str, ...] = (), bins: int = 8, few: int = 20) -> tuple[ColumnRole, ...]:
    """Numeric columns with more than `few` distinct values are binned, all others are nominal."""
    numeric = [f.name for f in df.schema if isinstance(f.dataType, T.NumericType) and f.name not in skip]
    counts = df.agg(*[F.approx_count_distinct(c).alias(c) for c in numeric]).first() if numeric else {}
    return tuple(ColumnRole(f.name, "n" if f.name in numeric and counts[f.name] > few else "c", bins) for f in df.schema if f.name not in skip and isinstance(f.dataType, T.AtomicType))
