"""Cost functions: where a calculation unit ends. Each gives a whole number per partition key and a threshold."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class CostFn:
    """``per_key(df)`` is an aggregate over the rows of one key. ``add`` and ``full`` serve sequential (greedy) packing."""

    name: str
    threshold: int
    per_key: Callable[[DataFrame], Column]

    def add(self, state: int, key_cost: int) -> int:
        return state + key_cost

    def full(self, state: int) -> bool:
        return state >= self.threshold


def row_width(df: DataFrame) -> Column:
    """Estimated bytes of a row: lengths of strings and arrays, eight for anything else."""
    parts = []
    for f in df.schema.fields:
        c = F.col(f.name)
        if isinstance(f.dataType, (T.StringType, T.BinaryType)):
            parts.append(F.coalesce(F.octet_length(c), F.lit(0)) + 8)
        elif isinstance(f.dataType, T.ArrayType):
            parts.append(F.coalesce(F.size(c), F.lit(0)) * 8 + 8)
        else:
            parts.append(F.lit(8))
    return sum(parts[1:], parts[0]).cast("bigint")


def by_rows(threshold: int) -> CostFn:
    return CostFn("rows", threshold, lambda df: F.count(F.lit(1)))


def by_bytes(threshold: int = 128 << 20) -> CostFn:
    return CostFn("bytes", threshold, lambda df: F.sum(row_width(df)))


def by_keys(threshold: int) -> CostFn:
    return CostFn("keys", threshold, lambda df: F.max(F.lit(1)).cast("bigint"))


def by_group_keys(cols: Sequence[str], threshold: int = 1 << 20, bytes_per_key: int = 64) -> CostFn:
    """Memory of the distinct group keys. Keys shared by partition keys count for each: a safe upper bound."""
    return CostFn("group keys", threshold, lambda df: F.count_distinct(F.struct(*cols)) * bytes_per_key)


def by_ancestors(sets: Sequence[Sequence[str]], threshold: int) -> CostFn:
    """Work of a cube: a row feeds one entry of each grouping set."""
    return CostFn("ancestors", threshold, lambda df: F.count(F.lit(1)) * len(sets))


def by_expr(aggregate: Column, threshold: int, name: str = "custom") -> CostFn:
    return CostFn(name, threshold, lambda df: aggregate.cast("bigint"))


def any_of(*costs: CostFn, scale: int = 1_000_000) -> CostFn:
    """Full when any of ``costs`` is: each is measured in millionths of its threshold."""
    share = lambda df: [F.ceil(c.per_key(df) * scale / c.threshold) for c in costs]
    return CostFn("any of " + ", ".join(c.name for c in costs), scale, lambda df: F.greatest(*share(df), F.lit(0)).cast("bigint"))
