"""Mesh join: joins aligned units and aggregates by prefix keys of both sides while it joins."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .runs import runs
from .units import UnitSet, unit_join

#: Aggregates over joined rows: name -> (function, side, column); side and column are None for a count.
Aggs = dict[str, tuple[str, str | None, str | None]]


def _native(aggs: Aggs) -> list[Column]:
    make = {"count": lambda c: F.count(F.lit(1)), "sum": F.sum, "min": F.min, "max": F.max}
    return [make[f](F.col(f"_{side}_{col}") if col else None).alias(name) for name, (f, side, col) in aggs.items()]


def _merge(aggs: Aggs) -> list[Column]:
    make = {"count": F.sum, "sum": F.sum, "min": F.min, "max": F.max}
    return [make[f](name).cast("bigint").alias(name) for name, (f, _, _) in aggs.items()]


def _side(us: UnitSet, side: str, keys: Sequence[str], prefix: Sequence[str], aggs: Aggs) -> DataFrame:
    values = sorted({c for _, s, c in aggs.values() if s == side})
    return us.df.select("unit_id", "part_id", *keys, *prefix, *[F.col(c).cast("bigint").alias(f"_{side}_{c}") for c in values])


def mesh_join(a: UnitSet, b: UnitSet, on: Sequence[str], prefix_a: Sequence[str], prefix_b: Sequence[str]) -> DataFrame:
    """Joined rows, in each unit in the order of prefix keys of A, prefix keys of B, join key."""
    rows = unit_join(a, UnitSet(b.df, b.index, b.keys, b.sort), on)
    return rows.sortWithinPartitions("unit_id", *prefix_a, *prefix_b, *on)


def mesh_aggregate(
    a: UnitSet, b: UnitSet, on: Sequence[str], prefix_a: Sequence[str], prefix_b: Sequence[str], aggs: Aggs, form: str = "native", max_chunk_rows: int | None = None
) -> DataFrame:
    """Aggregates of A joined with B by (prefix_a, prefix_b).

    ``native``: join of aligned units with partial aggregation in the same stage. ``stream``: a unit of A in memory, the unit of B
    streamed run by run (``max_chunk_rows`` bounds a piece of a run); the aggregate of a pair of runs needs no table.
    ``factorized``: both sides are reduced to (unit, prefix, key) first, where the aggregate allows it. Null keys never match.
    """
    left, right = _side(a, "a", on, prefix_a, aggs), _side(b, "b", on, prefix_b, aggs)
    if form == "native":
        joined = unit_join(UnitSet(left, a.index, a.keys, a.sort), UnitSet(right, b.index, b.keys, b.sort), on)
        return joined.groupBy(*prefix_a, *prefix_b).agg(*_native(aggs))
    if form == "factorized":
        return _factorized(a, b, left, right, on, prefix_a, prefix_b, aggs)
    if form != "stream":
        raise ValueError(f"unknown form {form!r}")
    return _stream(a, left, right, on, prefix_a, prefix_b, aggs, max_chunk_rows)


def _factorized(a: UnitSet, b: UnitSet, left: DataFrame, right: DataFrame, on, prefix_a, prefix_b, aggs: Aggs) -> DataFrame:
    def reduced(df: DataFrame, side: str, prefix) -> DataFrame:
        make = {"sum": F.sum, "min": F.min, "max": F.max}
        own = [make[f](f"_{s}_{c}").alias(f"_{f}_{s}_{c}") for f, s, c in sorted({v for v in aggs.values() if v[1] == side})]
        return df.groupBy("unit_id", "part_id", *prefix, *on).agg(F.count(F.lit(1)).alias(f"_n_{side}"), *own)

    x, y = reduced(left, "a", prefix_a), reduced(right, "b", prefix_b)
    joined = unit_join(UnitSet(x, a.index, a.keys, a.sort), UnitSet(y, b.index, b.keys, b.sort), on)
    out = []
    for name, (f, s, c) in aggs.items():
        other = "b" if s == "a" else "a"
        value = F.col(f"_{f}_{s}_{c}") if c else None
        out.append({"count": lambda: F.sum(F.col("_n_a") * F.col("_n_b")), "sum": lambda: F.sum(value * F.col(f"_n_{other}")), "min": lambda: F.min(value), "max": lambda: F.max(value)}[f]().alias(name))  # noqa: B023
    return joined.groupBy(*prefix_a, *prefix_b).agg(*out)


class _Block:
    """A run reduced to its distinct join keys: rows; and of each value how many are there, sums, least and greatest. Nulls count in none of them."""

    def __init__(self, rows: pa.Table, on: Sequence[str], values: Sequence[str]):
        keys = list(zip(*[rows.column(k).to_pylist() for k in on], strict=True))
        at: dict[tuple, int] = {}
        inverse = np.array([at.setdefault(k, len(at)) for k in keys], dtype=np.int64)
        self.at = {k: i for k, i in at.items() if None not in k}
        self.n = np.bincount(inverse, minlength=len(at))
        self.count, self.sum, self.min, self.max = {}, {}, {}, {}
        for v in values:
            column = rows.column(v)
            there = column.is_valid().to_numpy().astype(bool)
            x, where = column.drop_null().to_numpy().astype(np.int64), inverse[there]
            self.count[v] = np.bincount(where, minlength=len(at))
            self.sum[v] = np.zeros(len(at), np.int64)
            np.add.at(self.sum[v], where, x)
            self.min[v], self.max[v] = np.full(len(at), np.iinfo(np.int64).max), np.full(len(at), np.iinfo(np.int64).min)
            np.minimum.at(self.min[v], where, x)
            np.maximum.at(self.max[v], where, x)


def _stream(a: UnitSet, left: DataFrame, right: DataFrame, on, prefix_a, prefix_b, aggs: Aggs, max_chunk_rows: int | None) -> DataFrame:
    va, vb = [c for c in left.columns if c.startswith("_a_")], [c for c in right.columns if c.startswith("_b_")]
    ga, gb = [f"_ga{i}" for i in range(len(prefix_a))], [f"_gb{i}" for i in range(len(prefix_b))]
    kinds = {c: t for df in (left, right) for c, t in df.dtypes}

    def side(df: DataFrame, tag: int, own, names, other, other_names, values, other_values) -> DataFrame:
        return df.select(
            "unit_id", "part_id", F.lit(tag).alias("_tag"), *on, *[F.col(c).alias(n) for c, n in zip(own, names, strict=True)],
            *[F.lit(None).cast(kinds[c]).alias(n) for c, n in zip(other, other_names, strict=True)], *values, *[F.lit(None).cast("bigint").alias(v) for v in other_values],
        )

    both = side(left, 0, prefix_a, ga, prefix_b, gb, va, vb).unionByName(side(right, 1, prefix_b, gb, prefix_a, ga, vb, va))
    placed = both.repartitionById(a.index.parts, F.col("part_id")).sortWithinPartitions("unit_id", "_tag", *ga, *gb, *on)
    schema = ", ".join([f"`{c}` {kinds[c]}" for c in (*prefix_a, *prefix_b)] + [f"`{n}` bigint" for n in aggs])
    keys, names = list(on), list(aggs)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unit, held = None, []
        out: list[tuple] = []
        for key, rows in runs(batches, ["unit_id", "_tag", *ga, *gb], keys, max_chunk_rows):
            if key[0] != unit:
                unit, held = key[0], []
            mine = key[2 : 2 + len(ga)] if key[1] == 0 else key[2 + len(ga) :]
            block = _Block(rows, keys, va if key[1] == 0 else vb)
            if key[1] == 0:
                held.append((mine, block))
                continue
            for g1, first in held:  # from the start again for each run of B
                small, large = (first, block) if len(first.at) <= len(block.at) else (block, first)
                common = [k for k in small.at if k in large.at]
                if not common:
                    continue
                i, j = np.array([first.at[k] for k in common]), np.array([block.at[k] for k in common])
                result = []
                for f, s, c in aggs.values():
                    if f == "count":
                        result.append(int((first.n[i] * block.n[j]).sum()))
                        continue
                    own, at, times = (first, i, block.n[j]) if s == "a" else (block, j, first.n[i])
                    name = f"_{s}_{c}"
                    some = own.count[name][at] > 0
                    x = getattr(own, f)[name][at][some]
                    result.append(int({"sum": lambda: (x * times[some]).sum(), "min": x.min, "max": x.max}[f]()) if len(x) else None)  # noqa: B023
                out.append((*g1, *mine, *result))
            if len(out) > 10_000:
                yield _rows(out, both_types, names)
                out = []
        if out:
            yield _rows(out, both_types, names)

    both_types = [(c, to_arrow_type(df.schema[c].dataType)) for df, own in ((left, prefix_a), (right, prefix_b)) for c in own]
    return placed.mapInArrow(work, schema).groupBy(*prefix_a, *prefix_b).agg(*_merge(aggs))


def _rows(out: list[tuple], keys: list[tuple[str, pa.DataType]], names: list[str]) -> pa.RecordBatch:
    columns = list(zip(*out, strict=True))
    kinds = [t for _, t in keys] + [pa.int64()] * len(names)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], [c for c, _ in keys] + names)
