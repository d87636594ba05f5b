"""The unit index: a total function from partition keys to units, with one small row per unit."""

from __future__ import annotations

import bisect
import heapq
import uuid
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .cost import CostFn

#: Up to so many units a lookup is an expression of comparisons; beyond it a binary search over Arrow batches.
TREE_UNITS = 128


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the folder that driver and executors share: ``spark.checkpoint.dir``, or one of the warehouse where that is unset."""
    base = spark.conf.get("spark.checkpoint.dir", None) or f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_calcunits"
    return f"{base.rstrip('/')}/units/{name}-{uuid.uuid4().hex}"


def default_parts(spark: SparkSession) -> int:
    """Tasks that units are dealt to: as many as the session shuffles to."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def freeze(df: DataFrame, name: str) -> DataFrame:
    """Writes and rereads: what follows sees the same rows whatever is recomputed."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@dataclass(frozen=True)
class Entry:
    unit_id: int
    lo: tuple
    hi: tuple
    rows: int
    cost: int
    max_key_cost: int
    part_id: int = 0


def _sortable(key: tuple) -> tuple:
    """Nulls first, NaN last."""
    return tuple((False,) if v is None else (True, v != v, float("inf") if v != v else v) for v in key)


def _levels(column: pa.Array) -> list[np.ndarray]:
    """What orders a column of keys, most important first: whether there is a value, whether it is NaN, the value in its own width."""
    there = column.is_valid().to_numpy(zero_copy_only=False)
    kind = column.type
    if pa.types.is_floating(kind):
        value = column.fill_null(0.0).to_numpy(zero_copy_only=False).astype(np.float64)
        odd = np.isnan(value)
        return [there, odd, np.where(odd, np.inf, value)]
    if pa.types.is_integer(kind):
        return [there, column.fill_null(0).to_numpy(zero_copy_only=False)]
    if pa.types.is_boolean(kind):
        return [there, column.fill_null(False).to_numpy(zero_copy_only=False)]
    if pa.types.is_date32(kind):
        return [there, column.cast(pa.int32()).fill_null(0).to_numpy(zero_copy_only=False)]
    if pa.types.is_timestamp(kind):
        return [there, column.cast(pa.int64()).fill_null(0).to_numpy(zero_copy_only=False)]
    values = np.empty(len(column), object)
    values[:] = column.to_pylist()
    values[~there] = b"" if pa.types.is_binary(kind) else "" if pa.types.is_string(kind) or pa.types.is_large_string(kind) else 0
    return [there, values]


def _first_at_least(bounds: list[np.ndarray], keys: list[np.ndarray]) -> np.ndarray:
    """Binary search of all keys at once: the number of the first bound that is not below the key, the last one if all are."""
    last = len(bounds[0]) - 1
    lo, hi = np.zeros(len(keys[0]), np.int64), np.full(len(keys[0]), last)
    for _ in range(last.bit_length()):
        mid = (lo + hi) // 2
        below, equal = np.zeros(len(lo), bool), np.ones(len(lo), bool)  # the bound is below the key; equal so far
        for bound, key in zip(bounds, keys, strict=True):
            at = bound[mid]
            below |= equal & (at < key).astype(bool)
            equal &= (at == key).astype(bool)
        lo, hi = np.where(below, np.minimum(mid + 1, hi), lo), np.where(below, hi, mid)
    return lo


@dataclass
class UnitIndex:
    keys: tuple[str, ...]
    entries: list[Entry]
    parts: int
    bounds: list[tuple] = field(init=False)

    def __post_init__(self):
        self.bounds = [_sortable(e.hi) for e in self.entries]

    def unit_of(self, key: tuple) -> int | None:
        """Unit i owns the keys above the last key of unit i-1 up to its own last key; the first is open below, the last above."""
        if not self.entries:
            return None
        return self.entries[min(bisect.bisect_left(self.bounds, _sortable(key)), len(self.entries) - 1)].unit_id

    def lookup(self, keys: Sequence[str] | None = None, tree: bool | None = None) -> Column:
        """``unit_id`` of the rows of a table that has the columns ``keys``."""
        cols = [F.col(k) for k in keys or self.keys]
        if not self.entries:
            return F.lit(None).cast("bigint")
        if (len(self.entries) <= TREE_UNITS) if tree is None else tree:
            return self._tree(cols, 0, len(self.entries) - 1)
        his, ids = [e.hi for e in self.entries], np.array([e.unit_id for e in self.entries], np.int64)

        @F.arrow_udf("bigint")
        def find(*values: pa.Array) -> pa.Array:
            bounds = [level for i, v in enumerate(values) for level in _levels(pa.array([h[i] for h in his], v.type))]
            return pa.array(ids[_first_at_least(bounds, [level for v in values for level in _levels(v)])])

        return find(*cols)

    def _tree(self, cols: list[Column], a: int, b: int) -> Column:
        if a == b:
            return F.lit(self.entries[a].unit_id).cast("bigint")
        mid = (a + b) // 2
        hi = self.entries[mid].hi
        below = F.lit(True)  # all columns equal
        for c, v in reversed(list(zip(cols, hi, strict=True))):
            if v is None:
                below = c.isNull() & below
            else:
                v = F.lit(v)
                below = c.isNull() | (c < v) | ((c == v) & below)
        return F.when(below, self._tree(cols, a, mid)).otherwise(self._tree(cols, mid + 1, b))

    def part_of(self, unit: Column) -> Column:
        """Task that holds a unit."""
        if not self.entries:
            return F.lit(0)
        ids = [e.unit_id for e in self.entries]
        if ids == list(range(len(ids))):
            parts = F.split(F.lit(",".join(str(e.part_id) for e in self.entries)), ",")
            return parts[unit.cast("int")].cast("int")
        names = F.map_from_arrays(F.split(F.lit(",".join(map(str, ids))), ","), F.split(F.lit(",".join(str(e.part_id) for e in self.entries)), ","))
        return names[unit.cast("string")].cast("int")

    def prune(self, lo: tuple | None, hi: tuple | None) -> list[int]:
        """Units that may hold keys from ``lo`` to ``hi``."""
        a = 0 if lo is None else min(bisect.bisect_left(self.bounds, _sortable(lo)), len(self.entries) - 1)
        b = len(self.entries) - 1 if hi is None else min(bisect.bisect_left(self.bounds, _sortable(hi)), len(self.entries) - 1)
        return [e.unit_id for e in self.entries[a : b + 1]]

    def frame(self, spark: SparkSession, schema: str) -> DataFrame:
        """(unit_id, lo, hi, rows, cost, max_key_cost, part_id); ``schema`` is that of the keys."""
        rows = [(e.unit_id, e.lo, e.hi, e.rows, e.cost, e.max_key_cost, e.part_id) for e in self.entries]
        return spark.createDataFrame(rows, f"unit_id bigint, lo struct<{schema}>, hi struct<{schema}>, rows bigint, cost bigint, max_key_cost bigint, part_id int")

    def save(self, spark: SparkSession, path: str, schema: str) -> None:
        self.frame(spark, schema).coalesce(1).write.mode("overwrite").parquet(path)

    @staticmethod
    def load(spark: SparkSession, path: str, parts: int) -> UnitIndex:
        rows = spark.read.parquet(path).orderBy("unit_id").collect()
        keys = tuple(rows[0]["lo"].asDict()) if rows else ()
        return UnitIndex(keys, [Entry(r["unit_id"], tuple(r["lo"]), tuple(r["hi"]), r["rows"], r["cost"], r["max_key_cost"], r["part_id"]) for r in rows], parts)


def key_costs(df: DataFrame, keys: Sequence[str], cost: CostFn) -> DataFrame:
    """One row per partition key with its rows and cost; combines before the shuffle."""
    return df.groupBy(*keys).agg(F.count(F.lit(1)).alias("_rows"), F.coalesce(cost.per_key(df), F.lit(0)).cast("bigint").alias("_cost"))


def _ordered(costs: DataFrame, keys: Sequence[str], parts: int) -> DataFrame:
    """Key order across range partitions, frozen because range bounds are sampled anew on each run."""
    ranged = costs.repartitionByRange(parts, *[F.asc_nulls_first(k) for k in keys])
    return freeze(ranged.withColumn("_pid", F.spark_partition_id()), "key-costs")


def pack_prefix(costs: DataFrame, keys: Sequence[str], threshold: int, parts: int) -> DataFrame:
    """(keys, _rows, _cost, unit_id): unit = whole part of (cost of all smaller keys) / threshold.

    Two-level prefix sum: running sums inside each range partition, and one offset per partition through the driver.
    """
    ranged = _ordered(costs, keys, parts)
    sums = {r["_pid"]: r["s"] for r in ranged.groupBy("_pid").agg(F.sum("_cost").alias("s")).collect()}
    offset, before = [], 0
    for p in range(parts):
        offset.append(before)
        before += sums.get(p, 0)
    local = F.sum("_cost").over(Window.partitionBy("_pid").orderBy(*[F.asc_nulls_first(k) for k in keys]).rowsBetween(Window.unboundedPreceding, 0))
    start = F.split(F.lit(",".join(map(str, offset))), ",")[F.col("_pid")].cast("bigint")
    return ranged.withColumn("unit_id", F.floor((start + local - F.col("_cost")) / F.lit(threshold)).cast("bigint")).drop("_pid")


def pack_greedy(costs: DataFrame, keys: Sequence[str], cost: CostFn, parts: int) -> DataFrame:
    """Sequential fill inside each range partition; a unit closes once its cost reaches the threshold, or with the partition."""
    schema = f"{', '.join(f'`{f.name}` {f.dataType.simpleString()}' for f in costs.schema.fields)}, unit_id bigint"
    names = list(keys)

    def fill(frames):
        state, unit, pid = 0, None, None
        for pdf in frames:
            out = []
            for p, c in zip(pdf["_pid"], pdf["_cost"], strict=True):
                if pid != p:
                    pid, state, unit = p, 0, int(p) << 32
                out.append(unit)
                state = cost.add(state, int(c))
                if cost.full(state):
                    state, unit = 0, unit + 1
            yield pdf.assign(unit_id=out).drop(columns="_pid")

    ranged = _ordered(costs, keys, parts)
    return ranged.repartitionById(parts, F.col("_pid")).sortWithinPartitions("_pid", *[F.asc_nulls_first(k) for k in names]).mapInPandas(fill, schema)


def make_index(packed: DataFrame, keys: Sequence[str], parts: int) -> UnitIndex:
    """Index of packed keys: as many rows as there are units come to the driver."""
    key = F.struct(*keys)
    rows = (
        packed.groupBy("unit_id")
        .agg(F.min(key).alias("lo"), F.max(key).alias("hi"), F.sum("_rows").alias("rows"), F.sum("_cost").alias("cost"), F.max("_cost").alias("most"))
        .collect()
    )
    rows.sort(key=lambda r: _sortable(tuple(r["hi"])))
    load = [(0, p) for p in range(parts)]
    where: dict[int, int] = {}
    for i in sorted(range(len(rows)), key=lambda i: -rows[i]["cost"]):  # heaviest first to the lightest task
        cost, p = load[0]
        where[i] = p
        heapq.heapreplace(load, (cost + rows[i]["cost"], p))
    return UnitIndex(tuple(keys), [Entry(i, tuple(r["lo"]), tuple(r["hi"]), r["rows"], r["cost"], r["most"], where[i]) for i, r in enumerate(rows)], parts)
