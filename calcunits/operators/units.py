"""Calculation units: key-complete, key-range-shaped, cost-bounded, internally sorted sets of rows."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import index as ix
from .cost import CostFn, by_rows

#: Groupings by these and more stay inside the tasks that hold the units.
LOCAL = ("part_id", "unit_id")


@dataclass(frozen=True)
class UnitSpec:
    """``sort_keys`` default to the partition keys; ``cost`` holds the threshold."""

    partition_keys: tuple[str, ...]
    cost: CostFn
    sort_keys: tuple[str, ...] | None = None

    @property
    def sort(self) -> tuple[str, ...]:
        return self.sort_keys or self.partition_keys


@dataclass
class UnitSet:
    """``df`` has ``unit_id`` and ``part_id`` as its last columns; :meth:`placed` puts each unit into one task, sorted."""

    df: DataFrame
    index: ix.UnitIndex
    keys: tuple[str, ...]
    sort: tuple[str, ...]

    def placed(self, *sort: str) -> DataFrame:
        """One Exchange; a task holds whole units, in order of unit and sort keys."""
        return self.df.repartitionById(self.index.parts, F.col("part_id")).sortWithinPartitions("unit_id", *(sort or self.sort))

    def load(self, *unit_ids: int) -> DataFrame:
        return self.df.where(F.col("unit_id").isin(list(unit_ids)))

    def pivot(self, *cols: str) -> DataFrame:
        """Rows with ``run_id``: consecutive rows of a unit that agree on ``cols`` form a run, itself a unit."""
        order = Window.partitionBy("unit_id").orderBy(*cols)
        return self.df.withColumn("run_id", F.dense_rank().over(order).cast("bigint") - 1)


def assign(df: DataFrame, index: ix.UnitIndex, keys: Sequence[str] | None = None, tree: bool | None = None) -> DataFrame:
    out = df.withColumn("unit_id", index.lookup(keys, tree))
    return out.withColumn("part_id", index.part_of(F.col("unit_id")))


def build_units(df: DataFrame, spec: UnitSpec, packing: str = "prefix", parts: int | None = None) -> UnitSet:
    """Unit generation: costs per key, packing of key ranges, index, assignment. Rows move once, when the set is placed.

    ``parts``: tasks that units are dealt to; none: as many as the session shuffles to.
    """
    parts = parts or ix.default_parts(df.sparkSession)
    costs = ix.key_costs(df, spec.partition_keys, spec.cost)
    if packing == "prefix":
        packed = ix.pack_prefix(costs, spec.partition_keys, spec.cost.threshold, parts)
    elif packing == "greedy":
        packed = ix.pack_greedy(costs, spec.partition_keys, spec.cost, parts)
    else:
        raise ValueError(f"unknown packing {packing!r}")
    index = ix.make_index(packed, spec.partition_keys, parts)
    return UnitSet(assign(df, index), index, spec.partition_keys, spec.sort)


def build_units_like(df: DataFrame, index: ix.UnitIndex, keys: Sequence[str] | None = None, sort_keys: Sequence[str] | None = None) -> UnitSet:
    """Generation by another table's index: unit sizes are what the index makes them; rows are streamed, never held."""
    keys = tuple(keys or index.keys)
    return UnitSet(assign(df, index, keys), index, keys, tuple(sort_keys or keys))


def unit_join(a: UnitSet, b: UnitSet, on: Sequence[str], how: str = "inner") -> DataFrame:
    """Joins aligned units: both sides are placed by the index once, the join adds no Exchange."""
    left, right = (x.repartitionById(a.index.parts, F.col("part_id")) for x in (a.df, b.df))
    return left.join(right, [*LOCAL, *on], how)


def balance(index: ix.UnitIndex) -> dict[str, float]:
    """Balance of units: largest cost over the mean, overshoot of the heaviest key, size of the index."""
    cost = [e.cost for e in index.entries] or [0]
    return {"units": len(index.entries), "max_cost": max(cost), "mean_cost": sum(cost) / len(cost), "max_key_cost": max((e.max_key_cost for e in index.entries), default=0)}


def member_units(df: DataFrame, member: str = "member", rows: int = 1000, parts: int | None = None) -> UnitSet:
    return build_units(df, UnitSpec((member,), by_rows(rows)), parts=parts)
