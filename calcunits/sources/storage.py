"""Stored units: a few Parquet files whose rows are ordered by unit, with the unit index beside them; deltas and consolidation."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import index as ix
from ..operators.units import UnitSet, build_units_like


@dataclass
class Stored:
    """``path/data/delta=<name>`` holds unit-ordered rows, ``path/index`` the frozen index. The consolidated rows are delta ``base``."""

    spark: SparkSession
    path: str
    index: ix.UnitIndex
    keys: tuple[str, ...]
    sort: tuple[str, ...]
    bucketed: str | None = None

    def rows(self, *deltas: str) -> DataFrame:
        df = self.spark.read.parquet(f"{self.path}/data")
        return df.where(F.col("delta").isin(list(deltas))) if deltas else df

    def load(self, *unit_ids: int) -> DataFrame:
        """Rows of single units: row groups of other units are skipped by their least and greatest unit."""
        return self.rows().where(F.col("unit_id").isin(list(unit_ids))).drop("delta")

    def between(self, lo: tuple | None, hi: tuple | None) -> DataFrame:
        """Rows of the units that may hold keys from ``lo`` to ``hi``, found through the index."""
        return self.load(*self.index.prune(lo, hi))

    def merged(self) -> UnitSet:
        """One logical unit from the large stored one and the small ones of the deltas, in sort order once placed."""
        return UnitSet(self.rows().drop("delta"), self.index, self.keys, self.sort)

    def placed(self) -> DataFrame:
        """The stored rows, each task's own files: units are bucketed by task, so Spark knows the placement and adds no Exchange."""
        return self.spark.table(self.bucketed) if self.bucketed else self.rows("base").drop("delta")

    def append_delta(self, day: DataFrame, name: str) -> None:
        """Organises new rows by the index that exists; only they are shuffled. Writing a name again replaces it."""
        _write(build_units_like(day, self.index, self.keys, self.sort), f"{self.path}/data/delta={name}")

    def consolidate(self, path: str) -> Stored:
        """All deltas folded into ``base`` of a new store under the same index; the old one can then be dropped."""
        return write_units(self.merged(), path)


def _write(us: UnitSet, path: str, files: int | None = None) -> None:
    placed = us.df.repartitionById(files or us.index.parts, F.col("part_id")).sortWithinPartitions("unit_id", *us.sort)
    placed.write.mode("overwrite").option("parquet.block.size", 32 << 20).parquet(path)


def write_units(us: UnitSet, path: str, files: int | None = None) -> Stored:
    """Many units to a file, a file per task; never a file per unit."""
    spark = us.df.sparkSession
    _write(us, f"{path}/data/delta=base", files)
    kinds = dict(us.df.dtypes)
    us.index.save(spark, f"{path}/index", ", ".join(f"`{k}` {kinds[k]}" for k in us.index.keys))
    return Stored(spark, path, us.index, us.keys, us.sort)


def write_bucketed(us: UnitSet, path: str) -> Stored:
    """Units as a bucketed table at ``path``: a bucket, one file, for each task, its rows in order of unit and sort keys.

    A join of two such tables of one index loads each unit by its number on both sides: no rows move. The table's name is made from the path.
    """
    spark = us.df.sparkSession
    name = "units_" + hashlib.md5(path.encode()).hexdigest()
    parts = us.index.parts
    rows = us.df.repartition(parts, "part_id")
    rows.write.mode("overwrite").option("path", path).bucketBy(parts, "part_id").sortBy("unit_id", *us.sort).saveAsTable(name)
    return Stored(spark, path, us.index, us.keys, us.sort, name)


def stored_join(a: Stored, b: Stored, on: tuple[str, ...] | list[str], how: str = "inner") -> DataFrame:
    """Joins stored units of one index without a shuffle: each task reads its own bucket of either table."""
    if a.index.bounds != b.index.bounds or a.index.parts != b.index.parts:
        raise ValueError("the units were made by different indices")
    # the bucket key by itself decides the task; the hash join keeps it as the only key that must be dealt
    left, right = a.placed(), b.placed()
    same = [F.col(f"l.{c}") == F.col(f"r.{c}") for c in ("part_id", "unit_id", *on)]
    cond = same[0]
    for c in same[1:]:
        cond = cond & c
    joined = left.alias("l").join(right.alias("r"), cond, how)
    return joined.select("l.*", *[F.col(f"r.{c}") for c in right.columns if c not in ("part_id", "unit_id", *on)])


def read_units(spark: SparkSession, path: str, sort: tuple[str, ...] | None = None, parts: int | None = None) -> Stored:
    index = ix.UnitIndex.load(spark, f"{path}/index", parts or ix.default_parts(spark))
    return Stored(spark, path, index, index.keys, sort or index.keys)
