"""Persistent indices by table and key: made at the first run, reused afterwards; units are then made inside the shuffle itself."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import index as ix
from ..operators.runs import runs
from ..operators.units import UnitSpec, assign, build_units


@dataclass
class IndexCatalog:
    spark: SparkSession
    path: str

    def get_or_build(self, name: str, df: DataFrame, spec: UnitSpec, parts: int | None = None) -> ix.UnitIndex:
        parts = parts or ix.default_parts(self.spark)
        where = f"{self.path}/{name}-{'-'.join(spec.partition_keys)}"
        try:
            return ix.UnitIndex.load(self.spark, where, parts)
        except AnalysisException as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
        index = build_units(df, spec, parts=parts).index
        kinds = dict(df.dtypes)
        index.save(self.spark, where, ", ".join(f"`{k}` {kinds[k]}" for k in spec.partition_keys))
        return index


def indexed_shuffle_join(primary: DataFrame, secondary: DataFrame, key: str, index: ix.UnitIndex, values: Sequence[str]) -> DataFrame:
    """(key, n_primary, n_secondary, and Σ of ``values`` of both) per key that is on both sides.

    Both tables go through one Exchange, tagged; in a unit the primary rows come first and are held, the secondary ones are streamed.
    """
    side = lambda df, tag: assign(df.select(key, *values), index, (key,)).withColumn("_tag", F.lit(tag))
    both = side(primary, 0).unionByName(side(secondary, 1))
    placed = both.repartitionById(index.parts, F.col("part_id")).sortWithinPartitions("unit_id", "_tag", key)
    names = [f"{v}_{s}" for s in ("primary", "secondary") for v in values]
    schema = ", ".join([f"`{key}` bigint", "n_primary bigint", "n_secondary bigint", *[f"`{n}` bigint" for n in names]])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        unit, held, out = None, {}, []
        for (u, tag, k), rows in runs(batches, ["unit_id", "_tag", key]):
            if u != unit:
                unit, held = u, {}
            if k is None:
                continue
            sums = [sum(x for x in rows.column(v).to_pylist() if x is not None) for v in values]
            if tag == 0:
                held[k] = (rows.num_rows, sums)
            elif k in held:
                n, first = held[k]
                out.append((k, n, rows.num_rows, *first, *sums))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], [key, "n_primary", "n_secondary", *names])

    return placed.mapInArrow(work, schema)
