"""Best-fit packing of token sequences: bounded-space online best-fit.

Each task packs the pieces it encodes into a fixed number of open bins. A bitset keyed by free space finds the best
fit; when all bins are open the fullest closes. What tasks leave unfilled is packed once more, bins as items, on rows of
a few numbers, so no text or id ever moves; then no bin closes before its task ends.
"""

from __future__ import annotations

import sys
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import encoder
from .common import cut, table

OPEN_BINS, BINS_PER_TASK = 256, 200_000


class BestFit:
    """Bins of ``capacity``: ``add(size)`` gives (bin number, offset). At most ``open_bins`` are open at a time."""

    def __init__(self, capacity: int, open_bins: int = OPEN_BINS):
        self.capacity, self.most, self.count, self.made = capacity, open_bins, 0, 0
        self.free: dict[int, list[int]] = {}  # free space -> open bins
        self.bits = 0  # bit f: some open bin has f free

    def _take(self, space: int) -> int:
        bins = self.free[space]
        found = bins.pop()
        if not bins:
            del self.free[space]
            self.bits ^= 1 << space
        self.count -= 1
        return found

    def add(self, size: int) -> tuple[int, int]:
        if size > self.capacity:
            raise ValueError(f"an item of {size} does not fit into {self.capacity}")
        if fits := self.bits >> size:
            space = size + (fits & -fits).bit_length() - 1
            bin_ = self._take(space)
        else:
            if self.count >= self.most:
                self._take((self.bits & -self.bits).bit_length() - 1)  # the fullest closes
            space, bin_ = self.capacity, self.made
            self.made += 1
        if left := space - size:
            self.free.setdefault(left, []).append(bin_)
            self.bits |= 1 << left
            self.count += 1
        return bin_, self.capacity - space


def pieces(length: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: whole if it fits, else full ones after a first one that may be shorter."""
    if length <= capacity:
        return [(0, length)]
    first = length % capacity
    starts = ([0] if first else []) + list(range(first, length, capacity))
    return [(s, (first if first and s == 0 else capacity)) for s in starts]


_ROWS = "doc_id long, piece int, start long, length long, ids_crc32 long, bin long, at long"


def _pack(path: str, capacity: int, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        encode, task, fit = encoder(path), TaskContext.get().partitionId() << 32, BestFit(capacity)
        end = np.array([end_id], dtype="<u4")
        for batch in batches:
            rows: list[list] = [[] for _ in range(7)]
            texts, names = batch.column("text"), batch.column("doc_id").to_pylist()
            for i, doc in enumerate(names):
                ids = np.concatenate([encode.ids([texts[i].as_py()])[0], end])
                for k, (start, length) in enumerate(pieces(len(ids), capacity)):
                    bin_, at = fit.add(length)
                    crc = zlib.crc32(ids[start : start + length].tobytes())
                    for column, value in zip(rows, (doc, k, start, length, crc, task + bin_, at), strict=True):
                        column.append(value)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32", "bin", "at"])

    return run


def _merge(capacity: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # all bins stay open: the items of a task are bounded in number
        fit, task = BestFit(capacity, sys.maxsize), TaskContext.get().partitionId()
        for batch in batches:
            bins = batch.column("bin").to_pylist()
            placed = [fit.add(used) for used in batch.column("used").to_pylist()]
            # numbers below zero: never those of a bin that was not merged
            yield pa.RecordBatch.from_arrays(
                [pa.array(bins, pa.int64()), pa.array([-1 - ((task << 32) + b) for b, _ in placed], pa.int64()), pa.array([at for _, at in placed], pa.int64())], ["bin", "merged", "shift"]
            )

    return run


def pack(docs: DataFrame, tokenizer_path: str, capacity: int = 1024, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    A document is its ids and then ``end_id``; null text is empty and has the end id alone. Only documents longer than
    ``capacity`` are cut; the remainder is their first piece. Pieces of a sequence follow each other without a gap. Null
    and repeated ids are packed as rows of their own; an empty table gives an empty result. Other columns are not read.
    """
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    rows = cut(source.mapInArrow(_pack(tokenizer_path, capacity, end_id), _ROWS), "packed")
    loose = rows.groupBy("bin").agg(F.sum("length").alias("used")).where(F.col("used") < capacity)
    loose = cut(loose, "loose-bins")
    tasks = 1 + loose.count() // BINS_PER_TASK
    # largest first inside a task, which is best-fit decreasing
    moved = loose.repartition(tasks, "bin").sortWithinPartitions(F.desc("used"), "bin").mapInArrow(_merge(capacity), "bin long, merged long, shift long")
    moved = cut(moved, "merged-bins")
    out = rows.join(moved, "bin", "left")
    return out.select(
        "doc_id", "piece", "start", "length", "ids_crc32", F.coalesce("merged", "bin").alias("sequence_id"), (F.col("at") + F.coalesce("shift", F.lit(0))).alias("offset")
    )


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from calcunits import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


SQL = None
