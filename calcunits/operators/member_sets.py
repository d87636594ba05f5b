"""Distinct members of many grouping sets at once: each set is found from a larger one by dropping digits of sorted whole numbers.

A row of a chunk of whole members is one number: the member, then a digit per dimension. A set keeps some digits; its distinct numbers are
those of a set that holds it, without a digit and without repetitions. So no row is made per ancestor, and a chunk leaves its task as counts.
"""

from __future__ import annotations

import re
from collections.abc import Iterator, Sequence
from math import prod

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from .runs import changes

#: Rows of a chunk, as far as members allow it.
CHUNK = 1 << 19
#: Numbers stay below.
_ROOM = 1 << 62
_PLAIN = re.compile(r"string|boolean|tinyint|smallint|int|bigint|date|decimal.*|timestamp.*")


def codable(df: DataFrame, cols: Sequence[str]) -> bool:
    """True if values of the columns are equal in Arrow as they are in SQL."""
    kinds = dict(df.dtypes)
    return all(_PLAIN.fullmatch(kinds[c]) for c in cols)


def member_sets(rows: DataFrame, by: Sequence[str], dims: Sequence[str], sets: Sequence[tuple[str, ...]], gids: Sequence[int], name: str) -> DataFrame:
    """(by, dims, gid, name): distinct members per ``by`` and grouping key, in parts that are to be added up.

    ``rows``: tasks that hold whole members in order of ``member``. Members that are null count nothing, but their keys have rows.
    """
    kinds = rows.schema
    schema = T.StructType([*[T.StructField(c, kinds[c].dataType) for c in (*by, *dims)], T.StructField("gid", T.IntegerType()), T.StructField(name, T.LongType())])
    keep = [tuple(dims.index(d) for d in s) for s in sets]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk in _whole_members(batches, CHUNK):
            yield from _counted(chunk, [*by], [*dims], keep, gids, name)

    return rows.select("member", *by, *dims).mapInArrow(work, schema)


def _whole_members(batches: Iterator[pa.RecordBatch], most: int) -> Iterator[pa.Table]:
    """Tables of about ``most`` rows that end with a member."""
    held: list[pa.RecordBatch] = []
    n, limit = 0, most
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n >= limit:
            rows = pa.Table.from_batches(held)
            end = int(np.flatnonzero(changes(rows, ["member"]))[-1])
            if end:
                yield rows.slice(0, end)
                held = rows.slice(end).to_batches()
            n -= end
            # a long member is looked through again when it has doubled
            limit = max(most, 2 * n)
    if n:
        yield pa.Table.from_batches(held)


def _tree(keep: list[tuple[int, ...]], cards: list[int]) -> dict[int, list[int]]:
    """Sets by the set that they are found from, the one with the fewest possible keys; -1: all dimensions."""
    size = [prod(cards[d] for d in s) for s in keep]
    children: dict[int, list[int]] = {}
    for i, s in enumerate(keep):
        above = [j for j, t in enumerate(keep) if len(t) > len(s) and set(s) <= set(t)]
        children.setdefault(min(above, key=lambda j: (size[j], len(keep[j])), default=-1), []).append(i)
    return children


def _distinct(numbers: np.ndarray, ordered: bool = False) -> np.ndarray:
    numbers = numbers if ordered else np.sort(numbers)
    first = np.ones(len(numbers), bool)
    np.not_equal(numbers[1:], numbers[:-1], out=first[1:])
    return numbers[first]


def _counted(chunk: pa.Table, by: list[str], dims: list[str], keep: list[tuple[int, ...]], gids: Sequence[int], name: str) -> Iterator[pa.RecordBatch]:
    edge = changes(chunk, ["member"])
    member = np.cumsum(edge) - 1
    names = [*by, *dims]
    coded = [pc.dictionary_encode(chunk.column(c).combine_chunks(), null_encoding="encode") for c in names]
    coded = [c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in coded]
    values = [c.dictionary for c in coded]
    cards = [len(v) for v in values]
    members = int(member[-1]) + 1
    if members * prod(cards) >= _ROOM:
        if members > 1:
            half = int(np.flatnonzero(edge)[members // 2])
            yield from _counted(chunk.slice(0, half), by, dims, keep, gids, name)
            yield from _counted(chunk.slice(half), by, dims, keep, gids, name)
        else:
            yield from _of_one_member(chunk, by, dims, keep, gids, name)
        return
    numbers = member.astype(np.int64)
    for c, card in zip(coded, cards, strict=True):
        numbers = numbers * card + c.indices.to_numpy()
    nobody = chunk.column("member")[0].as_py() is None  # nulls come first
    k = len(by)
    children = _tree(keep, cards[k:])

    def visit(node: int, have: tuple[int, ...], numbers: np.ndarray) -> Iterator[pa.RecordBatch]:
        if node >= 0:
            yield _keys(numbers, have, node)
        for child in children.get(node, []):
            digits, fewer = have, numbers
            for d in reversed([d for d in have if d not in keep[child]]):
                low = prod(cards[k + x] for x in digits[digits.index(d) + 1 :])
                fewer = fewer // cards[k + d] if low == 1 else fewer // (cards[k + d] * low) * low + fewer % low
                ordered = low == 1
                digits = tuple(x for x in digits if x != d)
                fewer = _distinct(fewer, ordered)
            yield from visit(child, digits, fewer)

    def _keys(numbers: np.ndarray, have: tuple[int, ...], node: int) -> pa.RecordBatch:
        used = [*range(k), *[k + d for d in have]]
        span = prod(cards[c] for c in used)
        key = numbers % span
        of_nobody = key[: np.searchsorted(numbers, span)] if nobody else key[:0]
        if span <= 4 * len(key) + 1024:
            count = np.bincount(key, minlength=span)
            found = np.flatnonzero(count)
            count = count[found]
        else:
            found, count = np.unique(key, return_counts=True)
        count[np.searchsorted(found, of_nobody)] -= 1
        out, rest = {}, found
        for c in reversed(used):
            out[c] = values[c].take(pa.array(rest % cards[c]))
            rest = rest // cards[c]
        arrays = [out[c] if c in out else pa.nulls(len(found), values[c].type) for c in range(len(names))]
        return pa.RecordBatch.from_arrays([*arrays, pa.array(np.full(len(found), gids[node], np.int32)), pa.array(count.astype(np.int64))], [*names, "gid", name])

    yield from visit(-1, tuple(range(len(dims))), _distinct(numbers))


def _of_one_member(chunk: pa.Table, by: list[str], dims: list[str], keep: list[tuple[int, ...]], gids: Sequence[int], name: str) -> Iterator[pa.RecordBatch]:
    """A member whose dimensions have too many values for one number."""
    one = int(chunk.column("member")[0].as_py() is not None)
    for s, gid in zip(keep, gids, strict=True):
        used = [*by, *[dims[d] for d in s]]
        found = chunk.select(used).group_by(used).aggregate([]).select(used) if used else chunk.slice(0, 1).select([])
        n = found.num_rows if used else 1
        arrays = [found.column(c).combine_chunks() if c in used else pa.nulls(n, chunk.schema.field(c).type) for c in (*by, *dims)]
        yield pa.RecordBatch.from_arrays([*arrays, pa.array(np.full(n, gid, np.int32)), pa.array(np.full(n, one, np.int64))], [*by, *dims, "gid", name])
