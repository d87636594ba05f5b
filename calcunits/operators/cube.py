"""Cube and grouping-set aggregation: additive, and per member (inner aggregate per member, outer across members)."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass
from itertools import combinations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .runs import runs
from .units import UnitSet

Sets = Sequence[Sequence[str]] | None


def grouping_sets(dims: Sequence[str], sets: Sets) -> list[tuple[str, ...]]:
    """The sets to compute: none or an empty list means the full cube, ``[()]`` the grand total. Repeated sets count once."""
    if not sets:
        return [c for n in range(len(dims), -1, -1) for c in combinations(dims, n)]
    return list(dict.fromkeys(tuple(d for d in dims if d in s) for s in sets))


def gid_of(dims: Sequence[str], keep: Sequence[str]) -> int:
    """Bit mask of the dimensions that are aggregated away, the first dimension in the highest bit, as SQL's grouping id."""
    return sum(1 << (len(dims) - 1 - i) for i, d in enumerate(dims) if d not in keep)


def ancestors(dims: Sequence[str], sets: Sequence[Sequence[str]], kinds: dict[str, str]) -> Column:
    """array<struct<dims, gid>>: the grouping keys that a row feeds."""
    rows = []
    for s in sets:
        rows.append(F.struct(*[(F.col(d) if d in s else F.lit(None).cast(kinds[d])).alias(d) for d in dims], F.lit(gid_of(dims, s)).alias("gid")))
    return F.array(*rows)


def expand(df: DataFrame, dims: Sequence[str], sets: Sequence[Sequence[str]], keep: Sequence[str]) -> DataFrame:
    """A row per ancestor; unlike ``GROUPING SETS`` this keeps the partitioning of ``df``."""
    kinds = dict(df.dtypes)
    out = df.select(*keep, F.explode(ancestors(dims, sets, kinds)).alias("_a"))
    return out.select(*keep, *[F.col(f"_a.{d}").alias(d) for d in dims], F.col("_a.gid").alias("gid"))


def with_missing(df: DataFrame, dims: Sequence[str], kinds: dict[str, str]) -> DataFrame:
    """``df`` with null in the dimensions that it lacks."""
    return df.withColumns({d: F.lit(None).cast(kinds[d]) for d in dims if d not in df.columns}) if set(dims) - set(df.columns) else df


@dataclass(frozen=True)
class Additive:
    """``sum``, ``min``, ``max`` or ``count`` of a whole-number column."""

    function: str
    column: str | None = None

    def partial(self) -> Column:
        if self.function == "count":
            return F.count(F.lit(1) if self.column is None else F.col(self.column))
        return {"sum": F.sum, "min": F.min, "max": F.max}[self.function](self.column)

    def merge(self, name: str) -> Column:
        return {"count": F.sum, "sum": F.sum, "min": F.min, "max": F.max}[self.function](name).cast("bigint")


def _with_total(out: DataFrame, dims: Sequence[str], sets: Sequence[Sequence[str]], aggs: dict[str, Additive]) -> DataFrame:
    """The grand total has a row even if the input is empty, as in SQL."""
    if () not in [tuple(s) for s in sets]:
        return out
    spark, kinds = out.sparkSession, dict(out.dtypes)
    zero = spark.range(1).select(*[F.lit(None).cast(kinds[d]).alias(d) for d in dims], F.lit(gid_of(dims, ())).alias("gid"), *[F.lit(0 if a.function == "count" else None).cast("bigint").alias(n) for n, a in aggs.items()])
    return out.unionByName(zero).groupBy(*dims, "gid").agg(*[a.merge(n).alias(n) for n, a in aggs.items()])


def cube_additive(df: DataFrame, dims: Sequence[str], sets: Sets, aggs: dict[str, Additive], form: str = "native", ht_limit: int = 2_000_000) -> DataFrame:
    """dims (null: all), gid and the aggregates. Needs no layout.

    ``native`` aggregates at the finest grain first and feeds ancestors from that; ``stream`` keeps one table of ancestors per task and
    flushes it when it has more than ``ht_limit`` entries, before a final merge.
    """
    sets = grouping_sets(dims, sets)
    if form == "native":
        used = [d for d in dims if any(d in s for s in sets)]
        base = with_missing(df.groupBy(*used).agg(*[a.partial().alias(n) for n, a in aggs.items()]), dims, dict(df.dtypes))
        fed = expand(base, dims, sets, list(aggs))
    else:
        fed = _bounded(df, dims, sets, aggs, ht_limit)
    out = fed.groupBy(*dims, "gid").agg(*[a.merge(n).alias(n) for n, a in aggs.items()])
    return _with_total(out, dims, sets, aggs)


def _bounded(df: DataFrame, dims: Sequence[str], sets: list[tuple[str, ...]], aggs: dict[str, Additive], ht_limit: int) -> DataFrame:
    kinds = dict(df.dtypes)
    schema = ", ".join([f"`{d}` {kinds[d]}" for d in dims] + ["gid int"] + [f"`{n}` bigint" for n in aggs])
    keep = [[d in s for d in dims] for s in sets]
    gids = [gid_of(dims, s) for s in sets]
    fold = {"sum": lambda a, b: a + b, "count": lambda a, b: a + b, "min": min, "max": max}
    kinds_of = [(a.function, a.column) for a in aggs.values()]

    def work(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table: dict[tuple, list] = {}

        def flush() -> pd.DataFrame:
            rows = [(*k, *v) for k, v in table.items()]
            table.clear()
            out = pd.DataFrame(rows, columns=[*dims, "gid", *aggs])
            return out.astype({"gid": "int32"} | {n: "Int64" for n in aggs})

        for pdf in frames:
            keys = list(zip(*[pdf[d].astype(object).where(pdf[d].notna(), None) for d in dims], strict=True)) if dims else [()] * len(pdf)
            values = [[1] * len(pdf) if f == "count" and c is None else [None if pd.isna(x) else int(x) for x in pdf[c]] for f, c in kinds_of]
            for i, key in enumerate(keys):
                row = [(None if v[i] is None else 1) if f == "count" else v[i] for (f, _), v in zip(kinds_of, values, strict=True)]
                for mask, gid in zip(keep, gids, strict=True):
                    at = (*[k if m else None for k, m in zip(key, mask, strict=True)], gid)
                    old = table.get(at)
                    if old is None:
                        table[at] = list(row)
                    else:
                        for j, (f, _) in enumerate(kinds_of):
                            old[j] = row[j] if old[j] is None else old[j] if row[j] is None else fold[f](old[j], row[j])
                if len(table) > ht_limit:
                    yield flush()
        if table:
            yield flush()

    return df.select(*dims, *sorted({a.column for a in aggs.values() if a.column})).mapInPandas(work, schema)


@dataclass(frozen=True)
class AggPair:
    """An aggregate per member and one across members.

    ``inner``: columns over the rows of a member and ancestor; ``outer``: over those per-member values, mergeable by ``merge``; ``finish``: results.
    ``counted``: the one result is the number of members, by this name.
    """

    inner: tuple[tuple[str, Column], ...]
    outer: tuple[tuple[str, Column], ...]
    merge: tuple[tuple[str, str], ...]
    finish: tuple[tuple[str, Column], ...]
    counted: str | None = None


def count_distinct(name: str = "members") -> AggPair:
    return AggPair((), ((name, F.count("member")),), ((name, "sum"),), ((name, F.col(name)),), name)


def moments_of_member_sum(column: str) -> AggPair:
    """Members, mean (in cents) and population variance (in units squared) of the members' sums of cents; squares are exact decimals."""
    x = F.col("_x").cast("decimal(19,0)")
    mean = F.col("_s").cast("double") / F.col("n")
    return AggPair(
        (("_x", F.sum(column)),),
        (("n", F.count("_x")), ("_s", F.sum("_x")), ("_q", F.sum((x * x).cast("decimal(38,0)")))),
        (("n", "sum"), ("_s", "sum"), ("_q", "sum")),
        (("n", F.col("n")), ("mean", F.round(mean, 6)), ("variance", F.round((F.col("_q").cast("double") / F.col("n") - mean * mean) / 10_000, 2))),
    )


def mean_of_member_max(column: str) -> AggPair:
    return AggPair(
        (("_x", F.max(column)),), (("n", F.count("_x")), ("_s", F.sum("_x"))), (("n", "sum"), ("_s", "sum")), (("n", F.col("n")), ("mean_max", F.round(F.col("_s").cast("double") / F.col("n"), 6)))
    )


def sum_of_member_min(column: str) -> AggPair:
    return AggPair((("_x", F.min(column)),), (("total_min", F.sum("_x")),), (("total_min", "sum"),), (("total_min", F.col("total_min")),))


def frequent_members(at_least: int) -> AggPair:
    """Members and how many of them have ``at_least`` rows."""
    return AggPair(
        (("_c", F.count(F.lit(1))),),
        (("members", F.count("member")), ("frequent", F.sum((F.col("_c") >= at_least).cast("bigint")))),
        (("members", "sum"), ("frequent", "sum")),
        (("members", F.col("members")), ("frequent", F.col("frequent"))),
    )


def _merged(partials: DataFrame, by: Sequence[str], pair: AggPair) -> DataFrame:
    out = partials.groupBy(*by).agg(*[getattr(F, how)(n).alias(n) for n, how in pair.merge])
    finish = [(c.cast("bigint") if how == "sum" and str(c) == str(F.col(n)) else c).alias(n) for (n, c), how in zip(pair.finish, [dict(pair.merge).get(n) for n, _ in pair.finish], strict=True)]
    return out.select(*by, *finish)


def per_member_partials(placed: DataFrame, dims: Sequence[str], sets: Sequence[Sequence[str]], pair: AggPair, by: Sequence[str] = (), measure: Sequence[str] = ()) -> DataFrame:
    """Outer partials by (by, dims, gid): the inner aggregate is local to the units that ``placed`` holds."""
    held = [c for c in ("part_id", "unit_id", "member") if c in placed.columns]
    if not pair.inner:  # only which members there are counts: rows that repeat all dimensions feed ancestors once
        used = [d for d in dims if any(d in s for s in sets)]
        placed = with_missing(placed.select(*held, *by, *used).distinct(), dims, dict(placed.dtypes))
    local = expand(placed, dims, sets, [*held, *by, *measure])
    keys = [*held, *by, *dims, "gid"]
    inner = local.groupBy(*keys).agg(*[c.alias(n) for n, c in pair.inner]) if pair.inner else local.select(*keys).distinct()
    return inner.groupBy(*by, *dims, "gid").agg(*[c.alias(n) for n, c in pair.outer])


def cube_per_member(us: UnitSet, dims: Sequence[str], sets: Sets, pair: AggPair, measure: Sequence[str] = (), form: str = "native", ht_limit: int = 2_000_000) -> DataFrame:
    """dims, gid and the results of ``pair`` over members. Units must be partitioned on ``member`` (or on member dimensions).

    One Exchange places the units, one merges the outer partials. ``stream`` (distinct counts) walks the sorted runs of members with
    one bounded table per task and flushes only between members.
    """
    if us.keys != ("member",) and "member_dims" not in us.keys:
        raise ValueError("per-member aggregates need units on the member")
    sets = grouping_sets(dims, sets)
    if form == "stream":
        return _member_runs(us, dims, sets, ht_limit)
    placed = us.df.repartitionById(us.index.parts, F.col("part_id"))
    return _merged(per_member_partials(placed, dims, sets, pair, measure=measure), [*dims, "gid"], pair)


def _member_runs(us: UnitSet, dims: Sequence[str], sets: list[tuple[str, ...]], ht_limit: int) -> DataFrame:
    kinds = dict(us.df.dtypes)
    schema = ", ".join([f"`{d}` {kinds[d]}" for d in dims] + ["gid int", "members bigint"])
    keep, gids = [[d in s for d in dims] for s in sets], [gid_of(dims, s) for s in sets]

    def work(batches):
        import pyarrow as pa

        table: dict[tuple, int] = {}

        def flush():
            cols = list(zip(*[(*k, v) for k, v in table.items()], strict=True))
            table.clear()
            return pa.RecordBatch.from_arrays([pa.array(c) if i < len(dims) else pa.array(c, pa.int32() if i == len(dims) else pa.int64()) for i, c in enumerate(cols)], [*dims, "gid", "members"]).cast(target)

        target = None
        for key, rows in runs(batches, ["unit_id", "member"]):
            if target is None:
                target = pa.schema([*(rows.schema.field(d) for d in dims), pa.field("gid", pa.int32()), pa.field("members", pa.int64())])
            # inner: an ancestor is seen once per member
            distinct = set(zip(*[rows.column(d).to_pylist() for d in dims], strict=True)) if dims else {()}
            seen = {(*[k if m else None for k, m in zip(row, mask, strict=True)], gid) for row in distinct for mask, gid in zip(keep, gids, strict=True)}
            for at in seen:
                table[at] = table.get(at, 0) + (key[1] is not None)
            if len(table) > ht_limit:
                yield flush()
        if table:
            yield flush()

    rows = us.df.select("unit_id", "part_id", "member", *dims).repartitionById(us.index.parts, F.col("part_id")).sortWithinPartitions("unit_id", "member").drop("part_id")
    return rows.mapInArrow(work, schema).groupBy(*dims, "gid").agg(F.sum("members").alias("members"))


def distinct_by_sort(df: DataFrame, keys: Sequence[str], measure: str) -> DataFrame:
    """Rows and distinct measures per group from sorted runs: a value counts where it differs from the one before; no set is kept."""
    from pyspark.sql import Window

    before = F.lag(measure).over(Window.partitionBy(*keys).orderBy(measure))
    first = F.col(measure).isNotNull() & ~F.col(measure).eqNullSafe(before)
    return df.select(*keys, first.cast("bigint").alias("_first")).groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.sum("_first").alias("users"))
