"""Cost model and strategies: prefix promotion, partitioning on member dimensions, staging of the cube."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from functools import reduce
from math import prod

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.cost import CostFn, by_rows
from ..operators.cube import AggPair, Sets, _merged, cube_per_member, expand, gid_of, grouping_sets, per_member_partials
from ..operators.index import freeze
from ..operators.member_sets import codable, member_sets
from ..operators.units import LOCAL, UnitSet, UnitSpec, assign, build_units, build_units_like, unit_join


#: Up to so many combinations of member dimensions are sent to all tasks with their units.
FEW_KEYS = 10_000


class PlanError(ValueError):
    """A strategy that would give wrong results."""


@dataclass(frozen=True)
class Estimate:
    """Keys in the hash table of a task, and keys that it shuffles."""

    ht: int
    shuffled: int


def keys_of(gs: Sequence[str], cards: dict[str, int]) -> int:
    return prod(cards[d] for d in gs)


def promote_common(sets: Sequence[Sequence[str]]) -> tuple[str, ...]:
    """Dimensions in every set: they can be prefix keys of the mesh join."""
    return tuple(d for d in dict.fromkeys(d for s in sets for d in s) if all(d in s for s in sets))


def estimate(sets: Sequence[Sequence[str]], cards: dict[str, int], strategy: str = "native", member_dims: Sequence[str] = (), units: int = 1) -> Estimate:
    """``native``, ``prefix``, ``member`` (dims of members spread over ``units``) or ``staged`` (context cube per member combination)."""
    total = sum(keys_of(s, cards) for s in sets)
    if strategy == "native":
        return Estimate(total, total)
    if strategy == "prefix":
        common = promote_common(sets)
        return Estimate(sum(keys_of([d for d in s if d not in common], cards) for s in sets), total)
    combos = max(1, keys_of(member_dims, cards))
    if strategy == "member":
        part = lambda s: -(-keys_of([d for d in s if d in member_dims], cards) // units) * keys_of([d for d in s if d not in member_dims], cards)
        return Estimate(sum(map(part, sets)), sum(map(part, sets)))
    if strategy == "staged":
        context = {tuple(d for d in s if d not in member_dims) for s in sets}
        own = sum(keys_of(c, cards) for c in context)
        return Estimate(own, own * -(-combos // units))
    raise PlanError(f"unknown strategy {strategy!r}")


def member_combinations(sets: Sequence[Sequence[str]], cards: dict[str, int], member_dims: Sequence[str]) -> int:
    """Combinations of member dimensions that a task sees before partitioning on them, over the sets that have some."""
    return sum(keys_of([d for d in s if d in member_dims], cards) for s in sets if any(d in member_dims for d in s))


def choose(sets: Sequence[Sequence[str]], cards: dict[str, int], limit: int, member_dims: Sequence[str] = (), units: int = 1) -> str:
    """The first strategy whose table fits, else the one with the smallest table."""
    options = ["native", *(["prefix"] if promote_common(sets) else []), *(["member", "staged"] if member_dims else [])]
    cost = {s: estimate(sets, cards, s, member_dims, units).ht for s in options}
    return next((s for s in options if cost[s] <= limit), min(options, key=cost.__getitem__))


def cardinalities(df: DataFrame, dims: Sequence[str], exact: bool = True) -> dict[str, int]:
    f = F.count_distinct if exact else F.approx_count_distinct
    row = df.agg(*[f(d).alias(d) for d in dims]).first()
    return {d: int(row[d]) for d in dims}


def check_member_dims(df: DataFrame, member_dims: Sequence[str]) -> None:
    """A member has one value in each of its dimensions; anything else would count it in several units."""
    combos = df.select("member", *member_dims).distinct()
    if combos.groupBy("member").agg(F.count(F.lit(1)).alias("c")).where("c > 1").limit(1).count():
        raise PlanError(f"some member has several values of {', '.join(member_dims)}: partitioning on them would split members")


def partition_on_member_dims(fact: DataFrame, member_dims: Sequence[str], cost: CostFn | None = None, parts: int | None = None, check: bool = True) -> UnitSet:
    """Units on the member dimensions of a fact table that holds them: members are disjoint between units."""
    if check:
        check_member_dims(fact, member_dims)
    us = build_units(fact, UnitSpec(tuple(member_dims), cost or by_rows(2000), (*member_dims, "member")), parts=parts)
    keys = freeze(assign(fact.select(*member_dims).distinct().toDF(*[f"_k_{d}" for d in member_dims]), us.index, [f"_k_{d}" for d in member_dims]), "member-dims")
    df = us.df
    if keys.limit(FEW_KEYS + 1).count() <= FEW_KEYS:
        # a unit is searched once a key, not once a row
        same = [F.col(d).eqNullSafe(F.col(f"_k_{d}")) for d in member_dims]
        df = fact.join(F.broadcast(keys), reduce(Column.__and__, same)).select(*fact.columns, "unit_id", "part_id")
    return UnitSet(df, us.index, ("member_dims", *member_dims), us.sort)


def run_cube(fact: DataFrame, dims: Sequence[str], sets: Sets, pair: AggPair, cards: dict[str, int], limit: int, member_dims: Sequence[str] = (), units: int = 1, strategy: str = "auto", measure: Sequence[str] = ()) -> DataFrame:
    """Per-member grouping sets of ``fact`` (member, dims, measure) by the strategy that is named, or by the one that :func:`choose` takes.

    ``native``: units on the member. ``prefix``: units on the member, each common dimension is a key of the partial aggregation. ``member``: units on the
    member dimensions. ``staged``: those, in two stages. All give the same rows; they differ in how many keys a task holds.
    """
    sets = grouping_sets(dims, sets)
    if strategy == "auto":
        strategy = choose(sets, cards, limit, member_dims, units)
    if strategy in ("native", "prefix"):
        us = build_units(fact.select("member", *dims, *measure), UnitSpec(("member",), by_rows(2000)))
        if strategy == "native":
            return cube_per_member(us, dims, sets, pair, measure)
        return promoted_cube(us, dims, sets, pair, measure)
    if strategy not in ("member", "staged"):
        raise PlanError(f"unknown strategy {strategy!r}")
    us = partition_on_member_dims(fact.select("member", *dims, *measure), member_dims)
    if strategy == "member":
        return cube_per_member(us, dims, sets, pair, measure)
    return staged_cube(us, member_dims, [d for d in dims if d not in member_dims], sets, pair, measure)


def promoted_cube(us: UnitSet, dims: Sequence[str], sets: Sets, pair: AggPair, measure: Sequence[str] = ()) -> DataFrame:
    """Grouping sets that share dimensions: a unit's rows are sorted by the shared ones, and each run of them is a cube of the rest.

    The shared dimensions are the leading keys of every aggregate, over rows that are sorted by them: Spark's sort-based aggregate then holds one
    group at a time, and the table of a run is keyed on the rest alone. One Exchange places the units, one merges.
    """
    sets = grouping_sets(dims, sets)
    common = promote_common(sets)
    if not common:
        raise PlanError("the grouping sets share no dimension")
    rest = [d for d in dims if d not in common]
    inner_sets = [tuple(d for d in s if d not in common) for s in sets]
    placed = us.df.repartitionById(us.index.parts, F.col("part_id")).sortWithinPartitions("unit_id", *common)
    partial = per_member_partials(placed, rest, inner_sets, pair, common, measure)
    # the mask of the rest gets the places of the shared dimensions, which no set aggregates away
    names = [n for n, _ in pair.merge]
    gid = F.lit(None).cast("int")
    for s, short in zip(sets, inner_sets, strict=True):
        gid = F.when(F.col("gid") == gid_of(rest, short), F.lit(gid_of(dims, s))).otherwise(gid)
    return _merged(partial.select(*dims, gid.alias("gid"), *names), [*dims, "gid"], pair)


def join_members(members: DataFrame, fact: DataFrame, keep: Sequence[str], cost: CostFn, parts: int | None = None) -> DataFrame:
    """Fact rows with the dimensions ``keep`` of their members, through aligned units of both tables."""
    a = build_units(members.select("member", *keep), UnitSpec(("member",), cost), parts=parts)
    b = build_units_like(fact, a.index, ("member",))
    return unit_join(a, b, ["member"]).drop("unit_id", "part_id")


def staged_cube(us: UnitSet, mdims: Sequence[str], cdims: Sequence[str], sets: Sets, pair: AggPair, measure: Sequence[str] = ()) -> DataFrame:
    """The cube in two stages: context dimensions per finest member combination inside units, member dimensions over that output.

    For a list of sets, only the member subsets that occur with a context subset are fed.
    """
    dims = [*mdims, *cdims]
    sets = grouping_sets(dims, sets)
    wanted: dict[tuple, list[tuple]] = {}
    for s in sets:
        wanted.setdefault(tuple(d for d in cdims if d in s), []).append(tuple(d for d in mdims if d in s))
    placed = us.df.repartitionById(us.index.parts, F.col("part_id"))
    # member dimensions get other names while the context dimensions are cubed
    renamed = placed.select(*LOCAL, "member", *[F.col(d).alias(f"_m_{d}") for d in mdims], *cdims, *measure)
    first = _context_stage(renamed, mdims, cdims, list(wanted), pair, measure)
    kinds = dict(first.dtypes)
    rows = []
    for c, subsets in wanted.items():
        here = F.array(*[F.struct(*[(F.col(f"_m_{d}") if d in m else F.lit(None).cast(kinds[f"_m_{d}"])).alias(d) for d in mdims], F.lit(gid_of(dims, (*m, *c))).alias("gid")) for m in subsets])
        rows.append((gid_of(cdims, c), here))
    up = F.lit(None)
    for gid, here in rows:
        up = F.when(F.col("gid") == gid, here).otherwise(up)
    values = [n for n, _ in pair.merge]
    second = first.select(*cdims, *values, F.explode(up).alias("_a")).select(*[F.col(f"_a.{d}").alias(d) for d in mdims], *cdims, F.col("_a.gid").alias("gid"), *values)
    return _merged(second, [*dims, "gid"], pair)


def _context_stage(renamed: DataFrame, mdims: Sequence[str], cdims: Sequence[str], subsets: list[tuple], pair: AggPair, measure: Sequence[str]) -> DataFrame:
    """Grouped by unit throughout: nothing is shuffled."""
    by = [f"_m_{d}" for d in mdims]
    if pair.counted and codable(renamed, [*by, *cdims]):
        return member_sets(renamed.sortWithinPartitions("member"), by, cdims, subsets, [gid_of(cdims, s) for s in subsets], pair.counted)
    if not pair.inner:
        renamed = renamed.select(*LOCAL, "member", *by, *cdims).distinct()
    local = expand(renamed, cdims, subsets, [*LOCAL, "member", *by, *measure])
    keys = [*LOCAL, "member", *by, *cdims, "gid"]
    inner = local.groupBy(*keys).agg(*[c.alias(n) for n, c in pair.inner]) if pair.inner else local.select(*keys).distinct()
    return inner.groupBy(*LOCAL, *by, *cdims, "gid").agg(*[c.alias(n) for n, c in pair.outer])
