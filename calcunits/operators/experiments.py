"""Experiment analysis: metrics joined with assignments over date ranges, mean and variance of member totals, lift and significance."""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations
from math import erfc, sqrt

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from .cost import by_rows
from .cube import expand
from .joins import interval_join
from .units import LOCAL, UnitSpec, build_units, build_units_like, unit_join

RANGE = ["experiment", "start", "end"]
GROUP = ["experiment", "segment", "variant", "start", "end"]
#: More distinct metrics than these are not broadcast.
BROADCAST_METRICS = 100_000


def _exposures(assignments: DataFrame, ranges: DataFrame, multi: str, extra: Sequence[str] = ()) -> DataFrame:
    """Distinct (experiment, segment, variant, member, range): exposed on some day of the range."""
    if multi not in ("keep", "drop", "only"):
        raise ValueError(f"unknown treatment of several variants: {multi!r}")
    rows = interval_join(assignments, "day", ranges, "start", "end", ["experiment"]).select(*GROUP, "member", *extra).distinct()
    if multi == "keep":
        return rows
    several = F.size(F.collect_set("variant").over(Window.partitionBy("experiment", "start", "end", "member"))) > 1
    return rows.withColumn("_several", several).where(F.col("_several") if multi == "only" else ~F.col("_several")).drop("_several")


def member_totals(metrics: DataFrame, assignments: DataFrame, ranges: DataFrame, match: str = "range", multi: str = "keep", extra: Sequence[str] = (), prefix_sums: bool = False, parts: int | None = None) -> DataFrame:
    """Total of each metric per exposed member and range: (GROUP, metric, member, total).

    Metrics and exposures are aligned by units on the member, so each total is local to a unit; the ranges, a few thousand, are joined first.
    ``match="range"`` counts the range's metric rows of a member exposed in it; ``same_day`` only those of days of exposure.
    """
    us = build_units(metrics, UnitSpec(("member",), by_rows(2000)), parts=parts)
    if match == "same_day":
        days = interval_join(assignments, "day", ranges, "start", "end", ["experiment"]).select(*GROUP, "member", *extra, "day").distinct()
        if multi != "keep":
            days = days.join(_exposures(assignments, ranges, multi).select(*GROUP, "member"), [*GROUP, "member"], "left_semi")
        joined = unit_join(us, build_units_like(days, us.index, ("member",)), ["member", "day"])
        return joined.groupBy(*LOCAL, "member", *GROUP, *extra, "metric").agg(F.sum("cents").alias("total"))
    exposed = build_units_like(_exposures(assignments, ranges, multi, extra), us.index, ("member",))
    if prefix_sums:
        return _by_running_sums(us, exposed, extra)
    joined = unit_join(us, exposed, ["member"]).where(F.col("day").between(F.col("start"), F.col("end")))
    return joined.groupBy(*LOCAL, "member", *GROUP, *extra, "metric").agg(F.sum("cents").alias("total"))


def _by_running_sums(us, exposed, extra: Sequence[str]) -> DataFrame:
    """A range as the difference of two running totals of the member's days: rows grow with days plus ranges, not with their product."""
    w = Window.partitionBy(*LOCAL, "member", "metric").orderBy("day")
    running = us.df.groupBy(*LOCAL, "member", "metric", "day").agg(F.sum("cents").alias("cents")).withColumn("upto", F.sum("cents").over(w)).withColumn("seen", F.count(F.lit(1)).over(w))
    # a member's running totals as one short sorted list: one entry per day it was active
    lists = running.groupBy(*LOCAL, "member", "metric").agg(F.sort_array(F.collect_list(F.struct("day", "upto", "seen"))).alias("runs"))
    from .units import UnitSet

    joined = unit_join(UnitSet(lists, us.index, us.keys, us.sort), exposed, ["member"])

    # one pass over the list: the last entries before the range and inside it
    nothing = F.struct(F.lit(0).cast("long").alias("upto"), F.lit(0).cast("long").alias("seen"))
    start = F.struct(nothing.alias("lo"), nothing.alias("hi"))

    def step(seen: Column, r: Column) -> Column:
        here = F.struct(r["upto"].alias("upto"), r["seen"].alias("seen"))
        return F.struct(F.when(r["day"] < F.col("start"), here).otherwise(seen["lo"]).alias("lo"), F.when(r["day"] <= F.col("end"), here).otherwise(seen["hi"]).alias("hi"))

    joined = joined.withColumn("_ends", F.aggregate("runs", start, step))
    total, seen = F.col("_ends.hi.upto") - F.col("_ends.lo.upto"), F.col("_ends.hi.seen") - F.col("_ends.lo.seen")
    return joined.select(*LOCAL, "member", *GROUP, *extra, "metric", total.alias("total"), seen.alias("_seen")).where("_seen > 0").drop("_seen")


def _moments(totals: DataFrame, by: Sequence[str]) -> DataFrame:
    x = F.col("total").cast("decimal(19,0)")
    sums = totals.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.sum("total").alias("s"), F.sum((x * x).cast("decimal(38,0)")).alias("q"))
    mean = F.col("s").cast("double") / F.col("n")
    return sums.select(*by, "n", F.col("s").cast("bigint").alias("total"), F.round(mean, 6).alias("mean"), F.round((F.col("q").cast("double") / F.col("n") - mean * mean) / 10_000, 2).alias("variance"), F.col("q").cast("double").alias("_q"))


def experiment_stats(metrics: DataFrame, assignments: DataFrame, ranges: DataFrame, match: str = "range", denominator: str = "joined", multi: str = "keep", prefix_sums: bool = False) -> DataFrame:
    """(GROUP, metric, n, total, mean, variance): squares of member totals per range, not of days.

    ``denominator="exposed"`` counts exposed members without a metric row as zero.
    """
    totals = member_totals(metrics, assignments, ranges, match, multi, prefix_sums=prefix_sums)
    if denominator == "exposed":
        exposed = _exposures(assignments, ranges, multi)
        names = metrics.select("metric").distinct()
        few = names.limit(BROADCAST_METRICS + 1).count() <= BROADCAST_METRICS
        all_ = exposed.join(F.broadcast(names) if few else names, how="cross")
        totals = all_.join(totals.drop(*LOCAL), [*GROUP, "metric", "member"], "left").withColumn("total", F.coalesce("total", F.lit(0)))
    return _moments(totals, [*GROUP, "metric"]).drop("_q")


def daily_rollup_variance(metrics: DataFrame, assignments: DataFrame, ranges: DataFrame) -> DataFrame:
    """Negative control: squares of daily values rolled up. Wrong on purpose."""
    totals = interval_join(_exposures(assignments, ranges, "keep").join(metrics, "member").where(F.col("day").between(F.col("start"), F.col("end"))).select(*GROUP, "metric", "member", "day", F.col("cents").alias("total")), "day", ranges.select(*RANGE).withColumnsRenamed({"start": "_s", "end": "_e"}), "_s", "_e", ["experiment"]).where("start = _s and end = _e").drop("_s", "_e")
    return _moments(totals, [*GROUP, "metric"]).drop("_q")


@F.pandas_udf(DoubleType())
def two_sided(z: pd.Series) -> pd.Series:
    """Probability of a standard normal value as far from zero as ``z``."""
    return z.map(lambda v: None if v is None or v != v else erfc(abs(v) / sqrt(2)))


def experiment_lift(metrics: DataFrame, assignments: DataFrame, ranges: DataFrame, control: str = "control", match: str = "range", multi: str = "keep") -> DataFrame:
    """(experiment, segment, metric, start, end, variant, mean_c, mean_v, lift, z, p) of each variant against ``control``.

    ``multi``: members exposed to several variants in a range count in each (``keep``), in none (``drop``), or are all that counts (``only``).
    """
    by = [*GROUP, "metric"]
    m = _moments(member_totals(metrics, assignments, ranges, match, multi), by)
    sample = F.when(F.col("n") > 1, (F.col("_q") - F.col("total").cast("double") * F.col("total") / F.col("n")) / (F.col("n") - 1))
    m = m.withColumn("se2", sample / F.col("n")).withColumn("m", F.col("total").cast("double") / F.col("n"))
    key = ["experiment", "segment", "start", "end", "metric"]
    c = m.where(F.col("variant") == control).select(*key, F.col("m").alias("mc"), F.col("se2").alias("cc"))
    v = m.where(F.col("variant") != control).select(*key, "variant", F.col("m").alias("mv"), F.col("se2").alias("vv"))
    z = F.try_divide(F.col("mv") - F.col("mc"), F.sqrt(F.col("vv") + F.col("cc")))
    out = v.join(c, key).select(*key, "variant", F.round("mc", 6).alias("mean_c"), F.round("mv", 6).alias("mean_v"), F.round(F.try_divide(F.col("mv") - F.col("mc"), F.col("mc")), 6).alias("lift"), z.alias("_z"))
    return out.withColumn("z", F.round("_z", 6)).withColumn("p", F.round(two_sided("_z"), 6)).drop("_z")


def experiment_drill(metrics: DataFrame, assignments: DataFrame, ranges: DataFrame, members: DataFrame, dims: Sequence[str], levels: int) -> DataFrame:
    """Statistics by experiment, variant, range and metric for each combination of ``levels`` member dimensions: (…, dims, gid, n, total, mean, variance)."""
    sets = list(combinations(dims, levels))
    own = assignments.drop("segment").join(members.select("member", F.lit("all").alias("segment")), "member")
    totals = member_totals(metrics, own, ranges).drop("segment").join(members.select("member", *dims), "member")
    by = ["experiment", "variant", "start", "end", "metric"]
    fed = expand(totals, dims, sets, [*by, "member", "total"])
    return _moments(fed, [*by, *dims, "gid"]).drop("_q")
