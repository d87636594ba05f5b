"""The ways that the methods are compared with. Each returns the columns of the method it mirrors."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .cube import Additive, Sets, cube_additive, expand, gid_of, grouping_sets
from .index import freeze, scratch
from .mesh import Aggs


def _sides(a: DataFrame, b: DataFrame, on, prefix_a, prefix_b, aggs: Aggs) -> tuple[DataFrame, DataFrame]:
    """What a join needs of its sides."""
    values = lambda side: [F.col(c).cast("bigint").alias(f"_{side}_{c}") for c in sorted({c for _, s, c in aggs.values() if s == side})]
    return a.select(*on, *prefix_a, *values("a")), b.select(*on, *prefix_b, *values("b"))


def _joined(a: DataFrame, b: DataFrame, on, prefix_a, prefix_b, aggs: Aggs, hint: str | None = None) -> DataFrame:
    left, right = _sides(a, b, on, prefix_a, prefix_b, aggs)
    return left.join(right.hint(hint) if hint else right, list(on))


def _grouped(joined: DataFrame, by: Sequence[str], aggs: Aggs) -> DataFrame:
    make = {"count": lambda c: F.count(F.lit(1)), "sum": F.sum, "min": F.min, "max": F.max}
    return joined.groupBy(*by).agg(*[make[f](f"_{s}_{c}").alias(n) for n, (f, s, c) in aggs.items()])


def materialized_join_group(a: DataFrame, b: DataFrame, on, prefix_a, prefix_b, aggs: Aggs) -> DataFrame:
    """Shuffle join, all joined rows written and read again, second shuffle on the group keys."""
    rows, path = _joined(a, b, on, prefix_a, prefix_b, aggs, "merge"), scratch(a.sparkSession, "joined")
    rows.write.parquet(path)
    again = a.sparkSession.read.schema(rows.schema).parquet(path)
    by = [*prefix_a, *prefix_b]
    return _grouped(again.repartition(*[F.col(c) for c in by]), by, aggs)


def partial_hash(a: DataFrame, b: DataFrame, on, prefix_a, prefix_b, aggs: Aggs) -> DataFrame:
    """Partial hash aggregation after the join: Spark's own plan."""
    return _grouped(_joined(a, b, on, prefix_a, prefix_b, aggs), [*prefix_a, *prefix_b], aggs)


def merge_style(a: DataFrame, b: DataFrame, on, prefix_a, prefix_b, aggs: Aggs) -> DataFrame:
    """Merge join, joined rows sorted by the group keys, aggregates at the ends of runs."""
    by = [*prefix_a, *prefix_b]
    rows = _joined(a, b, on, prefix_a, prefix_b, aggs, "merge")
    w = Window.partitionBy(*by).orderBy(*on)
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    make = {"count": lambda c: F.count(F.lit(1)), "sum": F.sum, "min": F.min, "max": F.max}
    cols = {n: make[f](f"_{s}_{c}").over(whole) for n, (f, s, c) in aggs.items()}
    return rows.withColumns(cols | {"_first": F.row_number().over(w)}).where("_first = 1").select(*by, *aggs)


def hash_style(a: DataFrame, b: DataFrame, on, prefix_a, prefix_b, aggs: Aggs) -> DataFrame:
    return _grouped(_joined(a, b, on, prefix_a, prefix_b, aggs, "shuffle_hash"), [*prefix_a, *prefix_b], aggs)


def replicated(a: DataFrame, b: DataFrame, on, prefix_a, prefix_b, aggs: Aggs, most_rows: int = 1_000_000) -> DataFrame:
    """Map-side join of a side that is proven small; of a larger one, slices that are small are sent one after the other."""
    if b.limit(most_rows + 1).count() > most_rows:
        return _replicated_slices(a, b, on, prefix_a, prefix_b, aggs, most_rows)
    return _grouped(_joined(a, b, on, prefix_a, prefix_b, aggs, "broadcast"), [*prefix_a, *prefix_b], aggs)


def _replicated_slices(a: DataFrame, b: DataFrame, on, prefix_a, prefix_b, aggs: Aggs, most_rows: int) -> DataFrame:
    """Both sides are stored by slices of the key, so that each row of ``a`` is read once; a slice that one key makes large is sent in turns.

    A slice is joined and grouped before the next one is sent: the driver holds one at a time.
    """
    spark, by = a.sparkSession, [*prefix_a, *prefix_b]
    left, right = _sides(a, b, on, prefix_a, prefix_b, aggs)
    right = freeze(right.withColumn("_n", F.monotonically_increasing_id()), "replicated")
    at_once = max(1, most_rows // 2)
    slices = -(-right.count() // at_once)

    def stored(df: DataFrame) -> DataFrame:
        path = scratch(spark, "slices")
        df = df.withColumn("_slice", F.pmod(F.xxhash64(*on), F.lit(slices)).cast("int"))
        df.write.partitionBy("_slice").parquet(path)
        return spark.read.schema(df.schema).parquet(path)

    left, right, parts = stored(left), stored(right), scratch(spark, "replicated-parts")
    # a row a slice comes to the driver
    for row in right.groupBy("_slice").agg(F.count(F.lit(1)).alias("n")).collect():
        one = left.where(F.col("_slice") == row["_slice"]).drop("_slice")
        turns = 1 if row["n"] <= most_rows else -(-row["n"] // at_once)
        for turn in range(turns):
            sent = right.where((F.col("_slice") == row["_slice"]) & (F.pmod(F.xxhash64("_n"), F.lit(turns)) == turn)).drop("_slice", "_n")
            _grouped(one.join(F.broadcast(sent), list(on)), by, aggs).write.mode("append").parquet(parts)
    merge = {"count": F.sum, "sum": F.sum, "min": F.min, "max": F.max}
    found = spark.read.schema(_grouped(left.join(right, list(on)), by, aggs).schema).parquet(parts)
    return found.groupBy(*by).agg(*[merge[f](n).alias(n) for n, (f, _, _) in aggs.items()])


def per_set(df: DataFrame, dims: Sequence[str], sets: Sets, measure: str = "member") -> DataFrame:
    """One flow per grouping set, each reading the input again."""
    kinds, out = dict(df.dtypes), None
    for s in grouping_sets(dims, sets):
        one = df.groupBy(*s).agg(F.count_distinct(measure).alias("members"))
        one = one.select(*[(F.col(d) if d in s else F.lit(None).cast(kinds[d])).alias(d) for d in dims], F.lit(gid_of(dims, s)).alias("gid"), "members")
        out = one if out is None else out.unionByName(one)
    return out


def cube_expand(df: DataFrame, dims: Sequence[str], sets: Sets) -> DataFrame:
    """Every ancestor of every row is shuffled; nothing combines before."""
    rows = expand(df, dims, grouping_sets(dims, sets), ["member"])
    return rows.repartition(*[F.col(c) for c in (*dims, "gid")]).groupBy(*dims, "gid").agg(F.count_distinct("member").alias("members"))


def distinct_set(df: DataFrame, keys: Sequence[str], measure: str) -> DataFrame:
    """A hash set of the measure per group."""
    return df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.size(F.collect_set(measure)).cast("bigint").alias("users"))


def builtin_grouping_sets(df: DataFrame, dims: Sequence[str], sets: Sets) -> DataFrame:
    """Spark's own grouping sets with exact distinct counts."""
    cols = [[F.col(d) for d in s] for s in grouping_sets(dims, sets)]
    return df.groupingSets(cols, *[F.col(d) for d in dims]).agg(F.grouping_id().cast("int").alias("gid"), F.count_distinct("member").alias("members")).select(*dims, "gid", "members")


def hash_skew(df: DataFrame, keys: Sequence[str], parts: int) -> DataFrame:
    """Rows of each task when they are dealt by the hash of ``keys``: (p, n)."""
    return df.groupBy(F.pmod(F.hash(*keys), F.lit(parts)).alias("p")).agg(F.count(F.lit(1)).alias("n"))


def file_per_key(df: DataFrame, key: str, path: str) -> DataFrame:
    """A folder with its own file for each key value: what units avoid when there are many. Returns (key, files) as they lie there."""
    df.repartition(F.col(key)).write.mode("overwrite").partitionBy(key).parquet(path)
    again = df.sparkSession.read.parquet(path).select(key, F.input_file_name().alias("file"))
    return again.groupBy(key).agg(F.count(F.lit(1)).alias("rows"), F.count_distinct("file").alias("files"))


def member_layout_keys(df: DataFrame, dims: Sequence[str], sets: Sets, index) -> DataFrame:
    """Grouping keys that each task meets when units know the member only: member dimensions are spread over all tasks. (part_id, keys)."""
    placed = df.withColumn("unit_id", index.lookup(["member"])).withColumn("part_id", index.part_of(F.col("unit_id")))
    return expand(placed, dims, grouping_sets(dims, sets), ["part_id"]).distinct().groupBy("part_id").agg(F.count(F.lit(1)).alias("keys"))


def bounded_partial(df: DataFrame, dims: Sequence[str], sets: Sets, aggs: dict[str, Additive], limit: int) -> DataFrame:
    """Partial hash aggregation whose table is flushed at ``limit`` entries: the smaller the table, the more rows are merged."""
    return cube_additive(df, dims, sets, aggs, "stream", limit)


def daily_regeneration(days: Sequence[DataFrame], make) -> DataFrame:
    """Units made anew from all rows on each day, as one does without deltas: ``make`` builds and stores the units of a table, the last ones count."""
    so_far, stored = None, None
    for day in days:
        so_far = day if so_far is None else so_far.unionByName(day)
        stored = make(so_far)
    return stored


def skew_of(df: DataFrame, keys: Sequence[str], parts: int) -> float:
    """Rows of the fullest task over the mean when rows are dealt by the hash of ``keys``."""
    row = hash_skew(df, keys, parts).agg(F.max("n").alias("m"), F.sum("n").alias("s")).first()
    return row["m"] * parts / row["s"] if row["s"] else 0.0


__all__ = ["Additive", "bounded_partial", "daily_regeneration", "file_per_key", "hash_skew", "member_layout_keys", "builtin_grouping_sets", "cube_additive", "cube_expand", "distinct_set", "hash_style", "materialized_join_group", "merge_style", "partial_hash", "per_set", "replicated", "skew_of"]
