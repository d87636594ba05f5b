"""Base tables and the relations derived from them. Money is turned into whole cents before it is summed."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def cents(value: str) -> Column:
    return F.round(F.col(value) * 100).cast("bigint")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def members(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per member with its single-valued dimensions."""
    nation = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("nation"), F.col("n_regionkey").alias("region"))
    c = table(spark, sf_dir, "customer").select(
        F.col("c_custkey").alias("member"),
        F.col("c_mktsegment").alias("segment"),
        F.col("c_nationkey").alias("nation"),
        F.floor((F.col("c_acctbal") + 1000) / 1100).cast("int").alias("band"),
        (F.col("c_acctbal") < 0).alias("negative"),
    )
    return c.join(nation, "nation").select("member", "segment", "nation", "region", "band", "negative")


def views(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as page views: many rows per member, with context dimensions."""
    k = F.get_json_object("props", "$.k").cast("int")
    return table(spark, sf_dir, "events").select(
        F.col("user_id").alias("member"), F.col("event_type").alias("etype"), k.alias("k"), (k % 10).alias("k10"), F.to_date("ts").alias("day"), cents("value").alias("cents")
    )


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with their dimensions; the member is the customer of the order."""
    o = table(spark, sf_dir, "orders").select(
        F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("member"), F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status"), F.year("o_orderdate").alias("oyear")
    )
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_regionkey").alias("sregion"))
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey").join(n, "s_nationkey")
    p = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.col("p_type").alias("ptype"))
    li = table(spark, sf_dir, "lineitem").select(
        "l_orderkey", "l_partkey", "l_suppkey", F.col("l_returnflag").alias("returnflag"), F.col("l_linestatus").alias("linestatus"), F.col("l_linenumber").alias("linenumber"), cents("l_extendedprice").alias("cents")
    )
    rows = li.join(o, "l_orderkey").join(p, "l_partkey").join(s, "l_suppkey").join(members(spark, sf_dir).select("member", "segment", "nation", "region"), "member")
    return rows.select("member", "segment", "nation", "region", "priority", "status", "returnflag", "linestatus", "linenumber", "ptype", "oyear", "sregion", "cents")


def metric_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Metric values per member and day."""
    return views(spark, sf_dir).groupBy(F.col("etype").alias("metric"), "member", "day").agg(F.sum("cents").alias("cents"))


def assignment(spark: SparkSession, sf_dir: str, multi: bool = False) -> DataFrame:
    """Exposures of members to variants of experiments per day. ``multi``: members see several variants of a test."""
    v = views(spark, sf_dir).join(members(spark, sf_dir).select("member", "segment"), "member")
    test = F.col("k") % 4
    treated = F.floor(F.col("k") / 4) % 8 == 0 if multi else (F.col("member") + test) % 2 == 0
    return v.select(
        F.concat(F.lit("exp"), test.cast("string")).alias("experiment"), "segment", F.when(treated, "treatment").otherwise("control").alias("variant"), "member", "day"
    ).distinct()


def ranges(spark: SparkSession) -> DataFrame:
    """Date ranges of the experiments: four starts a week apart, lengths of one and two weeks."""
    first = F.to_date(F.lit("2024-01-01"))
    r = spark.range(4).select(F.concat(F.lit("exp"), F.col("id").cast("string")).alias("experiment"))
    w = spark.range(4).select(F.date_add(first, (F.col("id") * 5).cast("int")).alias("start"))
    n = spark.range(1, 3).select((F.col("id") * 7).cast("int").alias("days"))
    return r.crossJoin(w).crossJoin(n).select("experiment", "start", F.date_add("start", F.col("days") - 1).alias("end"))


def hot(df: DataFrame, key: str, one_in: int, to: int) -> DataFrame:
    """``df`` with every row whose hash falls into one of ``one_in`` parts moved to one key: skew for tests."""
    return df.withColumn(key, F.when(F.pmod(F.xxhash64(*df.columns), F.lit(one_in)) == 0, F.lit(to)).otherwise(F.col(key)).cast(df.schema[key].dataType))
