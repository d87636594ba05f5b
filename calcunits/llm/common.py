"""Shared helpers of the training-data operators: durable cuts, hashing and connected components."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from contextvars import ContextVar
from weakref import WeakKeyDictionary

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BLANKS = r"[\x20\x09-\x0D]+"
#: Whether the files of an action's shuffles go when it ends; may be set at any time.
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Bytes of an Arrow batch on its way to a worker: by default 10,000 whole texts, twice over while the batch grows. Other queries of
#: the session that are planned meanwhile get smaller batches, too, which changes no result.
_BATCH, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", str(4 << 20)
#: Sides of joins that a cut broadcasts without a hint. Their sizes are of compressed columns, or of rows before an explode: on the driver they are many times as large.
_BROADCAST, BROADCAST_BYTES = ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"), 256 << 10
#: Whether operators are fused to one method. A selective join on long conditions is then one endless loop, which the JVM may never compile; a condition by itself is compiled soon.
_FUSED = "spark.sql.codegen.wholeStage"
#: Paths of the tables cut since the innermost ``settled`` began.
_made: ContextVar[list[str] | None] = ContextVar("made", default=None)
#: Path of each table that is cut.
_path_of: WeakKeyDictionary[DataFrame, str] = WeakKeyDictionary()


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors share: ``spark.checkpoint.dir``, or one of the warehouse where that is unset."""
    return (spark.conf.get("spark.checkpoint.dir", None) or f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_calcunits").rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/tables/{name}-{uuid.uuid4().hex}"


def cut(df: DataFrame, name: str, fused: bool = True) -> DataFrame:
    """Writes ``df`` as Parquet in the shared folder and reads it again: later work survives lost executors.

    The table replaces the shuffles that made it, so their files are removed once it is written. Joins that make it broadcast small sides only.
    Without ``fused`` its operators are compiled one by one.
    """
    path = new_path(df.sparkSession, name)
    out = _written(df, path, {} if fused else {_FUSED: "false"})
    _path_of[out] = path
    made = _made.get()
    if made is not None:
        made.append(path)
    return out


def discard(*tables: DataFrame) -> None:
    """Removes cut tables that nothing reads any more."""
    for df in tables:
        _remove(df.sparkSession, _path_of.pop(df))


def _written(df: DataFrame, path: str, more: dict[str, str] | None = None) -> DataFrame:
    conf = df.sparkSession.conf
    most = min(BROADCAST_BYTES, df.sparkSession._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold())
    wanted = {_CLEANUP: "true", _BATCH: BATCH_BYTES} | dict.fromkeys(_BROADCAST, str(most)) | (more or {})
    before = {key: conf.get(key, None) for key in wanted}
    for key, value in wanted.items():
        conf.set(key, value)
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        for key, value in before.items():
            conf.unset(key) if value is None else conf.set(key, value)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settled(spark: SparkSession, name: str, make: Callable[[], DataFrame]) -> DataFrame:
    """Cuts what ``make`` returns, then removes the tables that were cut on the way to it."""
    made: list[str] = []
    outer = _made.set(made)
    try:
        df = make()
        passed = list(made)
    finally:
        _made.reset(outer)
    out = cut(df, name)
    for path in passed:
        _remove(spark, path)
    return out


def _remove(spark: SparkSession, path: str) -> None:
    there = spark._jvm.org.apache.hadoop.fs.Path(path)
    there.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(there, True)


def pass_on(spark: SparkSession, name: str, df: DataFrame, use: Callable[[DataFrame], tuple[DataFrame, ...]]) -> tuple[DataFrame, ...]:
    """What ``use`` makes of the table that ``df`` is cut to; all of it must be cut itself, as the table is removed then."""
    path = new_path(spark, name)
    out = use(_written(df, path))
    _remove(spark, path)
    return out


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _is_forest_of_stars(edges: DataFrame) -> bool:
    """True if every ``hi`` has one ``lo`` and no node is both."""
    ends = edges.select(F.col("hi").alias("n"), F.lit(1).alias("up"), F.lit(0).alias("low")).unionByName(
        edges.select(F.col("lo").alias("n"), F.lit(0).alias("up"), F.lit(1).alias("low"))
    )
    odd = ends.groupBy("n").agg(F.sum("up").alias("up"), F.max("low").alias("low")).where("up > 1 or (up > 0 and low > 0)")
    return odd.limit(1).count() == 0


def components(links: DataFrame, a: str, b: str) -> DataFrame:
    """Connected components by alternating star contraction: (node, root) for each node that has a link.

    The root is the smallest node of the component. Each round is two aggregates that combine before the
    shuffle and two joins whose probe side may be split when a hub makes it uneven; no neighbour list is
    ever gathered. Links with a null end or from a node to itself are ignored; repeated links do no harm.
    """
    edges = cut(
        links.select(F.greatest(a, b).alias("hi"), F.least(a, b).alias("lo")).where(F.col(a).isNotNull() & F.col(b).isNotNull()).where("hi <> lo").distinct(),
        "links",
    )
    while not _is_forest_of_stars(edges):
        both = edges.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(edges.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("hi"), F.col("m").alias("lo")).where("hi <> lo").distinct()
        large = cut(large, "large")
        discard(edges)
        low = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(low, "hi").where("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo")).unionByName(low.select("hi", F.col("m").alias("lo")))
        edges = cut(small.distinct(), "small")
        discard(large)
    return edges.select(F.col("hi").alias("node"), F.col("lo").alias("root")).unionByName(
        edges.select(F.col("lo").alias("node"), F.col("lo").alias("root")).distinct()
    )
