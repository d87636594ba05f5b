"""A part of the registered queries against their SQL, and what no SQL can say: counts of keys, plans, streams."""

import glob
import os

import duckdb
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from calcunits import measures, workloads
from calcunits.operators import baselines as B
from calcunits.operators import cube as K
from calcunits.operators import experiments as E
from calcunits.operators import member_sets
from calcunits.operators import units as U
from calcunits.plans import planner as P
from calcunits.sources import tables as T
from calcunits.sources.storage import write_units
from calcunits.streaming.delta import append_stream

SF = "/root/testdata/sf0.001"
SOME = ["units_prefix", "units_by_index", "w1_mesh", "mesh_join_agg", "w3_sets", "w5_table1", "w6_staged", "w10_eight", "ab_mean_var", "ab_mean_var_prefix", "persistent_index_join", "incr_merged", "base_merge", "join_range", "join_asof", "session"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        c.sql(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return c


def _plain(v):
    return round(v, 4) if isinstance(v, float) else v


@pytest.mark.parametrize("name", SOME)
def test_against_sql(spark, duck, name):
    df = workloads.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    want = duck.sql(workloads.SQL[name])
    at = [want.columns.index(c) for c in cols]
    a = sorted((tuple(_plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    assert a == sorted((tuple(_plain(r[i]) for i in at) for r in want.fetchall()), key=repr)


NEW = ["mesh_load", "stored_units_join", "strategy_run_auto", "strategy_run_prefix", "strategy_run_staged", "strategy_prefix_variance", "strategy_join_members", "w11_cube_d8", "ab_z", "ab_multi_keep", "ab_multi_drop", "ab_multi_only",
       "base_bounded_hash", "base_file_per_key", "base_daily_regeneration", "base_member_layout", "drill_growth", "w15_pages", "w15_benchmark"]


@pytest.mark.parametrize("name", NEW)
def test_later_queries_against_sql(spark, duck, name):
    test_against_sql(spark, duck, name)


def test_stored_units_join_without_a_shuffle(spark):
    """Only the merge of the result moves rows."""
    assert measures.exchanges(workloads.mesh_load(spark, SF)) == 1


def test_counters_of_a_run(spark):
    took = measures.measured(spark, lambda: spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count().collect())
    assert took.jobs >= 1 and took.tasks >= 1 and took.shuffle_records > 0 and took.shuffle_bytes > 0 and took.task_seconds >= 0


@pytest.mark.parametrize("name", ["mesh_join_rows", "join_full"])
def test_whole_tables_against_sql(spark, duck, name):
    test_against_sql(spark, duck, name)


def test_whole_tables_reach_the_joins(spark):
    views = T.views(spark, SF).select("member").distinct().join(T.star(spark, SF).select("member").distinct(), "member")
    assert workloads.QUERIES["mesh_join_rows"](spark, SF).select("member").distinct().count() == views.count()
    full = workloads.QUERIES["join_full"](spark, SF)
    assert full.where("doc_id is null").count() and full.where("user_id is null").count() and full.where("doc_id = user_id").count()


def test_replicated_side_of_any_size(spark):
    """A side above the limit is joined whole, also if one key has most of its rows."""
    a = spark.range(3000).selectExpr("id % 100 as member", "id % 3 as x", "id as v")
    b = spark.range(5000).selectExpr("if(id % 2 = 0, 7, id % 120) as member", "id % 5 as y", "id * 2 as w")
    aggs = {"n": ("count", None, None), "s": ("sum", "a", "v"), "lo": ("min", "b", "w"), "hi": ("max", "b", "w")}
    want, got = (sorted(map(tuple, f(a, b, ["member"], ["x"], ["y"], aggs, *more).collect())) for f, more in ((B.partial_hash, ()), (B.replicated, (1000,))))
    assert got == want and len(got) == 15


def test_staged_cube_makes_no_row_per_context_ancestor(spark):
    """Only the counts of the first stage are expanded, by member dimensions."""
    cube = P.staged_cube(workloads._member_dim_units(spark, SF), ["segment", "region"], ["priority", "returnflag"], None, K.count_distinct())
    plan = measures.plan_text(cube)
    assert plan.count("explode(") <= 1 and "MapInArrow" in plan


@pytest.mark.parametrize("chunk, room", [(7, 1 << 62), (50, 3000), (7, 20)])
def test_member_sets_equal_sql(spark, duck, monkeypatch, chunk, room):
    """Null members and values, members longer than a chunk, numbers without room for all digits."""
    monkeypatch.setattr(member_sets, "CHUNK", chunk)
    monkeypatch.setattr(member_sets, "_ROOM", room)
    rows = [(None if k % 11 == 0 else 1 if k % 3 == 0 else k % 17, "ab"[k % 2], None if k % 5 == 0 else k % 4, k % 13, k % 7 < 3) for k in range(400)]
    sets = [("x", "y", "z"), ("x", "z"), ("z",), ("y",), ()]
    batches = pa.Table.from_pylist([dict(zip(["member", "g", "x", "y", "z"], r, strict=True)) for r in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0))]).to_batches(max_chunksize=9)
    dims = ["x", "y", "z"]
    parts = [b for c in member_sets._whole_members(iter(batches), chunk) for b in member_sets._counted(c, ["g"], dims, [tuple(dims.index(d) for d in s) for s in sets], range(5), "n")]
    got = pa.Table.from_batches(parts).group_by(["g", *dims, "gid"]).aggregate([("n", "sum")]).to_pylist()
    want = {}
    for m, g, *v in rows:
        for gid, s in enumerate(sets):
            want.setdefault((g, *[v[dims.index(d)] if d in s else None for d in dims], gid), set()).update({m} - {None})
    assert {(r["g"], r["x"], r["y"], r["z"], r["gid"]): r["n_sum"] for r in got} == {k: len(v) for k, v in want.items()}


def test_fewer_keys_shuffled_than_a_row_per_ancestor(spark):
    star = T.star(spark, SF).select("member", "segment", "region", "priority", "returnflag")
    us = P.partition_on_member_dims(star, ["segment", "region"])
    assert measures.shuffled_keys(us, ["segment", "region", "priority", "returnflag"], None) < measures.ancestor_rows(star, ["segment", "region", "priority", "returnflag"], None) / 10


def test_aligned_join_adds_no_exchange(spark):
    a = U.member_units(T.star(spark, SF).select("member", "returnflag"))
    b = U.build_units_like(T.views(spark, SF).select("member", "etype"), a.index, ["member"])
    own = [measures.exchanges(x.df) for x in (a, b)]
    assert measures.exchanges(U.unit_join(a, b, ["member"])) == sum(own) + 2


def test_daily_roll_up_of_variance_is_wrong(spark):
    data = (T.metric_day(spark, SF), T.assignment(spark, SF), T.ranges(spark))
    right = E.experiment_stats(*data).agg(F.sum("variance")).first()[0]
    assert abs(E.daily_rollup_variance(*data).agg(F.sum("variance")).first()[0] - right) > 0.01 * abs(right)


def test_exposed_members_count_for_every_metric(spark):
    one = spark.sql("select 'e' as experiment, 's' as segment, 'v' as variant, 1L as member, date'2024-01-01' as day")
    span = spark.sql("select 'e' as experiment, date'2024-01-01' as start, date'2024-01-07' as end")
    metrics = spark.range(100_500).selectExpr("cast(id as string) as metric", "id % 2 + 1 as member", "date'2024-01-02' as day", "id as cents")
    got = E.experiment_stats(metrics, one, span, denominator="exposed").agg(F.count("*"), F.sum("n"), F.sum("total")).first()
    assert tuple(got) == (100_500, 100_500, sum(range(0, 100_500, 2)))


def test_stream_of_deltas_is_idempotent(spark, tmp_path):
    v = T.views(spark, SF).select("member", "etype", "day")
    store = write_units(U.member_units(v.where("day < date'2024-01-20'"), rows=100), f"file://{tmp_path}/units")
    late = v.where("day >= date'2024-01-20'")
    late.write.parquet(f"file://{tmp_path}/in")
    stream = spark.readStream.schema(late.schema).parquet(f"file://{tmp_path}/in")
    for k in range(2):  # the second start has another checkpoint: the same batch is written again
        q = append_stream(stream, store, f"file://{tmp_path}/check{k}", "late").trigger(availableNow=True).start()
        q.awaitTermination()
    assert store.rows().count() == v.count()
    q = append_stream(stream, store, f"file://{tmp_path}/check9", "other").trigger(availableNow=True).start()
    q.awaitTermination()
    assert store.rows().count() == v.count() + late.count()
