"""Invariants of units, indices, runs and the forms of mesh and cube on small frames."""

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from calcunits.operators import cost as C
from calcunits.operators import cube as K
from calcunits.operators import mesh as M
from calcunits.operators import units as U
from calcunits.operators.runs import runs
from calcunits.plans import planner as P
from calcunits.plans.jobs import JobGraph


def _rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


@pytest.fixture(scope="module")
def fact(spark):
    data = [(None if i % 50 == 0 else i % 37, "ab"[i % 2], i % 5, i) for i in range(400)]
    return spark.createDataFrame(data, "member bigint, g string, c int, cents bigint")


@pytest.mark.parametrize("packing", ["prefix", "greedy"])
@pytest.mark.parametrize("threshold", [1, 7, 10_000])
def test_units_are_complete_and_bounded(fact, packing, threshold):
    us = U.build_units(fact, U.UnitSpec(("member",), C.by_rows(threshold)), packing, 3)
    assert us.df.count() == 400
    assert us.df.groupBy("member").agg(F.count_distinct("unit_id").alias("u")).where("u > 1").count() == 0
    spans = [(e.lo[0] if e.lo[0] is not None else -1, e.hi[0] if e.hi[0] is not None else -1) for e in us.index.entries]
    assert all(a[1] < b[0] for a, b in zip(spans, spans[1:], strict=False))
    assert all(e.cost < threshold + e.max_key_cost for e in us.index.entries)


def test_index_is_total(fact, spark):
    index = U.build_units(fact.where("member % 2 = 0"), U.UnitSpec(("member",), C.by_rows(20))).index
    keys = spark.createDataFrame([(k,) for k in [None, -5, *range(40), 10**9]], "member bigint")
    a = _rows(keys.withColumn("u", index.lookup(["member"], tree=True)))
    assert a == _rows(keys.withColumn("u", index.lookup(["member"], tree=False)))
    assert a == sorted(((k[0], index.unit_of(k)) for k in [(r[0],) for r in keys.collect()]), key=repr)


def test_lookup_of_wide_keys(spark):
    """Keys around 2^60 beside a null: a lookup that passes through doubles would round them. More units than the tree of comparisons serves."""
    keys = spark.createDataFrame([(None,), *[(2**60 + 3 * i,) for i in range(300)]], "k bigint")
    index = U.build_units(keys, U.UnitSpec(("k",), C.by_rows(1))).index
    assert len(index.entries) == 301
    probe = spark.createDataFrame([(None,), (-5,), (2**62,), *[(2**60 + i,) for i in range(-1, 901)]], "k bigint")
    got = _rows(probe.withColumn("u", index.lookup(["k"])))
    assert got == sorted(((r[0], index.unit_of((r[0],))) for r in probe.collect()), key=repr)


@pytest.mark.parametrize("kind, values", [("date", "date_add(date'2024-01-01', cast(id as int))"), ("string", "concat('k', id)"), ("double", "if(id = 3, double('nan'), id / 7)"), ("decimal(12,2)", "cast(id as decimal(12,2))"), ("timestamp", "timestamp_seconds(id)"), ("boolean", "id % 2 = 0")])
def test_lookup_of_other_types(spark, kind, values):
    df = spark.range(40).selectExpr(f"if(id = 7, null, cast({values} as {kind})) as k", "id % 3 as j")
    index = U.build_units(df, U.UnitSpec(("k", "j"), C.by_rows(3))).index
    assert df.withColumn("a", index.lookup(tree=False)).withColumn("b", index.lookup(tree=True)).where("a <> b or a is null").count() == 0


def test_two_column_keys_and_nulls(spark):
    df = spark.createDataFrame([(a, b) for a in (None, "x", "y") for b in (None, 1, 2) for _ in range(3)], "a string, b int")
    us = U.build_units(df, U.UnitSpec(("a", "b"), C.by_rows(5)))
    assert us.df.groupBy("a", "b").agg(F.count_distinct("unit_id").alias("u")).where("u <> 1").count() == 0
    assert us.df.count() == 27


def test_empty_table(spark):
    us = U.build_units(spark.createDataFrame([], "member bigint, g string"), U.UnitSpec(("member",), C.by_rows(5)))
    assert us.df.count() == 0 and us.index.entries == []


@pytest.mark.parametrize("size", [1, 3, 100])
@pytest.mark.parametrize("limit", [None, 1, 4])
def test_runs_do_not_depend_on_batches(size, limit):
    table = pa.table({"g": ["a"] * 5 + ["b"] * 7 + [None] * 2, "k": [1, 1, 2, 2, 2, 1, 1, 1, 1, 3, 3, 4, 1, 2], "v": list(range(14))})
    got = list(runs(table.to_batches(size), ["g"], ["k"], limit))
    assert [v for _, t in got for v in t.column("v").to_pylist()] == list(range(14))
    by_key = {}
    for i, (g, t) in enumerate(got):
        for k in set(t.column("k").to_pylist()):
            by_key.setdefault((g, k), set()).add(i)
    assert all(len(pieces) == 1 for pieces in by_key.values())


def test_mesh_forms_agree(spark, fact):
    other = spark.createDataFrame([(i % 41, "xyz"[i % 3], i * 7 % 11) for i in range(300)], "member bigint, h string, cents bigint")
    aggs = {"n": ("count", None, None), "s": ("sum", "b", "cents"), "t": ("sum", "a", "cents"), "lo": ("min", "a", "cents"), "hi": ("max", "b", "cents")}
    a = U.build_units(fact, U.UnitSpec(("member",), C.by_rows(60)))
    b = U.build_units_like(other, a.index, ["member"])
    x = fact.select("member", "g", F.col("cents").alias("ca")).join(other.select("member", "h", F.col("cents").alias("cb")), "member")
    want = _rows(x.groupBy("g", "h").agg(F.count("*"), F.sum("cb"), F.sum("ca"), F.min("ca"), F.max("cb")))
    for form, chunk in (("native", None), ("factorized", None), ("stream", None), ("stream", 1), ("stream", 50)):
        assert _rows(M.mesh_aggregate(a, b, ["member"], ["g"], ["h"], aggs, form, chunk)) == want


def test_mesh_stream_skips_nulls(spark):
    a = U.build_units(spark.createDataFrame([(1, "x", 5), (1, "x", None), (2, "y", None)], "member bigint, g string, v bigint"), U.UnitSpec(("member",), C.by_rows(2)))
    b = U.build_units_like(spark.createDataFrame([(1, 1.5), (1, 1.5), (2, 2.5)], "member bigint, h double").selectExpr("member", "cast(h as decimal(5,1)) as h"), a.index, ["member"])
    aggs = {"n": ("count", None, None), "s": ("sum", "a", "v"), "lo": ("min", "a", "v"), "hi": ("max", "a", "v")}
    forms = [_rows(M.mesh_aggregate(a, b, ["member"], ["g"], ["h"], aggs, f)) for f in ("native", "factorized", "stream")]
    assert forms[0] == forms[1] == forms[2] and [r[2:] for r in forms[0]] == [(4, 10, 5, 5), (1, None, None, None)]


@pytest.mark.parametrize("limit", [1, 7, 10**6])
def test_cube_forms_agree(fact, limit):
    aggs = {"n": K.Additive("count"), "s": K.Additive("sum", "cents"), "lo": K.Additive("min", "cents")}
    assert _rows(K.cube_additive(fact, ["g", "c"], None, aggs)) == _rows(K.cube_additive(fact, ["g", "c"], None, aggs, "stream", limit))
    us = U.member_units(fact, rows=40)
    native = _rows(K.cube_per_member(us, ["g", "c"], None, K.count_distinct()).select("g", "c", "gid", F.col("members").cast("bigint")))
    assert native == _rows(K.cube_per_member(us, ["g", "c"], None, K.count_distinct(), form="stream", ht_limit=limit))
    assert len(native) == 3 * 6


def test_grand_total_of_nothing(spark):
    empty = spark.createDataFrame([], "g string, cents bigint")
    assert _rows(K.cube_additive(empty, ["g"], [()], {"n": K.Additive("count")})) == [(None, 1, 0)]


def test_paper_arithmetic():
    cards = dict.fromkeys(("md0", "md1", "cd0", "cd1"), 10)
    sets = [("md0", "md1", "cd0"), ("cd0", "cd1"), ("md0", "cd0"), ("md1", "cd0", "cd1")]
    assert P.promote_common(sets) == ("cd0",)
    assert (P.estimate(sets, cards).ht, P.estimate(sets, cards, "prefix").ht) == (2200, 220)
    assert P.member_combinations(sets, cards, ["md0", "md1"]) == 120
    full = lambda d: sum(P.keys_of(s, cards) for s in K.grouping_sets(d, None))
    assert (full(["cd0", "cd1"]), full(list(cards))) == (121, 14641)
    assert P.choose(sets, cards, 500, ["md0", "md1"], 10) == "prefix"


def test_partitioning_on_a_context_dimension_is_refused(spark):
    df = spark.createDataFrame([(1, "a"), (1, "b"), (2, "a")], "member bigint, g string")
    with pytest.raises(P.PlanError):
        P.partition_on_member_dims(df, ["g"])
    with pytest.raises(ValueError):
        K.cube_per_member(U.build_units(df, U.UnitSpec(("g",), C.by_rows(2))), ["g"], None, K.count_distinct())


def test_job_graph_orders_and_rejects_cycles(spark):
    g = JobGraph(spark)
    g.job("b", "a").then(lambda a: a.where("id > 1"))
    g.job("a", "t").then(lambda t: t.where("id > 0"))
    assert g.order() == ["a", "b"]
    assert g.run({"t": spark.range(4)})["b"].count() == 2
    g.job("x", "y")
    g.job("y", "x")
    with pytest.raises(ValueError):
        g.order()
