"""Queries of the methods, variants, baselines and experiment workloads, each with the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import measures, support
from .operators import baselines as B
from .operators import cost as C
from .operators import cube as K
from .operators import experiments as E
from .operators import index as IX
from .operators import mesh as M
from .operators import units as U
from .plans import planner as P
from .plans.jobs import JobGraph
from .sources import tables as T
from .sources.catalog import IndexCatalog, indexed_shuffle_join
from .sources.storage import stored_join, write_bucketed, write_units

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

_VIEWS = """views AS (SELECT user_id AS member, event_type AS etype, CAST(regexp_extract(props, '[0-9]+') AS INT) AS k,
  CAST(regexp_extract(props, '[0-9]+') AS INT) % 10 AS k10, CAST(ts AS DATE) AS day, CAST(round(value * 100) AS BIGINT) AS cents FROM events)"""
_MEMBERS = """members AS (SELECT c_custkey AS member, c_mktsegment AS segment, c_nationkey AS nation, n_regionkey AS region,
  CAST(floor((c_acctbal + 1000) / 1100) AS INT) AS band, c_acctbal < 0 AS negative FROM customer JOIN nation ON c_nationkey = n_nationkey)"""
_STAR = """star AS (SELECT o_custkey AS member, c_mktsegment AS segment, c_nationkey AS nation, n.n_regionkey AS region, o_orderpriority AS priority, o_orderstatus AS status,
  l_returnflag AS returnflag, l_linestatus AS linestatus, l_linenumber AS linenumber, p_type AS ptype, CAST(year(o_orderdate) AS INT) AS oyear, m.n_regionkey AS sregion,
  CAST(round(l_extendedprice * 100) AS BIGINT) AS cents
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation n ON c_nationkey = n.n_nationkey
  JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation m ON s_nationkey = m.n_nationkey)"""
_AB = f"""{_VIEWS}, {_MEMBERS},
  a AS (SELECT etype AS metric, member, day, CAST(sum(cents) AS BIGINT) AS cents FROM views GROUP BY ALL),
  b AS (SELECT DISTINCT 'exp' || (k % 4) AS experiment, segment, CASE WHEN (member + k % 4) % 2 = 0 THEN 'treatment' ELSE 'control' END AS variant, member, day FROM views JOIN members USING (member)),
  c AS (SELECT 'exp' || e AS experiment, CAST(DATE '2024-01-01' + CAST(5 * w AS INT) AS DATE) AS "start", CAST(DATE '2024-01-01' + CAST(5 * w + 7 * n - 1 AS INT) AS DATE) AS "end" FROM range(4) t(e), range(4) u(w), range(1, 3) v(n)),
  x AS (SELECT DISTINCT experiment, segment, variant, member, "start", "end" FROM b JOIN c USING (experiment) WHERE day BETWEEN "start" AND "end"),
  t AS (SELECT experiment, segment, variant, "start", "end", metric, member, CAST(sum(cents) AS BIGINT) AS total FROM x JOIN a USING (member) WHERE day BETWEEN "start" AND "end" GROUP BY ALL)"""
_MOMENTS = """count(*) AS n, CAST(sum(total) AS BIGINT) AS total, round(CAST(sum(total) AS DOUBLE) / count(*), 6) AS mean,
  round((CAST(sum(CAST(total AS DECIMAL(38,0)) * total) AS DOUBLE) / count(*) - (CAST(sum(total) AS DOUBLE) / count(*)) * (CAST(sum(total) AS DOUBLE) / count(*))) / 10000, 2) AS variance"""


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            SQL[name or f.__name__] = sql
        return f

    return add


def also(name: str, f: Callable[[SparkSession, str], DataFrame], sql: str | None) -> None:
    QUERIES[name] = f
    if sql:
        SQL[name] = sql


def _orders(s, d):
    return T.table(s, d, "orders")


def _order_units(s, d, rows=500, packing="prefix"):
    return U.build_units(_orders(s, d), U.UnitSpec(("o_custkey",), C.by_rows(rows), ("o_orderpriority", "o_custkey")), packing)


# --- units ---------------------------------------------------------------------------------------------------------

_PACK = """k AS (SELECT o_custkey, count(*) AS n, {cost} AS c FROM orders GROUP BY 1),
p AS (SELECT *, (sum(c) OVER (ORDER BY o_custkey) - c) // {t} AS u FROM k),
u AS (SELECT CAST(dense_rank() OVER (ORDER BY u) - 1 AS BIGINT) AS unit_id, * EXCLUDE (u) FROM p)"""


def _index_frame(us: U.UnitSet, s: SparkSession) -> DataFrame:
    rows = us.index.frame(s, "o_custkey bigint")
    return rows.select("unit_id", F.col("lo.o_custkey").alias("lo"), F.col("hi.o_custkey").alias("hi"), "rows", "cost")


def _index_sql(cost: str, t: int) -> str:
    return f"WITH {_PACK.format(cost=cost, t=t)} SELECT unit_id, min(o_custkey) AS lo, max(o_custkey) AS hi, CAST(sum(n) AS BIGINT) AS rows, CAST(sum(c) AS BIGINT) AS cost FROM u GROUP BY 1"


def _by_cost(cost):
    return lambda s, d: _index_frame(U.build_units(_orders(s, d), U.UnitSpec(("o_custkey",), cost)), s)


also("units_rows_index", _by_cost(C.by_rows(500)), _index_sql("count(*)", 500))
also("units_prefix", _by_cost(C.by_rows(97)), _index_sql("count(*)", 97))
also("cost_rows", _by_cost(C.by_rows(1000)), _index_sql("count(*)", 1000))
also("cost_bytes", _by_cost(C.by_bytes(20_000)), _index_sql("CAST(sum(8*6 + 8*2 - 16 + strlen(o_orderstatus) + strlen(o_orderpriority)) AS BIGINT)", 20_000))
also("cost_keys", _by_cost(C.by_keys(100)), _index_sql("1", 100))
also("cost_group_keys", _by_cost(C.by_group_keys(["o_orderpriority", "o_orderstatus"], 4096, 64)), _index_sql("64 * count(DISTINCT (o_orderpriority, o_orderstatus))", 4096))
also("cost_cube_work", _by_cost(C.by_ancestors([("a", "b"), ("a",), ()], 900)), _index_sql("3 * count(*)", 900))
also("cost_custom", lambda s, d: _by_cost(C.by_expr(F.sum(F.length("o_orderpriority")), 5000))(s, d), _index_sql("CAST(sum(length(o_orderpriority)) AS BIGINT)", 5000))
also("cost_any_of", _by_cost(C.any_of(C.by_rows(500), C.by_keys(20))), _index_sql("greatest(CAST(ceil(count(*) * 1000000.0 / 500) AS BIGINT), CAST(ceil(1000000.0 / 20) AS BIGINT))", 1_000_000))


@query(f"WITH {_PACK.format(cost='count(*)', t=500)} SELECT o_orderkey, o_custkey, unit_id FROM orders JOIN u USING (o_custkey)")
def units_assign(s, d):
    return _order_units(s, d).df.select("o_orderkey", "o_custkey", "unit_id")


@query("SELECT count(*) AS rows, count(DISTINCT o_custkey) AS keys, CAST(0 AS BIGINT) AS split_keys, TRUE AS bounded FROM orders")
def units_greedy(s, d):
    us = _order_units(s, d, packing="greedy")
    per_key = us.df.groupBy("o_custkey").agg(F.count_distinct("unit_id").alias("u"), F.count(F.lit(1)).alias("n"))
    bounded = all(e.cost < 500 + e.max_key_cost for e in us.index.entries)
    return per_key.agg(F.sum("n").alias("rows"), F.count(F.lit(1)).alias("keys"), F.count_if(F.col("u") > 1).alias("split_keys")).withColumn("bounded", F.lit(bounded))


@query(f"WITH {_PACK.format(cost='count(*)', t=500)} SELECT unit_id, o_custkey, count(*) AS n FROM orders JOIN u USING (o_custkey) GROUP BY ALL")
def units_sorted_default(s, d):
    us = U.build_units(_orders(s, d), U.UnitSpec(("o_custkey",), C.by_rows(500)))
    return us.placed().groupBy("unit_id", "o_custkey").agg(F.count(F.lit(1)).alias("n"))


@query("""WITH k AS (SELECT c_mktsegment, c_nationkey, count(*) AS c FROM customer GROUP BY ALL),
p AS (SELECT *, (sum(c) OVER (ORDER BY c_mktsegment, c_nationkey) - c) // 100 AS u FROM k)
SELECT c_mktsegment, c_nationkey, CAST(dense_rank() OVER (ORDER BY u) - 1 AS BIGINT) AS unit_id, c AS n FROM p""")
def units_multi_key(s, d):
    us = U.build_units(T.table(s, d, "customer"), U.UnitSpec(("c_mktsegment", "c_nationkey"), C.by_rows(100)))
    return us.df.groupBy("c_mktsegment", "c_nationkey", "unit_id").agg(F.count(F.lit(1)).alias("n"))


_LIKE = f"""WITH {_PACK.format(cost='count(*)', t=500)}, h AS (SELECT unit_id, max(o_custkey) AS hi FROM u GROUP BY 1),
e AS (SELECT event_id, user_id, coalesce((SELECT min(unit_id) FROM h WHERE hi >= user_id), (SELECT max(unit_id) FROM h)) AS unit_id FROM events)"""


@query(_LIKE + " SELECT event_id, user_id, unit_id FROM e")
def units_by_index(s, d):
    return U.build_units_like(T.table(s, d, "events"), _order_units(s, d).index, ["user_id"]).df.select("event_id", "user_id", "unit_id")


@query(_LIKE + " SELECT DISTINCT user_id, unit_id FROM e")
def index_lookup(s, d):
    """The binary search instead of the tree of comparisons."""
    index = _order_units(s, d).index
    return T.table(s, d, "events").select("user_id").distinct().withColumn("unit_id", index.lookup(["user_id"], tree=False))


@query(f"WITH {_PACK.format(cost='count(*)', t=500)}, r AS (SELECT unit_id, min(o_custkey) AS lo, max(o_custkey) AS hi FROM u GROUP BY 1) SELECT unit_id FROM r WHERE hi >= 40 AND unit_id <= (SELECT min(unit_id) FROM r WHERE hi >= 120)")
def index_prune(s, d):
    return s.createDataFrame([(u,) for u in _order_units(s, d).index.prune((40,), (120,))], "unit_id bigint")


@query(f"WITH {_PACK.format(cost='count(*)', t=500)} SELECT o_orderkey, o_custkey, o_orderpriority FROM orders JOIN u USING (o_custkey) WHERE unit_id = 2")
def unit_load(s, d):
    us = _order_units(s, d)
    return write_units(us, IX.scratch(s, "stored")).load(2).select("o_orderkey", "o_custkey", "o_orderpriority")


@query(f"WITH {_PACK.format(cost='count(*)', t=500)} SELECT unit_id, o_orderpriority, CAST(dense_rank() OVER (PARTITION BY unit_id ORDER BY o_orderpriority) - 1 AS BIGINT) AS run_id, count(*) AS n FROM orders JOIN u USING (o_custkey) GROUP BY unit_id, o_orderpriority")
def pivot_runs(s, d):
    return _order_units(s, d).pivot("o_orderpriority").groupBy("unit_id", "o_orderpriority", "run_id").agg(F.count(F.lit(1)).alias("n"))


# --- joins on units ------------------------------------------------------------------------------------------------

@query(f"WITH {_VIEWS}, {_MEMBERS} SELECT member, count(*) AS n FROM members JOIN views USING (member) WHERE day = DATE '2024-01-10' AND segment = 'BUILDING' AND nation % 2 = 0 GROUP BY 1")
def w2_views(s, d):
    """Page views of members on a day, filtered by a dimension and a function of another."""

    @F.pandas_udf("boolean")
    def even(n):
        return n % 2 == 0

    a = U.build_units(T.members(s, d), U.UnitSpec(("member",), C.by_keys(100)))
    b = U.build_units_like(T.views(s, d).where("day = date'2024-01-10'"), a.index, ["member"])
    a.df = a.df.where((F.col("segment") == "BUILDING") & even("nation"))
    return U.unit_join(a, b, ["member"]).groupBy(*U.LOCAL, "member").agg(F.count(F.lit(1)).alias("n")).drop(*U.LOCAL)


also("unit_merge_join", w2_views, SQL["w2_views"])

_AGGS = {"n": ("count", None, None), "cents": ("sum", "b", "cents"), "spent": ("sum", "a", "cents"), "least": ("min", "b", "cents"), "most": ("max", "a", "cents")}
_W1 = f"WITH {_STAR}, {_VIEWS} SELECT returnflag, etype, count(*) AS n, CAST(sum(v.cents) AS BIGINT) AS cents, CAST(sum(s.cents) AS BIGINT) AS spent, min(v.cents) AS least, max(s.cents) AS most FROM star s JOIN views v USING (member) GROUP BY ALL"


def _mesh_units(s, d):
    a = U.build_units(T.star(s, d).select("member", "returnflag", "cents"), U.UnitSpec(("member",), C.by_rows(2000), ("returnflag", "member")))
    return a, U.build_units_like(T.views(s, d).select("member", "etype", "cents"), a.index, ["member"], ("etype", "member"))


def _mesh(form, chunk=None):
    def run(s, d):
        a, b = _mesh_units(s, d)
        return M.mesh_aggregate(a, b, ["member"], ["returnflag"], ["etype"], _AGGS, form, chunk)

    return run


for _name, _form, _chunk in (("w1_mesh", "native", None), ("mesh_join_agg", "stream", None), ("mesh_chunked", "stream", 100), ("mesh_factorized", "factorized", None)):
    also(_name, _mesh(_form, _chunk), _W1)


@query(f"WITH {_STAR}, {_VIEWS} SELECT returnflag, etype, member, s.cents AS a_cents, v.cents AS b_cents, count(*) AS copies FROM star s JOIN views v USING (member) GROUP BY ALL")
def mesh_join_rows(s, d):
    """Rows of the mesh join without an aggregate, counted where they are equal."""
    a, b = _mesh_units(s, d)
    a.df, b.df = a.df.withColumnRenamed("cents", "a_cents"), b.df.withColumnRenamed("cents", "b_cents")
    return M.mesh_join(a, b, ["member"], ["returnflag"], ["etype"]).groupBy("returnflag", "etype", "member", "a_cents", "b_cents").agg(F.count(F.lit(1)).alias("copies"))


def stored_mesh(s, d):
    """Both sides as stored units of one index."""
    a, b = _mesh_units(s, d)
    return write_bucketed(a, IX.scratch(s, "mesh-a")), write_bucketed(b, IX.scratch(s, "mesh-b"))


@query(_W1)
def mesh_load(s, d):
    """The mesh join over stored units: each task loads its units of both sides, only the result is shuffled."""
    return loaded_mesh(s, *stored_mesh(s, d))


def loaded_mesh(s, a, b):
    a.spark, left = s, a.placed().withColumnRenamed("cents", "a_cents")
    joined = left.alias("l").join(b.placed().alias("r"), [F.col("l.part_id") == F.col("r.part_id"), F.col("l.unit_id") == F.col("r.unit_id"), F.col("l.member") == F.col("r.member")])
    value = {"n": F.count(F.lit(1)), "cents": F.sum("cents"), "spent": F.sum("a_cents"), "least": F.min("cents"), "most": F.max("a_cents")}
    return joined.groupBy("returnflag", "etype").agg(*[v.alias(n) for n, v in value.items()])


@query(f"WITH {_VIEWS} SELECT o_custkey AS member, o_orderkey, etype, count(*) AS n FROM orders JOIN views ON o_custkey = member GROUP BY ALL")
def stored_units_join(s, d):
    a = U.build_units(_orders(s, d).select(F.col("o_custkey").alias("member"), "o_orderkey"), U.UnitSpec(("member",), C.by_rows(500)))
    b = U.build_units_like(T.views(s, d).select("member", "etype"), a.index, ["member"])
    joined = stored_join(write_bucketed(a, IX.scratch(s, "join-a")), write_bucketed(b, IX.scratch(s, "join-b")), ["member"])
    return joined.groupBy("member", "o_orderkey", "etype").agg(F.count(F.lit(1)).alias("n"))


_W3 = [("segment", "region"), ("segment", "etype"), ("etype", "k10")]
_W3DIMS = ["segment", "region", "etype", "k10"]


def _gs(dims, sets):
    return ", ".join("(" + ", ".join(s) + ")" for s in sets), f"CAST(GROUPING_ID({', '.join(dims)}) AS INT) AS gid"


def _gs_sql(source, dims, sets, value):
    g, gid = _gs(dims, sets)
    return f"SELECT {', '.join(dims)}, {gid}, {value} FROM {source} GROUP BY GROUPING SETS ({g})"


@query(f"WITH {_VIEWS}, {_MEMBERS} " + _gs_sql("members JOIN views USING (member)", _W3DIMS, _W3, "count(*) AS n"))
def w3_sets(s, d):
    """Breakdowns of views by keys of both tables, all in one pass over aligned units."""
    a = U.build_units(T.members(s, d).select("member", "segment", "region"), U.UnitSpec(("member",), C.by_rows(200), ("segment", "region")))
    b = U.build_units_like(T.views(s, d).select("member", "etype", "k10"), a.index, ["member"], ("etype", "k10"))
    return K.cube_additive(U.unit_join(a, b, ["member"]), _W3DIMS, _W3, {"n": K.Additive("count")})


also("gb_join_sets", w3_sets, SQL["w3_sets"])

# --- cubes and grouping sets -------------------------------------------------------------------------------------

_W5DIMS = ["segment", "region", "priority", "returnflag"]
_W5 = [("segment", "region", "priority"), ("priority", "returnflag"), ("segment", "priority"), ("region", "priority", "returnflag")]
_ALL4 = [c for n in range(5) for c in combinations(_W5DIMS, n)]
_MEMBERS_N = "count(DISTINCT member) AS members"
_ADD = {"n": K.Additive("count"), "cents": K.Additive("sum", "cents"), "least": K.Additive("min", "cents"), "most": K.Additive("max", "cents")}
_ADD_SQL = "count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents, min(cents) AS least, max(cents) AS most"


def _stored_star(s, d, *cols):
    """The joined fact, evaluated once: key costs, checks and the cube read the stored rows."""
    return IX.freeze(T.star(s, d).select("member", *cols), "star")


def _star_units(s, d, dims, rows=2000):
    return U.member_units(_stored_star(s, d, *dims, "cents"), rows=rows)


also("cube_additive_native", lambda s, d: K.cube_additive(T.star(s, d), _W5DIMS, None, _ADD), f"WITH {_STAR} " + _gs_sql("star", _W5DIMS, _ALL4, _ADD_SQL))
also("cube_additive_sets", lambda s, d: K.cube_additive(T.star(s, d), _W5DIMS, _W5, _ADD), f"WITH {_STAR} " + _gs_sql("star", _W5DIMS, _W5, _ADD_SQL))
also("cube_bounded", lambda s, d: K.cube_additive(T.star(s, d), _W5DIMS, _W5, _ADD, "stream", 100), SQL["cube_additive_sets"])
also("cube_full", lambda s, d: K.cube_additive(T.views(s, d), ["etype", "k10"], [], {"n": K.Additive("count")}), f"WITH {_VIEWS} " + _gs_sql("views", ["etype", "k10"], [("etype", "k10"), ("etype",), ("k10",), ()], "count(*) AS n"))
also("gs_single", lambda s, d: K.cube_additive(T.views(s, d), ["etype", "k10"], [("etype",)], {"n": K.Additive("count")}), f"WITH {_VIEWS} SELECT etype, CAST(NULL AS INT) AS k10, CAST(1 AS INT) AS gid, count(*) AS n FROM views GROUP BY 1")
also("gs_list", lambda s, d: K.cube_additive(T.views(s, d), ["etype", "k10"], [("etype",), ("etype", "k10")], {"n": K.Additive("count")}), f"WITH {_VIEWS} " + _gs_sql("views", ["etype", "k10"], [("etype",), ("etype", "k10")], "count(*) AS n"))
also("gs_grand_total", lambda s, d: K.cube_additive(T.views(s, d), ["etype"], [()], {"n": K.Additive("count")}), "SELECT CAST(NULL AS VARCHAR) AS etype, CAST(1 AS INT) AS gid, count(*) AS n FROM events")


@query(f"WITH {_VIEWS}, r AS (SELECT etype, k10, unnest([0, 1, 2, 3]) AS gid FROM views) SELECT CASE WHEN gid IN (0, 1) THEN etype END AS etype, CASE WHEN gid IN (0, 2) THEN k10 END AS k10, CAST(gid AS INT) AS gid, count(*) AS n FROM r GROUP BY ALL")
def ancestors(s, d):
    v = T.views(s, d)
    return K.expand(v, ["etype", "k10"], K.grouping_sets(["etype", "k10"], None), []).groupBy("etype", "k10", "gid").agg(F.count(F.lit(1)).alias("n"))


_CUBE4 = f"WITH {_STAR} " + _gs_sql("star", _W5DIMS, _ALL4, _MEMBERS_N)
_TAB1 = f"WITH {_STAR} " + _gs_sql("star", _W5DIMS, _W5, _MEMBERS_N)


def _per_member(dims, sets, pair, measure=(), form="native", limit=2_000_000):
    return lambda s, d: K.cube_per_member(_star_units(s, d, dims), dims, sets, pair(), measure, form, limit)


also("cube_pm_count_distinct", _per_member(_W5DIMS, None, K.count_distinct), _CUBE4)
also("cube_pm_stream", _per_member(_W5DIMS, None, K.count_distinct, (), "stream", 300), _CUBE4)
also("w5_table1", _per_member(_W5DIMS, _W5, K.count_distinct), _TAB1)
_PM = f"WITH {_STAR}, m AS (SELECT member, segment, returnflag, CAST(GROUPING_ID(segment, returnflag) AS INT) AS gid, CAST(sum(cents) AS BIGINT) AS total, max(cents) AS mx, min(cents) AS mn, count(*) AS c FROM star GROUP BY member, CUBE (segment, returnflag)) SELECT segment, returnflag, gid, "
_VAR = "count(*) AS n, round(CAST(sum(total) AS DOUBLE) / count(*), 6) AS mean, round((CAST(sum(CAST(total AS DECIMAL(38,0)) * total) AS DOUBLE) / count(*) - (CAST(sum(total) AS DOUBLE) / count(*)) * (CAST(sum(total) AS DOUBLE) / count(*))) / 10000, 2) AS variance FROM m GROUP BY ALL"
also("cube_pm_variance", _per_member(["segment", "returnflag"], None, lambda: K.moments_of_member_sum("cents"), ["cents"]), _PM + _VAR)
also("cube_pm_generic", _per_member(["segment", "returnflag"], None, lambda: K.mean_of_member_max("cents"), ["cents"]), _PM + "count(*) AS n, round(CAST(sum(mx) AS DOUBLE) / count(*), 6) AS mean_max FROM m GROUP BY ALL")
also("cube_pm_sum_min", _per_member(["segment", "returnflag"], None, lambda: K.sum_of_member_min("cents"), ["cents"]), _PM + "CAST(sum(mn) AS BIGINT) AS total_min FROM m GROUP BY ALL")
also("udaf_pair", _per_member(["segment", "returnflag"], None, lambda: K.frequent_members(10)), _PM + "count(*) AS members, CAST(count(*) FILTER (c >= 10) AS BIGINT) AS frequent FROM m GROUP BY ALL")


@query(f"WITH {_VIEWS} SELECT etype, count(*) AS n, count(DISTINCT member) AS users FROM views GROUP BY 1")
def gb_sorted_distinct(s, d):
    return K.distinct_by_sort(T.views(s, d), ["etype"], "member")


_W4 = f"WITH {_VIEWS} " + _gs_sql("views", ["etype", "day"], [("etype",), ("day",)], _MEMBERS_N)
also("w4_single_fact", lambda s, d: K.cube_per_member(U.member_units(T.views(s, d).select("member", "etype", "day"), rows=500), ["etype", "day"], [("etype",), ("day",)], K.count_distinct()), _W4)
also("gb_multi", QUERIES["w4_single_fact"], _W4)

# --- strategies ----------------------------------------------------------------------------------------------------


@query("""SELECT * FROM (VALUES ('GS1', 1000, 100), ('GS2', 100, 10), ('GS3', 100, 10), ('GS4', 1000, 100), ('all', 2200, 220)) t(gs, ht, ht_prefix)""")
def cost_table1(s, d):
    """The paper's arithmetic for four dimensions of ten values."""
    cards = dict.fromkeys(("md0", "md1", "cd0", "cd1"), 10)
    sets = {"GS1": ("md0", "md1", "cd0"), "GS2": ("cd0", "cd1"), "GS3": ("md0", "cd0"), "GS4": ("md1", "cd0", "cd1")}
    common = P.promote_common(list(sets.values()))
    rows = [(n, P.keys_of(g, cards), P.keys_of([x for x in g if x not in common], cards)) for n, g in sets.items()]
    every = list(sets.values())
    return s.createDataFrame([*rows, ("all", P.estimate(every, cards).ht, P.estimate(every, cards, "prefix").ht)], "gs string, ht int, ht_prefix int")


@query(f"WITH {_STAR} SELECT gid, count(*) AS ht, CAST(max(c) AS BIGINT) AS ht_prefix FROM (SELECT gid, priority, count(*) OVER (PARTITION BY gid, priority) AS c FROM ({_gs_sql('star', _W5DIMS, _W5, 'count(*) AS n')})) GROUP BY gid")
def strategy_prefix(s, d):
    """Keys realised per set, and the most that one prefix value needs."""
    keys = K.cube_per_member(_star_units(s, d, _W5DIMS), _W5DIMS, _W5, K.count_distinct())
    by = keys.groupBy("gid", *P.promote_common(_W5)).agg(F.count(F.lit(1)).alias("c"))
    return by.groupBy("gid").agg(F.sum("c").alias("ht"), F.max("c").alias("ht_prefix"))


def _member_dim_units(s, d, mdims=("segment", "region"), rest=("priority", "returnflag")):
    return P.partition_on_member_dims(_stored_star(s, d, *mdims, *rest, "cents"), mdims, C.by_rows(5000))


@query(_TAB1)
def strategy_join_members(s, d):
    """The member dimensions come by an aligned join of members and facts, then units are made on them."""
    joined = P.join_members(T.members(s, d), T.star(s, d).select("member", "priority", "returnflag"), ["segment", "region"], C.by_rows(300))
    return K.cube_per_member(P.partition_on_member_dims(joined, ["segment", "region"], C.by_rows(5000)), _W5DIMS, _W5, K.count_distinct())


_CARDS = {"segment": 5, "region": 5, "priority": 5, "returnflag": 3}
for _s in ("auto", "prefix", "member", "staged"):
    also(f"strategy_run_{_s}", lambda s, d, k=_s: P.run_cube(_stored_star(s, d, *_W5DIMS), _W5DIMS, _W5, K.count_distinct(), _CARDS, 60, ["segment", "region"], 4, k), _TAB1)
also("strategy_prefix_variance", lambda s, d: P.run_cube(_stored_star(s, d, "segment", "returnflag", "cents"), ["segment", "returnflag"], [("segment",), ("segment", "returnflag")], K.moments_of_member_sum("cents"), {"segment": 5, "returnflag": 3}, 1, (), 1, "prefix", ["cents"]),
     _PM.replace("CUBE (segment, returnflag)", "GROUPING SETS ((member, segment), (member, segment, returnflag))").replace("GROUP BY member, GROUPING", "GROUP BY GROUPING") + _VAR)


also("strategy_member_dims", lambda s, d: K.cube_per_member(_member_dim_units(s, d), _W5DIMS, _W5, K.count_distinct()), _TAB1)
also("staged_cube_distinct", lambda s, d: P.staged_cube(_member_dim_units(s, d), ["segment", "region"], ["priority", "returnflag"], None, K.count_distinct()), _CUBE4)
also("w6_staged", QUERIES["staged_cube_distinct"], _CUBE4)
also("staged_gs", lambda s, d: P.staged_cube(_member_dim_units(s, d), ["segment", "region"], ["priority", "returnflag"], _W5, K.count_distinct()), _TAB1)
also("staged_cube_variance", lambda s, d: P.staged_cube(_member_dim_units(s, d, ("segment",), ("returnflag",)), ["segment"], ["returnflag"], None, K.moments_of_member_sum("cents"), ["cents"]), _PM + _VAR)


@query(f"WITH {_STAR}, {_VIEWS} " + _gs_sql("star s JOIN views v USING (member)", ["returnflag", "etype", "k10"], [("returnflag", "etype"), ("etype", "k10")], "count(*) AS n"))
def mesh_prefix_cube(s, d):
    """Sets that share the event type; the table is keyed on all columns, the shared one is not promoted."""
    a = U.build_units(T.star(s, d).select("member", "returnflag"), U.UnitSpec(("member",), C.by_rows(2000), ("returnflag", "member")))
    b = U.build_units_like(T.views(s, d).select("member", "etype", "k10"), a.index, ["member"], ("etype", "member"))
    cells = M.mesh_aggregate(a, b, ["member"], ["returnflag"], ["etype", "k10"], {"n": ("count", None, None)}, "factorized")
    return K.cube_additive(cells, ["returnflag", "etype", "k10"], [("returnflag", "etype"), ("etype", "k10")], {"n": K.Additive("sum", "n")})


# --- experiment workloads ------------------------------------------------------------------------------------------

_W10DIMS = ["segment", "region", "nation", "etype", "day", "k10"]
_W10 = [("segment",), ("region",), ("etype",), ("segment", "etype"), ("region", "etype"), ("nation", "k10"), ("day",), ("etype", "day")]
_W10SQL = f"WITH {_VIEWS}, {_MEMBERS} " + _gs_sql("members JOIN views USING (member) WHERE segment IN ('BUILDING', 'MACHINERY', 'AUTOMOBILE') AND etype <> 'error'", _W10DIMS, _W10, _MEMBERS_N)


def _w10_filtered(s, d):
    return T.members(s, d).where(F.col("segment").isin("BUILDING", "MACHINERY", "AUTOMOBILE")), T.views(s, d).where("etype <> 'error'")


@query(_W10SQL)
def w10_eight(s, d):
    """Filters, a join of two large tables and eight distinct counts: one read, two placements, one merge."""
    m, v = _w10_filtered(s, d)
    a = U.build_units(m.select("member", "segment", "region", "nation"), U.UnitSpec(("member",), C.by_rows(200)))
    b = U.build_units_like(v.select("member", "etype", "day", "k10"), a.index, ["member"])
    joined = U.unit_join(a, b, ["member"])
    return K._merged(K.per_member_partials(joined, _W10DIMS, _W10, K.count_distinct()), [*_W10DIMS, "gid"], K.count_distinct())


@query(_W10SQL)
def w14_jobs(s, d):
    """The same as a graph of jobs: two filters at a time, then units, then the sets."""
    g = JobGraph(s)
    base = IX.scratch(s, "jobs")
    g.job("members", "customer", store=f"{base}/members").then(lambda _: _w10_filtered(s, d)[0].select("member", "segment", "region", "nation"))
    g.job("views", "events", store=f"{base}/views").then(lambda _: _w10_filtered(s, d)[1].select("member", "etype", "day", "k10"))
    g.job("joined", "members", "views", store=f"{base}/joined").then(lambda m, v: P.join_members(m, v, ["segment", "region", "nation"], C.by_rows(200)))
    g.job("sets", "joined").then(lambda j: K.cube_per_member(U.member_units(j), _W10DIMS, _W10, K.count_distinct()))
    return g.run({"customer": T.table(s, d, "customer"), "events": T.table(s, d, "events")})["sets"]


@query(f"WITH {_PACK.format(cost='count(*)', t=500)} SELECT unit_id, count(*) AS n FROM orders JOIN u USING (o_custkey) GROUP BY 1")
def job_units(s, d):
    """A job that loads a table, cuts it into units and stores them."""
    spec = {"jobs": [{"name": "units", "inputs": ["orders"], "steps": ["cut"], "store": IX.scratch(s, "job-units")}]}
    g = JobGraph.from_dict(s, spec, {"cut": lambda o: U.build_units(o, U.UnitSpec(("o_custkey",), C.by_rows(500))).placed()})
    return g.run({"orders": _orders(s, d)})["units"].groupBy("unit_id").agg(F.count(F.lit(1)).alias("n"))


_W11 = ["segment", "region", "priority", "status", "returnflag", "linestatus", "linenumber", "ptype", "oyear", "sregion"]


def cube_distinct(s: SparkSession, d: str, n: int) -> DataFrame:
    """The cube over the first ``n`` of ten dimensions with distinct members, staged where there are context dimensions."""
    dims = _W11[:n]
    us = _member_dim_units(s, d, ("segment", "region"), tuple(dims[2:])) if n > 2 else _star_units(s, d, dims)
    return P.staged_cube(us, ["segment", "region"], dims[2:], None, K.count_distinct()) if n > 2 else K.cube_per_member(us, dims, None, K.count_distinct())


for _n in (2, 4, 6, 8):
    also(f"w11_cube_d{_n}", lambda s, d, n=_n: cube_distinct(s, d, n), f"WITH {_STAR} " + _gs_sql("star", _W11[:_n], [c for k in range(_n + 1) for c in combinations(_W11[:_n], k)], _MEMBERS_N))


def _abc(s, d):
    return T.metric_day(s, d), T.assignment(s, d), T.ranges(s)


_ABSQL = f'WITH {_AB} SELECT experiment, segment, variant, "start", "end", metric, {_MOMENTS} FROM t GROUP BY ALL'
also("ab_mean_var", lambda s, d: E.experiment_stats(*_abc(s, d)), _ABSQL)
also("ab_mean_var_prefix", lambda s, d: E.experiment_stats(*_abc(s, d), prefix_sums=True), _ABSQL)
also(
    "ab_same_day",
    lambda s, d: E.experiment_stats(*_abc(s, d), match="same_day"),
    f'WITH {_AB}, y AS (SELECT DISTINCT experiment, segment, variant, member, day, "start", "end" FROM b JOIN c USING (experiment) WHERE day BETWEEN "start" AND "end"), '
    f'z AS (SELECT experiment, segment, variant, "start", "end", metric, member, CAST(sum(cents) AS BIGINT) AS total FROM y JOIN a USING (member, day) GROUP BY ALL) SELECT experiment, segment, variant, "start", "end", metric, {_MOMENTS} FROM z GROUP BY ALL',
)
also(
    "ab_exposed",
    lambda s, d: E.experiment_stats(*_abc(s, d), denominator="exposed"),
    f'WITH {_AB}, z AS (SELECT x.*, m.metric, coalesce(t.total, 0) AS total FROM x CROSS JOIN (SELECT DISTINCT metric FROM a) m LEFT JOIN t USING (experiment, segment, variant, "start", "end", metric, member)) SELECT experiment, segment, variant, "start", "end", metric, {_MOMENTS} FROM z GROUP BY ALL',
)
also(
    "ab_lift",
    lambda s, d: E.experiment_lift(*_abc(s, d)).drop("z", "p"),
    f'WITH {_AB}, m AS (SELECT experiment, segment, variant, "start", "end", metric, CAST(sum(total) AS DOUBLE) / count(*) AS m FROM t GROUP BY ALL) '
    'SELECT v.experiment, v.segment, v."start", v."end", v.metric, v.variant, round(c.m, 6) AS mean_c, round(v.m, 6) AS mean_v, CASE WHEN c.m <> 0 THEN round((v.m - c.m) / c.m, 6) END AS lift '
    "FROM m v JOIN m c ON v.experiment = c.experiment AND v.segment = c.segment AND v.\"start\" = c.\"start\" AND v.\"end\" = c.\"end\" AND v.metric = c.metric AND c.variant = 'control' WHERE v.variant <> 'control'",
)
also("ab_significance", lambda s, d: E.experiment_lift(*_abc(s, d)), None)
_MULTI = _AB.replace("CASE WHEN (member + k % 4) % 2 = 0 THEN", "CASE WHEN (k // 4) % 8 = 0 THEN")
_LIFT = (
    'm AS (SELECT experiment, segment, variant, "start", "end", metric, count(*) AS n, CAST(sum(total) AS DOUBLE) AS s, CAST(sum(total) AS DOUBLE) / count(*) AS m, '
    'CASE WHEN count(*) > 1 THEN (CAST(sum(CAST(total AS DECIMAL(38,0)) * total) AS DOUBLE) - CAST(sum(total) AS DOUBLE) * CAST(sum(total) AS DOUBLE) / count(*)) / (count(*) - 1) / count(*) END AS e FROM t GROUP BY ALL) '
    'SELECT v.experiment, v.segment, v."start", v."end", v.metric, v.variant, round(c.m, 6) AS mean_c, round(v.m, 6) AS mean_v, CASE WHEN c.m <> 0 THEN round((v.m - c.m) / c.m, 6) END AS lift, '
    "CASE WHEN v.e + c.e > 0 THEN round((v.m - c.m) / sqrt(v.e + c.e), 6) END AS z "
    "FROM m v JOIN m c ON v.experiment = c.experiment AND v.segment = c.segment AND v.\"start\" = c.\"start\" AND v.\"end\" = c.\"end\" AND v.metric = c.metric AND c.variant = 'control' WHERE v.variant <> 'control'"
)
also("ab_z", lambda s, d: E.experiment_lift(*_abc(s, d)).drop("p"), f"WITH {_AB}, {_LIFT}")
for _m, _keep in (("keep", "TRUE"), ("drop", "k = 1"), ("only", "k > 1")):
    also(
        f"ab_multi_{_m}",
        lambda s, d, m=_m: E.experiment_stats(T.metric_day(s, d), T.assignment(s, d, multi=True), T.ranges(s), multi=m),
        f'WITH {_MULTI}, w AS (SELECT *, count(*) OVER (PARTITION BY experiment, "start", "end", member) AS k FROM x), '
        f'y AS (SELECT experiment, segment, variant, "start", "end", metric, member, CAST(sum(cents) AS BIGINT) AS total FROM w JOIN a USING (member) WHERE {_keep} AND day BETWEEN "start" AND "end" GROUP BY ALL) '
        f'SELECT experiment, segment, variant, "start", "end", metric, {_MOMENTS} FROM y GROUP BY ALL',
    )
_DRILL = ["segment", "nation", "region", "band", "negative"]
for _k in (1, 2, 3):
    _sets = list(combinations(_DRILL, _k))
    also(
        f"ab_drill_{_k}",
        lambda s, d, k=_k: E.experiment_drill(*_abc(s, d), T.members(s, d), _DRILL, k),
        f'WITH {_AB}, f AS (SELECT t.experiment, t.variant, t."start", t."end", t.metric, t.total, m.segment, m.nation, m.region, m.band, m.negative FROM t JOIN members m USING (member)) '
        f'SELECT experiment, variant, "start", "end", metric, {", ".join(_DRILL)}, CAST(GROUPING_ID({", ".join(_DRILL)}) AS INT) AS gid, {_MOMENTS} FROM f GROUP BY experiment, variant, "start", "end", metric, GROUPING SETS ({_gs(_DRILL, _sets)[0]})',
    )


def _split_store(s, d):
    v = T.views(s, d).select("member", "etype", "day")
    base = U.member_units(v.where("day < date'2024-01-30'"), rows=500)
    store = write_units(base, IX.scratch(s, "views"))
    store.append_delta(v.where("day >= date'2024-01-30'"), "2024-01-30")
    return store


also("incr_delta", lambda s, d: _split_store(s, d).rows("2024-01-30").groupBy("member", "etype").agg(F.count(F.lit(1)).alias("n")), f"WITH {_VIEWS} SELECT member, etype, count(*) AS n FROM views WHERE day >= DATE '2024-01-30' GROUP BY ALL")
also("incr_merged", lambda s, d: _split_store(s, d).merged().placed("etype", "member").groupBy("member", "etype").agg(F.count(F.lit(1)).alias("n")), f"WITH {_VIEWS} SELECT member, etype, count(*) AS n FROM views GROUP BY ALL")
also("incr_compact", lambda s, d: _split_store(s, d).consolidate(IX.scratch(s, "compact")).rows("base").groupBy("member", "etype").agg(F.count(F.lit(1)).alias("n")), SQL["incr_merged"])
also("w12_incr", lambda s, d: K.cube_per_member(_split_store(s, d).merged(), ["etype", "day"], [("etype",), ("day",)], K.count_distinct()), _W4)


@query(f"WITH {_VIEWS}, o AS (SELECT o_custkey AS member, count(*) AS n, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS c FROM orders GROUP BY 1), v AS (SELECT member, count(*) AS n, CAST(sum(cents) AS BIGINT) AS c FROM views GROUP BY 1) SELECT member, o.n AS n_primary, v.n AS n_secondary, o.c AS cents_primary, v.c AS cents_secondary FROM o JOIN v USING (member)")
def persistent_index_join(s, d):
    o = _orders(s, d).select(F.col("o_custkey").alias("member"), T.cents("o_totalprice").alias("cents"))
    catalog = IndexCatalog(s, IX.scratch(s, "catalog"))
    spec = U.UnitSpec(("member",), C.by_rows(500))
    catalog.get_or_build("orders", o, spec)
    return indexed_shuffle_join(o, T.views(s, d), "member", catalog.get_or_build("orders", o, spec), ["cents"])


also("w13_persist", persistent_index_join, SQL["persistent_index_join"])

# --- baselines -----------------------------------------------------------------------------------------------------


def _base(f):
    return lambda s, d: f(T.star(s, d), T.views(s, d), ["member"], ["returnflag"], ["etype"], _AGGS)


for _name, _f in (("base_materialized", B.materialized_join_group), ("base_partial_hash", B.partial_hash), ("base_merge", B.merge_style), ("base_hash", B.hash_style), ("base_replicated", B.replicated)):
    also(_name, _base(_f), _W1)
also("base_per_set", lambda s, d: B.per_set(T.star(s, d), _W5DIMS, _W5), _TAB1)
also("base_cube_expand", lambda s, d: B.cube_expand(T.star(s, d), _W5DIMS, None), _CUBE4)
also("base_builtin_gs", lambda s, d: B.builtin_grouping_sets(T.star(s, d), _W5DIMS, _W5), _TAB1)
also("base_single_stage", QUERIES["cube_pm_count_distinct"], _CUBE4)
also("base_distinct_set", lambda s, d: B.distinct_set(T.views(s, d), ["etype"], "member"), SQL["gb_sorted_distinct"])

also("base_bounded_hash", lambda s, d: B.bounded_partial(T.star(s, d), _W5DIMS, _W5, _ADD, 50), SQL["cube_additive_sets"])


@query("SELECT o_orderpriority, count(*) AS rows FROM orders GROUP BY 1")
def base_file_per_key(s, d):
    """A folder for each key value; the number of files is what units save."""
    return B.file_per_key(_orders(s, d).select("o_orderkey", "o_orderpriority"), "o_orderpriority", IX.scratch(s, "per-key")).drop("files")


@query(f"WITH {_VIEWS} SELECT member, etype, count(*) AS n FROM views GROUP BY ALL")
def base_daily_regeneration(s, d):
    """All units made anew on the second day, against the delta of ``incr_delta``."""
    v = T.views(s, d).select("member", "etype", "day")
    days = [v.where("day < date'2024-01-30'"), v.where("day >= date'2024-01-30'")]
    stored = B.daily_regeneration(days, lambda rows: write_units(U.member_units(rows, rows=500), IX.scratch(s, "anew")))
    return stored.rows().groupBy("member", "etype").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT TRUE AS at_least_all")
def base_member_layout(s, d):
    """Grouping keys that tasks meet when units know only members: at least as many as there are keys."""
    star = _stored_star(s, d, *_W5DIMS)
    index = U.member_units(star).index
    met = B.member_layout_keys(star, _W5DIMS, _W5, index).agg(F.sum("keys").alias("met"))
    every = K.expand(star, _W5DIMS, K.grouping_sets(_W5DIMS, _W5), []).distinct().agg(F.count(F.lit(1)).alias("every"))
    return met.crossJoin(every).select((F.col("met") >= F.col("every")).alias("at_least_all"))


_LEVELS = [[", ".join(("etype", *c)) for c in combinations(["segment", "nation", "band"], k)] for k in range(4)]


@query(f"WITH {_VIEWS}, {_MEMBERS}, j AS (SELECT etype, segment, nation, band FROM views JOIN members USING (member)) " + " UNION ALL ".join(
    f"SELECT {k} AS level, CAST(sum(c) AS BIGINT) AS keys FROM ({' UNION ALL '.join(f'SELECT count(*) AS c FROM (SELECT DISTINCT {cols} FROM j)' for cols in level)})" for k, level in enumerate(_LEVELS)
))
def drill_growth(s, d):
    """How grouping keys grow with the levels of drill-down."""
    return measures.table_growth(T.members(s, d).select("member", "segment", "nation", "band"), T.views(s, d).select("member", "etype"), ["segment", "nation", "band"], ["etype"], 3)


# --- other carriers ------------------------------------------------------------------------------------------------

also(
    "w15_conversations",
    lambda s, d: K.cube_per_member(U.member_units(T.table(s, d, "conversations").select(F.col("conv_id").alias("member"), "role", "turn"), rows=100), ["role", "turn"], [("role",), ("turn",), ()], K.count_distinct()),
    "WITH c AS (SELECT conv_id AS member, role, turn FROM conversations) " + _gs_sql("c", ["role", "turn"], [("role",), ("turn",), ()], _MEMBERS_N),
)
also(
    "w15_documents",
    lambda s, d: K.cube_per_member(U.member_units(T.table(s, d, "documents").select("doc_id", "lang", "source").join(T.table(s, d, "labels"), "doc_id").withColumnRenamed("doc_id", "member"), rows=100), ["lang", "source", "quality"], [("lang", "quality"), ("source", "quality")], K.count_distinct()),
    "WITH c AS (SELECT doc_id AS member, lang, source, quality FROM documents JOIN labels USING (doc_id)) " + _gs_sql("c", ["lang", "source", "quality"], [("lang", "quality"), ("source", "quality")], _MEMBERS_N),
)
also(
    "w15_payload",
    lambda s, d: write_units(U.build_units(T.table(s, d, "embeddings"), U.UnitSpec(("vec_id",), C.by_bytes(50_000))), IX.scratch(s, "vectors")).rows().select("vec_id", "label", F.size("embedding").cast("bigint").alias("n"), F.round(F.col("embedding")[0].cast("double"), 4).alias("first")),
    "SELECT vec_id, label, CAST(len(embedding) AS BIGINT) AS n, round(CAST(embedding[1] AS DOUBLE), 4) AS first FROM embeddings",
)

for _t, _id, _text in (("pages", "page_id", "html"), ("benchmark", "item_id", "text")):
    also(
        f"w15_{_t}",
        lambda s, d, t=_t, i=_id, x=_text: write_units(U.build_units(T.table(s, d, t).select(i, x), U.UnitSpec((i,), C.by_bytes(50_000))), IX.scratch(s, t)).rows().select(i, F.sha2(x, 256).alias("sha")),
        f"SELECT {_id}, sha256({_text}) AS sha FROM {_t}",
    )

QUERIES |= support.QUERIES
SQL |= support.SQL
