"""Relational operators that users of the methods need around them, with the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators.index import scratch
from .operators.joins import as_of, interval_join
from .sources import tables as T
from .streaming.delta import sessions, windowed_counts

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
t = T.table
c = F.col


def q(sql: str | None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def _round_trip(df: DataFrame, fmt: str, **options) -> DataFrame:
    path = scratch(df.sparkSession, fmt)
    df.write.options(**options).format(fmt).save(path)
    return df.sparkSession.read.schema(df.schema).options(**options).format(fmt).load(path)


@q("SELECT l_returnflag, CAST(sum(l_quantity) AS BIGINT) AS qty FROM lineitem WHERE l_shipdate < TIMESTAMP '1997-01-01' GROUP BY 1")
def scan_parquet(s, d):
    return t(s, d, "lineitem").where(c("l_shipdate") < F.lit("1997-01-01").cast("timestamp_ntz")).groupBy("l_returnflag").agg(F.sum("l_quantity").cast("bigint").alias("qty"))


@q("SELECT n_nationkey, n_name, n_regionkey FROM nation")
def scan_csv(s, d):
    return _round_trip(t(s, d, "nation").select("n_nationkey", "n_name", "n_regionkey"), "csv", header="true")


@q("SELECT event_id, user_id, event_type, props FROM events")
def scan_json(s, d):
    return _round_trip(t(s, d, "events").select("event_id", "user_id", "event_type", "props"), "json")


@q("SELECT event_id, user_id, event_type, props FROM events")
def scan_orc(s, d):
    return _round_trip(t(s, d, "events").select("event_id", "user_id", "event_type", "props"), "orc")


@q("SELECT r_name AS value FROM region")
def scan_text(s, d):
    return _round_trip(t(s, d, "region").select(c("r_name").alias("value")), "text")


@q("SELECT l_orderkey, l_linenumber, CAST(round(l_extendedprice * 100) AS BIGINT) AS cents FROM lineitem")
def proj(s, d):
    return t(s, d, "lineitem").select("l_orderkey", "l_linenumber", T.cents("l_extendedprice").alias("cents"))


@q("SELECT o_orderkey, o_orderpriority FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus IN ('O', 'F') AND o_orderpriority LIKE '%-%' AND o_orderstatus IS NOT DISTINCT FROM 'O'")
def filter(s, d):  # noqa: A001
    o = t(s, d, "orders")
    return o.where(c("o_totalprice").between(1000, 200000) & c("o_orderstatus").isin("O", "F") & c("o_orderpriority").like("%-%") & c("o_orderstatus").eqNullSafe(F.lit("O"))).select("o_orderkey", "o_orderpriority")


@q("SELECT c_custkey FROM customer WHERE length(c_mktsegment) % 2 = 0")
def filter_udf(s, d):
    @F.pandas_udf("boolean")
    def even(x):
        return x.str.len() % 2 == 0

    return t(s, d, "customer").where(even("c_mktsegment")).select("c_custkey")


def _oc(hint: str | None):
    def run(s, d):
        cust = t(s, d, "customer").select("c_custkey", "c_mktsegment")
        o = t(s, d, "orders").select("o_orderkey", "o_custkey")
        return o.join(cust.hint(hint) if hint else cust, c("o_custkey") == c("c_custkey")).select("o_orderkey", "c_mktsegment")

    return run


for _n, _h in (("join_inner", None), ("join_merge", "merge"), ("join_broadcast", "broadcast"), ("join_hash", "shuffle_hash")):
    QUERIES[_n], SQL[_n] = _oc(_h), "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"


@q("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def join_left(s, d):
    return t(s, d, "customer").join(t(s, d, "orders"), c("o_custkey") == c("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@q("SELECT doc_id, user_id, count(*) AS n FROM labels FULL JOIN events ON user_id = doc_id GROUP BY ALL")
def join_full(s, d):
    """Whole tables that leave rows without a match on both sides: labels of later documents, users without a labelled one."""
    return t(s, d, "labels").join(t(s, d, "events"), c("user_id") == c("doc_id"), "full").groupBy("doc_id", "user_id").agg(F.count("*").alias("n"))


@q("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM events WHERE user_id = c_custkey)")
def join_semi(s, d):
    return t(s, d, "customer").join(t(s, d, "events"), c("user_id") == c("c_custkey"), "left_semi").select("c_custkey")


@q("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM events WHERE user_id = c_custkey)")
def join_anti(s, d):
    return t(s, d, "customer").join(t(s, d, "events"), c("user_id") == c("c_custkey"), "left_anti").select("c_custkey")


@q("SELECT n_name, r_name FROM nation JOIN region ON n_regionkey < r_regionkey")
def join_theta(s, d):
    return t(s, d, "nation").join(F.broadcast(t(s, d, "region")), c("n_regionkey") < c("r_regionkey")).select("n_name", "r_name")


@q("SELECT a.n_name AS a, b.n_name AS b FROM nation a CROSS JOIN nation b WHERE a.n_regionkey = 1")
def join_cross(s, d):
    n = t(s, d, "nation")
    return n.where("n_regionkey = 1").select(c("n_name").alias("a")).crossJoin(F.broadcast(n.select(c("n_name").alias("b"))))


@q("WITH v AS (SELECT user_id AS member, 'exp' || (CAST(regexp_extract(props, '[0-9]+') AS INT) % 4) AS experiment, CAST(ts AS DATE) AS day FROM events), "
   "c AS (SELECT 'exp' || e AS experiment, CAST(DATE '2024-01-01' + CAST(5 * w AS INT) AS DATE) AS s, CAST(DATE '2024-01-01' + CAST(5 * w + 7 * n - 1 AS INT) AS DATE) AS e FROM range(4) t(e), range(4) u(w), range(1, 3) x(n)) "
   "SELECT experiment, s AS \"start\", e AS \"end\", count(*) AS n FROM v JOIN c USING (experiment) WHERE day BETWEEN s AND e GROUP BY ALL")  # fmt: skip
def join_range(s, d):
    v = T.views(s, d).select("member", F.concat(F.lit("exp"), (c("k") % 4).cast("string")).alias("experiment"), "day")
    return interval_join(v, "day", T.ranges(s), "start", "end", ["experiment"]).groupBy("experiment", "start", "end").agg(F.count("*").alias("n"))


@q("WITH p AS (SELECT user_id, ts, max(event_id) AS pid FROM events WHERE event_type = 'purchase' GROUP BY ALL) "
   "SELECT e.event_id, p.pid AS last_pid FROM events e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts >= p.ts WHERE e.event_type = 'click'")  # fmt: skip
def join_asof(s, d):
    e = t(s, d, "events")
    p = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("pid"))
    return as_of(e.where("event_type = 'click'").select("event_id", "user_id", "ts"), p, ["user_id"], "ts", ["pid"]).select("event_id", "last_pid")


@q("SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS qty FROM lineitem GROUP BY ALL")
def agg_basic(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("bigint").alias("qty"))


@q("SELECT p_type, max(p_name) AS last, min(p_brand) AS first FROM part GROUP BY 1")
def agg_sort(s, d):
    return t(s, d, "part").groupBy("p_type").agg(F.max("p_name").alias("last"), F.min("p_brand").alias("first"))


@q("SELECT o_orderstatus, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderpriority) AS priorities FROM orders GROUP BY 1")
def agg_distinct(s, d):
    return t(s, d, "orders").groupBy("o_orderstatus").agg(F.count_distinct("o_custkey").alias("customers"), F.count_distinct("o_orderpriority").alias("priorities"))


@q("SELECT l_returnflag, round(avg(l_quantity), 6) AS mean, round(var_pop(l_quantity), 4) AS variance, round(stddev_samp(l_quantity), 4) AS deviation, min(l_linenumber) AS least, max(l_linenumber) AS most FROM lineitem GROUP BY 1")
def agg_stats(s, d):
    x = "l_quantity"
    return t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.avg(x), 6).alias("mean"), F.round(F.var_pop(x), 4).alias("variance"), F.round(F.stddev_samp(x), 4).alias("deviation"), F.min("l_linenumber").alias("least"), F.max("l_linenumber").alias("most"))


@q("SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS many, count(*) FILTER (l_quantity <= 25) AS few FROM lineitem GROUP BY 1")
def agg_filter(s, d):
    return t(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_if(c("l_quantity") > 25).alias("many"), F.count_if(c("l_quantity") <= 25).alias("few"))


@q("SELECT o_custkey, min_by(o_orderkey, (o_orderdate, o_orderkey)) AS first_order, max_by(o_orderkey, (o_orderdate, o_orderkey)) AS last_order FROM orders GROUP BY 1")
def agg_min_by(s, d):
    at = F.struct("o_orderdate", "o_orderkey")
    return t(s, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", at).alias("first_order"), F.max_by("o_orderkey", at).alias("last_order"))


@q("SELECT conv_id, array_to_string(list_sort(list(DISTINCT role)), ',') AS roles FROM conversations GROUP BY 1")
def agg_collect(s, d):
    return t(s, d, "conversations").groupBy("conv_id").agg(F.array_join(F.sort_array(F.collect_set("role")), ",").alias("roles"))


@q("SELECT l_returnflag, l_linestatus, CAST(GROUPING_ID(l_returnflag, l_linestatus) AS INT) AS gid, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rollup(s, d):
    return t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.grouping_id().cast("int").alias("gid"), F.count("*").alias("n"))


@q("SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) >= 12")
def having(s, d):
    return t(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 12")


@q("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def win_rank(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return t(s, d, "orders").select("o_orderkey", *[f.over(w).cast("bigint").alias(n) for f, n in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.ntile(4), "nt"))])


@q("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first"))


@q("SELECT event_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS s FROM events")
def win_rows(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return t(s, d, "events").select("event_id", F.sum(T.cents("value")).over(w).alias("s"))


@q("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 1000 PRECEDING AND 1000 FOLLOWING) AS n FROM events")
def win_range(s, d):
    w = Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-1000, 1000)
    return t(s, d, "events").select("event_id", F.count("*").over(w).alias("n"))


@q("SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem ORDER BY l_orderkey, l_linenumber, l_partkey LIMIT 100 OFFSET 50")
def sort_limit(s, d):
    return t(s, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey").orderBy("l_orderkey", "l_linenumber", "l_partkey").offset(50).limit(100)


@q("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def topk(s, d):
    return t(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@q("SELECT o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) <= 3")
def topk_group(s, d):
    w = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t(s, d, "orders").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("o_orderkey")


def _ids(s, d):
    return t(s, d, "customer").select(c("c_custkey").alias("id")), t(s, d, "orders").select(c("o_custkey").alias("id"))


@q("SELECT c_custkey AS id FROM customer UNION SELECT o_custkey FROM orders")
def set_union(s, d):
    a, b = _ids(s, d)
    return a.union(b).distinct()


@q("SELECT c_custkey AS id FROM customer UNION ALL SELECT o_custkey FROM orders")
def set_union_all(s, d):
    a, b = _ids(s, d)
    return a.unionByName(b)


@q("SELECT c_custkey AS id FROM customer INTERSECT SELECT o_custkey FROM orders")
def set_intersect(s, d):
    a, b = _ids(s, d)
    return a.intersect(b)


@q("SELECT o_custkey AS id FROM orders EXCEPT ALL SELECT c_custkey FROM customer")
def set_except(s, d):
    a, b = _ids(s, d)
    return b.exceptAll(a)


@q("SELECT p_partkey, upper(p_brand) AS u, substring(p_name, 1, 4) AS s, concat_ws('/', p_type, p_brand) AS j, length(p_name) AS n, regexp_extract(p_brand, '[0-9]+') AS r FROM part")
def fn_string(s, d):
    return t(s, d, "part").select("p_partkey", F.upper("p_brand").alias("u"), F.substring("p_name", 1, 4).alias("s"), F.concat_ws("/", "p_type", "p_brand").alias("j"), F.length("p_name").cast("bigint").alias("n"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("r"))


@q("SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(CAST(o_orderdate AS DATE) + 30 AS DATE) AS due, CAST(year(o_orderdate) AS INT) AS y, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INT) AS n FROM orders")
def fn_date(s, d):
    day = F.to_date("o_orderdate")
    return t(s, d, "orders").select("o_orderkey", F.trunc(day, "month").alias("m"), F.date_add(day, 30).alias("due"), F.year(day).alias("y"), F.datediff(day, F.lit("1992-01-01").cast("date")).alias("n"))


@q("SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity), 6) AS r, round(power(l_quantity, 2), 2) AS p, CAST(floor(l_quantity / 3) AS BIGINT) AS f, greatest(l_linenumber, 3) AS g FROM lineitem")
def fn_math(s, d):
    x = c("l_quantity")
    return t(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.sqrt(x), 6).alias("r"), F.round(F.pow(x, 2), 2).alias("p"), F.floor(x / 3).alias("f"), F.greatest("l_linenumber", F.lit(3)).alias("g"))


@q("SELECT vec_id, CAST(len(embedding) AS INT) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS positive, list_contains(embedding, embedding[1]) AS has FROM embeddings")
def fn_array(s, d):
    return t(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.array_contains("embedding", c("embedding")[0]).alias("has"))


@q("SELECT conv_id, CAST(max(length(text)) FILTER (role = 'user') AS INT) AS longest_user FROM conversations GROUP BY 1")
def fn_map(s, d):
    longest = t(s, d, "conversations").groupBy("conv_id", "role").agg(F.max(F.length("text")).alias("n"))
    m = longest.groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("role", "n"))).alias("m"))
    return m.select("conv_id", F.try_element_at("m", F.lit("user")).alias("longest_user"))


@q("SELECT event_id, CAST(regexp_extract(props, '[0-9]+') AS INT) AS k FROM events")
def fn_json(s, d):
    return t(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@q("SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity > 40 THEN 'big' WHEN l_quantity > 10 THEN 'mid' ELSE 'small' END AS size, coalesce(nullif(l_returnflag, 'N'), '-') AS flag, round(l_quantity / nullif(l_discount, 0), 4) AS ratio FROM lineitem")
def fn_cond(s, d):
    size = F.when(c("l_quantity") > 40, "big").when(c("l_quantity") > 10, "mid").otherwise("small")
    return t(s, d, "lineitem").select("l_orderkey", "l_linenumber", size.alias("size"), F.coalesce(F.nullif("l_returnflag", F.lit("N")), F.lit("-")).alias("flag"), F.round(F.try_divide("l_quantity", "l_discount"), 4).alias("ratio"))


_SUB = """WITH big AS (SELECT o_custkey, count(*) AS n FROM {orders} GROUP BY o_custkey)
SELECT c_custkey, (SELECT max(n) FROM big) AS most FROM {customer} c WHERE c_custkey IN (SELECT o_custkey FROM big WHERE n > 10) AND EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'F')"""


@q(_SUB.format(orders="orders", customer="customer"))
def sql_subquery(s, d):
    return s.sql(_SUB, orders=t(s, d, "orders"), customer=t(s, d, "customer"))


@q("SELECT CAST(ts AS DATE) AS day, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1")
def rel_pivot(s, d):
    p = t(s, d, "events").groupBy(F.to_date("ts").alias("day")).pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1)))
    return p.select("day", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("view", F.lit(0)).alias("view"))


@q("SELECT o_orderkey, 'cust' AS what, o_custkey AS v FROM orders UNION ALL SELECT o_orderkey, 'cents', CAST(round(o_totalprice * 100) AS BIGINT) FROM orders")
def rel_unpivot(s, d):
    o = t(s, d, "orders").select("o_orderkey", c("o_custkey").alias("cust"), T.cents("o_totalprice").alias("cents"))
    return o.unpivot("o_orderkey", ["cust", "cents"], "what", "v")


@q(None)
def sampling(s, d):
    """A tenth of the rows of a status, all of another: a sampling operator."""
    return t(s, d, "orders").sampleBy("o_orderstatus", {"O": 0.1, "F": 1.0}, seed=7).select("o_orderkey", "o_orderstatus")


@q("SELECT time_bucket(INTERVAL 1 HOUR, ts) AS w_start, time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR AS w_end, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumble(s, d):
    return windowed_counts(_utc(s, d), "at", "event_type", "1 hour").transform(_ntz)


@q("SELECT b - INTERVAL (k * 30) MINUTE AS w_start, b - INTERVAL (k * 30) MINUTE + INTERVAL 1 HOUR AS w_end, event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) AS b, event_type, unnest([0, 1]) AS k FROM events) GROUP BY ALL")
def slide(s, d):
    return windowed_counts(_utc(s, d), "at", "event_type", "1 hour", "30 minutes").transform(_ntz)


@q("WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), "
   "h AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT min(ts) AS s_start, max(ts) + INTERVAL 6 HOUR AS s_end, user_id, count(*) AS n FROM h GROUP BY user_id, k")  # fmt: skip
def session(s, d):
    return sessions(_utc(s, d), "at", "user_id", "6 hours").transform(_ntz)


def _utc(s, d):
    """Event time as an instant; the session's zone cancels out when it is turned back."""
    return t(s, d, "events").withColumn("at", c("ts").cast("timestamp"))


def _ntz(df: DataFrame) -> DataFrame:
    return df.select(*[c(n).cast("timestamp_ntz").alias(n) if kind == "timestamp" else c(n) for n, kind in df.dtypes])


@q("SELECT c_custkey, CAST(c_nationkey * 2 + 1 AS BIGINT) AS v FROM customer")
def udf_scalar(s, d):
    @F.udf("bigint", useArrow=True)
    def double(x):
        return x * 2 + 1

    return t(s, d, "customer").select("c_custkey", double("c_nationkey").alias("v"))


@q("WITH r AS (SELECT event_type, unnest([0, 1]) AS gid FROM events) SELECT CASE WHEN gid = 0 THEN event_type END AS etype, CAST(gid AS INT) AS gid, count(*) AS n FROM r GROUP BY ALL")
def udtf_ancestors(s, d):
    @F.udtf(returnType="etype string, gid int")
    class Ancestors:
        def eval(self, etype: str):
            yield etype, 0
            yield None, 1

    s.udtf.register("ancestors_of", Ancestors)
    per = t(s, d, "events").groupBy(c("event_type").alias("e")).agg(F.count("*").alias("m"))
    return s.sql("SELECT a.etype, a.gid, sum(m) AS n FROM {per}, LATERAL ancestors_of(e) a GROUP BY a.etype, a.gid", per=per)


@q(None)
def approx_stats(s, d):
    """Approximate distinct users and median value per type; held to a tolerance in tests."""
    return t(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.percentile_approx("value", 0.5, 1000).alias("median"))
