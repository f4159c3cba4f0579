"""The relational operators that users of a series need around its methods, as registered queries with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from snapbracket.functions import path_edges, path_interior
from snapbracket.sources.tables import load

Query = Callable[[SparkSession, str], DataFrame]
_Q: dict[str, Query] = {}
_O: dict[str, str] = {}


def _op(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        _Q[name] = f
        if sql:
            _O[name] = sql
        return f

    return keep


@_op("scan_pruned", "SELECT o_orderkey, o_custkey FROM orders WHERE o_totalprice > 300000")
def _(s, d):
    return load(s, d, "orders").where("o_totalprice > 300000").select("o_orderkey", "o_custkey")


@_op("proj_vertex_ids", "SELECT c_custkey * 4 AS vertex, c_name AS name FROM customer UNION ALL SELECT s_suppkey * 4 + 1, s_name FROM supplier")
def _(s, d):
    return load(s, d, "customer").select((F.col("c_custkey") * 4).alias("vertex"), F.col("c_name").alias("name")).union(load(s, d, "supplier").select(F.col("s_suppkey") * 4 + 1, "s_name"))


@_op("proj_case_weight", "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity >= 40 THEN 3 WHEN l_quantity >= 20 THEN 2 ELSE 1 END AS w FROM lineitem")
def _(s, d):
    return load(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.when(F.col("l_quantity") >= 40, 3).when(F.col("l_quantity") >= 20, 2).otherwise(1).alias("w"))


@_op("filter_in", "SELECT n_nationkey, n_name FROM nation WHERE n_regionkey IN (1, 3)")
def _(s, d):
    return load(s, d, "nation").where(F.col("n_regionkey").isin(1, 3)).select("n_nationkey", "n_name")


@_op("filter_like", "SELECT p_partkey, p_type FROM part WHERE p_type LIKE '%A%'")
def _(s, d):
    return load(s, d, "part").where(F.col("p_type").like("%A%")).select("p_partkey", "p_type")


@_op("filter_null_safe", "SELECT e.event_id FROM events e LEFT JOIN supplier ON s_suppkey = user_id WHERE s_suppkey IS NOT DISTINCT FROM NULL")
def _(s, d):
    j = load(s, d, "events").join(load(s, d, "supplier").select("s_suppkey"), F.col("user_id") == F.col("s_suppkey"), "left")
    return j.where(F.col("s_suppkey").eqNullSafe(F.lit(None))).select("event_id")


@_op("filter_alive_at", "SELECT DISTINCT o_custkey AS src FROM orders WHERE o_orderdate > TIMESTAMP '1999-01-01' AND o_orderdate <= TIMESTAMP '2000-01-01'")
def _(s, d):
    return load(s, d, "orders").where("o_orderdate > timestamp_ntz'1999-01-01' and o_orderdate <= timestamp_ntz'2000-01-01'").select(F.col("o_custkey").alias("src")).distinct()


@_op("join_edges_vertices", "SELECT n_name, r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def _(s, d):
    dims = load(s, d, "nation").join(F.broadcast(load(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))  # 25 and 5 rows at any scale
    return load(s, d, "customer").join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name", "r_name").agg(F.count("*").alias("customers"))


@_op("join_orders_lineitem", "SELECT o_custkey, count(*) AS lines, sum(l_linenumber) AS s FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey")
def _(s, d):
    j = load(s, d, "orders").hint("merge").join(load(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return j.groupBy("o_custkey").agg(F.count("*").alias("lines"), F.sum("l_linenumber").alias("s"))


@_op("join_shuffle_hash", "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
def _(s, d):
    return load(s, d, "lineitem").join(load(s, d, "supplier").hint("shuffle_hash"), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.count("*").alias("n"))


_SEG = "(VALUES (0, 1, 7), (1, 8, 19), (2, 20, 30))"


@_op("join_interval_segments", f"SELECT k AS segment_id, count(*) AS n FROM events JOIN {_SEG} t(k, a, b) ON day(ts) BETWEEN a AND b GROUP BY k")
def _(s, d):
    seg = s.createDataFrame([(0, 1, 7), (1, 8, 19), (2, 20, 30)], "segment_id int, a int, b int")
    return load(s, d, "events").select(F.day("ts").alias("day")).join(F.broadcast(seg), F.expr("day between a and b")).groupBy("segment_id").agg(F.count("*").alias("n"))


@_op("join_asof_weight", "SELECT p.event_id, max(c.event_id) FILTER (c.ts = m.t) AS click FROM (SELECT p.event_id, p.user_id, max(c.ts) AS t FROM events p JOIN events c ON p.user_id = c.user_id AND p.event_type = 'purchase' AND c.event_type = 'click' AND c.ts <= p.ts GROUP BY ALL) m JOIN events p ON p.event_id = m.event_id JOIN events c ON c.user_id = m.user_id AND c.event_type = 'click' AND c.ts = m.t GROUP BY p.event_id")
def _(s, d):
    """As-of join without a join: a user's rows in time order carry the last click along."""
    e = load(s, d, "events").where("event_type in ('click', 'purchase')")
    by = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "click", 0).otherwise(1), "event_id")
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(by)
    return e.withColumn("click", last).where("event_type = 'purchase' and click is not null").select("event_id", "click")


@_op("join_theta_nation", "SELECT a.n_name AS x, b.n_name AS y FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")
def _(s, d):
    a, b = (load(s, d, "nation").select(F.col("n_nationkey").alias(f"k{i}"), F.col("n_name").alias(c), F.col("n_regionkey").alias(f"r{i}")) for i, c in ((1, "x"), (2, "y")))
    return a.join(F.broadcast(b), F.expr("k1 < k2 and r1 = r2")).select("x", "y")


@_op("semi_active_customers", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(s, d):
    return load(s, d, "customer").join(load(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@_op("anti_idle_customers", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderdate >= TIMESTAMP '2001-01-01')")
def _(s, d):
    return load(s, d, "customer").join(load(s, d, "orders").where("o_orderdate >= timestamp_ntz'2001-01-01'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


_PAIRS = "SELECT DISTINCT o_custkey AS c, l_suppkey AS s FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE year(o_orderdate) = {}"


def _pairs(s, d, year):
    o = load(s, d, "orders").where(F.year("o_orderdate") == year)
    return o.join(load(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("c"), F.col("l_suppkey").alias("s")).distinct()


@_op("full_outer_snapshots", f"SELECT coalesce(a.c, b.c) AS c, coalesce(a.s, b.s) AS s, a.c IS NOT NULL AS early, b.c IS NOT NULL AS late FROM ({_PAIRS.format(1999)}) a FULL OUTER JOIN ({_PAIRS.format(2000)}) b ON a.c = b.c AND a.s = b.s")
def _(s, d):
    a, b = _pairs(s, d, 1999).withColumn("x", F.lit(True)), _pairs(s, d, 2000).withColumn("y", F.lit(True))
    return a.join(b, ["c", "s"], "full_outer").select("c", "s", F.coalesce("x", F.lit(False)).alias("early"), F.coalesce("y", F.lit(False)).alias("late"))


for _name, _word in (("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT")):

    @_op(f"snap_{_name}", f"{_PAIRS.format(1999)} {_word} {_PAIRS.format(2000)}")
    def _(s, d, name=_name):
        a, b = _pairs(s, d, 1999), _pairs(s, d, 2000)
        return {"union": a.union(b).distinct(), "intersect": a.intersect(b), "except": a.subtract(b)}[name]


_NAT = "SELECT c_nationkey AS n FROM customer", "SELECT s_nationkey AS n FROM supplier"
for _name, _word in (("union_all", "UNION ALL"), ("intersect_all", "INTERSECT ALL"), ("except_all", "EXCEPT ALL")):

    @_op(f"snap_{_name}", f"{_NAT[0]} {_word} {_NAT[1]}")
    def _(s, d, name=_name):
        a, b = load(s, d, "customer").select(F.col("c_nationkey").alias("n")), load(s, d, "supplier").select(F.col("s_nationkey").alias("n"))
        return {"union_all": a.unionAll(b), "intersect_all": a.intersectAll(b), "except_all": a.exceptAll(b)}[name]


_E = "(SELECT DISTINCT c_nationkey AS a, s_nationkey AS b FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE l_quantity > 49)"


def _nation_edges(s, d):
    j = load(s, d, "lineitem").where("l_quantity > 49").join(load(s, d, "orders"), F.col("o_orderkey") == F.col("l_orderkey")).join(load(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(load(s, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return j.select(F.col("c_nationkey").alias("a"), F.col("s_nationkey").alias("b")).distinct()


@_op("two_hop_neighbours", f"SELECT DISTINCT x.a AS a, y.b AS b FROM {_E} x JOIN {_E} y ON x.b = y.a WHERE x.a <> y.b")
def _(s, d):
    e = _nation_edges(s, d)
    return e.join(e.toDF("b", "c"), "b").where("a <> c").select("a", F.col("c").alias("b")).distinct()


@_op("triangles", f"SELECT x.a AS a, x.b AS b, y.b AS c FROM {_E} x JOIN {_E} y ON x.b = y.a JOIN {_E} z ON z.a = x.a AND z.b = y.b WHERE x.a < x.b AND x.b < y.b")
def _(s, d):
    e = _nation_edges(s, d).where("a < b")
    return e.join(e.toDF("b", "c"), "b").join(e.toDF("a", "c"), ["a", "c"]).select("a", "b", "c")


@_op("agg_degree", "SELECT o_custkey AS vertex, count(DISTINCT l_suppkey) AS degree FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def _(s, d):
    return load(s, d, "orders").join(load(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_custkey").alias("vertex")).agg(F.count_distinct("l_suppkey").alias("degree"))


@_op("agg_distinct", "SELECT count(DISTINCT user_id) AS users, count(DISTINCT event_type) AS types FROM events")
def _(s, d):
    return load(s, d, "events").agg(F.count_distinct("user_id").alias("users"), F.count_distinct("event_type").alias("types"))


@_op("agg_approx_distinct")
def _(s, d):
    return load(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.01).alias("users"))


@_op("agg_filter", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'purchase') AS purchases FROM events GROUP BY user_id")
def _(s, d):
    return load(s, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.count_if(F.col("event_type") == "purchase").alias("purchases"))


@_op("agg_percentile", "SELECT l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) AS p50, round(quantile_cont(l_quantity, 0.9), 6) AS p90 FROM lineitem GROUP BY 1")
def _(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", 0.5), 6).alias("p50"), F.round(F.percentile("l_quantity", 0.9), 6).alias("p90"))


def _customers(s, d):
    dims = load(s, d, "nation").join(F.broadcast(load(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return load(s, d, "customer").join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey"))


_CUST = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


@_op("rollup_region_nation", f"SELECT r_name, n_name, count(*) AS n {_CUST} GROUP BY ROLLUP (r_name, n_name)")
def _(s, d):
    return _customers(s, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@_op("cube_flag_status", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _(s, d):
    return load(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_op("grouping_sets_trade", f"SELECT r_name, c_mktsegment, count(*) AS n {_CUST} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def _(s, d):
    return _customers(s, d).groupingSets([[F.col("r_name")], [F.col("c_mktsegment")], []], F.col("r_name"), F.col("c_mktsegment")).agg(F.count("*").alias("n"))


_TYPES = ("click", "purchase", "signup", "view")


@_op("pivot_event_type", "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in _TYPES) + f" FROM events WHERE event_type IN {_TYPES} GROUP BY user_id")
def _(s, d):
    p = load(s, d, "events").where(F.col("event_type").isin(*_TYPES)).groupBy("user_id").pivot("event_type", list(_TYPES)).count()
    return p.na.fill(0)


@_op("unpivot_order_counts", "SELECT o_orderstatus AS status, k AS measure, v AS value FROM (SELECT o_orderstatus, count(*) AS orders, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1) UNPIVOT (v FOR k IN (orders, customers))")
def _(s, d):
    g = load(s, d, "orders").groupBy(F.col("o_orderstatus").alias("status")).agg(F.count("*").alias("orders"), F.count_distinct("o_custkey").alias("customers"))
    return g.unpivot("status", ["orders", "customers"], "measure", "value")


_DEG = "(SELECT o_custkey AS v, count(*) AS d FROM orders GROUP BY 1)"


def _degree(s, d):
    return load(s, d, "orders").groupBy(F.col("o_custkey").alias("v")).agg(F.count("*").alias("d"))


@_op("win_rank_degree", f"SELECT v, d, rank() OVER (PARTITION BY v % 10 ORDER BY d DESC) AS r, dense_rank() OVER (PARTITION BY v % 10 ORDER BY d DESC) AS dr, row_number() OVER (PARTITION BY v % 10 ORDER BY d DESC, v) AS rn, ntile(4) OVER (PARTITION BY v % 10 ORDER BY d DESC, v) AS q FROM {_DEG}")
def _(s, d):
    w, u = (Window.partitionBy(F.col("v") % 10).orderBy(F.desc("d"), *x) for x in ((), ("v",)))
    return _degree(s, d).select("v", "d", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.row_number().over(u).alias("rn"), F.ntile(4).over(u).alias("q"))


@_op("win_top_partner", "SELECT c, s, n FROM (SELECT *, row_number() OVER (PARTITION BY c ORDER BY n DESC, s) AS k FROM (SELECT o_custkey AS c, l_suppkey AS s, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1, 2)) WHERE k = 1")
def _(s, d):
    g = load(s, d, "orders").join(load(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_custkey").alias("c"), F.col("l_suppkey").alias("s")).agg(F.count("*").alias("n"))
    return g.withColumn("k", F.row_number().over(Window.partitionBy("c").orderBy(F.desc("n"), "s"))).where("k = 1").drop("k")


@_op("win_lag_distance", "SELECT event_id, date_diff('second', lag(ts) OVER w, ts) AS gap, lead(event_id) OVER w AS next FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    sec = F.expr("timestampdiff(SECOND, timestamp_ntz'1970-01-01', date_trunc('second', ts))")
    e = load(s, d, "events").withColumn("t", sec)
    return e.select("event_id", (F.col("t") - F.lag("t").over(w)).alias("gap"), F.lead("event_id").over(w).alias("next"))


@_op("win_first_last", "SELECT DISTINCT user_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def _(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load(s, d, "events").select("user_id", F.first("event_id").over(w).alias("first"), F.last("event_id").over(w).alias("last"), F.nth_value("event_id", 2).over(w).alias("second")).distinct()


@_op("win_running_edges", "SELECT o_custkey, o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS n FROM orders")
def _(s, d):
    return load(s, d, "orders").select("o_custkey", "o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-4, 0)).alias("n"))


@_op("win_trailing_days", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 90 DAYS PRECEDING AND CURRENT ROW) AS n FROM orders")
def _(s, d):
    o = load(s, d, "orders").withColumn("t", F.expr("timestampdiff(SECOND, timestamp_ntz'1970-01-01', o_orderdate)"))
    return o.select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("t").rangeBetween(-90 * 86400, 0)).alias("n"))


@_op("topk_hubs", f"SELECT v, d FROM {_DEG} ORDER BY d DESC, v LIMIT 10")
def _(s, d):
    return _degree(s, d).orderBy(F.desc("d"), "v").limit(10)


@_op("topk_per_snapshot", "SELECT y, v, n FROM (SELECT *, row_number() OVER (PARTITION BY y ORDER BY n DESC, v) AS k FROM (SELECT year(o_orderdate) AS y, o_custkey AS v, count(*) AS n FROM orders GROUP BY 1, 2)) WHERE k <= 3")
def _(s, d):
    g = load(s, d, "orders").groupBy(F.year("o_orderdate").cast("long").alias("y"), F.col("o_custkey").alias("v")).agg(F.count("*").alias("n"))
    return g.withColumn("k", F.row_number().over(Window.partitionBy("y").orderBy(F.desc("n"), "v"))).where("k <= 3").drop("k")


@_op("href_hosts", "SELECT page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS links FROM pages")
def _(s, d):
    return load(s, d, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).cast("long").alias("links"))


@_op("url_parse", "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) AS path FROM pages")
def _(s, d):
    return load(s, d, "pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path"))


@_op("doc_word_counts", "SELECT lang, sum(len(string_split(text, ' '))) AS words FROM documents GROUP BY lang")
def _(s, d):
    return load(s, d, "documents").groupBy("lang").agg(F.sum(F.size(F.split("text", " "))).alias("words"))


@_op("props_key", "SELECT regexp_extract(props, '([0-9]+)', 1) AS k, count(*) AS n FROM events GROUP BY 1")
def _(s, d):
    return load(s, d, "events").select(F.from_json("props", "k int").alias("p")).groupBy(F.col("p.k").cast("string").alias("k")).agg(F.count("*").alias("n"))


@_op("snap_of_ts", "SELECT event_id, (epoch_us(ts) - 1704067200000000) // 14400000000 AS snap FROM events")
def _(s, d):
    return load(s, d, "events").select("event_id", F.expr("(timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01', ts) - 1704067200000000L) div 14400000000L").alias("snap"))


@_op("month_bucket", "SELECT strftime(o_orderdate, '%Y-%m') AS m, count(*) AS n FROM orders GROUP BY 1")
def _(s, d):
    return load(s, d, "orders").groupBy(F.date_format("o_orderdate", "yyyy-MM").alias("m")).agg(F.count("*").alias("n"))


@_op("similarity_math", "SELECT p_partkey, floor(p_retailprice / 7) AS f, p_size % 7 AS m, greatest(p_size, 25) AS g, least(p_size, 25) AS l, round(sqrt(p_retailprice), 6) AS r FROM part")
def _(s, d):
    return load(s, d, "part").select("p_partkey", F.floor(F.col("p_retailprice") / 7).cast("double").alias("f"), F.pmod("p_size", F.lit(7)).alias("m"), F.greatest("p_size", F.lit(25)).alias("g"), F.least("p_size", F.lit(25)).alias("l"), F.round(F.sqrt("p_retailprice"), 6).alias("r"))


_PATH = "SELECT user_id, list(event_id ORDER BY ts, event_id) AS p FROM events WHERE event_type = 'purchase' GROUP BY user_id"


def _user_paths(s, d):
    e = load(s, d, "events").where("event_type = 'purchase'").groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id"))).alias("x"))
    return e.select("user_id", F.col("x.event_id").alias("p"))


@_op("path_edges", f"SELECT user_id, p[i] AS src, p[i + 1] AS dst FROM ({_PATH}), unnest(range(1, len(p))) t(i)")
def _(s, d):
    return _user_paths(s, d).select("user_id", F.inline(path_edges("p")))


@_op("path_interior", f"SELECT user_id, greatest(len(p) - 2, 0) AS n, coalesce(list_sum(p[2:-2]), 0) AS s FROM ({_PATH})")
def _(s, d):
    return _user_paths(s, d).withColumn("i", path_interior("p")).select("user_id", F.size("i").cast("long").alias("n"), F.aggregate("i", F.lit(0).cast("long"), lambda a, x: a + x).alias("s"))


@_op("rule_map", "SELECT event_type AS k, count(*) AS v FROM events GROUP BY 1")
def _(s, d):
    m = load(s, d, "events").groupBy("event_type").count().agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m"))
    return m.select(F.explode("m").alias("k", "v"))


@_op("exists_edge", "SELECT n_name FROM nation WHERE EXISTS (SELECT 1 FROM supplier WHERE s_nationkey = n_nationkey AND s_acctbal > 5000)")
def _(s, d):
    return s.sql("SELECT n_name FROM {n} n WHERE EXISTS (SELECT 1 FROM {p} p WHERE p.s_nationkey = n.n_nationkey AND p.s_acctbal > 5000)", n=load(s, d, "nation"), p=load(s, d, "supplier"))


@_op("scalar_avg_similarity", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
def _(s, d):
    return s.sql("SELECT c_custkey FROM {c} WHERE c_acctbal > (SELECT avg(c_acctbal) FROM {c})", c=load(s, d, "customer"))


@_op("reach_recursive", f"WITH RECURSIVE e AS (SELECT * FROM {_E} WHERE a < b), r AS (SELECT 0 AS v, 0 AS d UNION ALL SELECT e.b, r.d + 1 FROM r JOIN e ON e.a = r.v WHERE r.d < 3) SELECT v, min(d) AS d FROM r GROUP BY v")
def _(s, d):
    e = _nation_edges(s, d).where("a < b")
    return s.sql("WITH RECURSIVE r(v, d) AS (SELECT 0, 0 UNION ALL SELECT e.b, r.d + 1 FROM r JOIN {e} e ON e.a = r.v WHERE r.d < 3) SELECT v, min(d) AS d FROM r GROUP BY v", e=e)


@_op("sample_pairs", "SELECT c_custkey FROM customer WHERE (c_custkey * 2654435761) % 1000 < 100")
def _(s, d):
    """A deterministic sample: the sampling is the operator."""
    return load(s, d, "customer").where((F.col("c_custkey") * 2654435761) % 1000 < 100).select("c_custkey")


def queries() -> dict[str, Query]:
    return dict(_Q)


def oracle_sql() -> dict[str, str]:
    return dict(_O)
