"""Relational operators around the methods, each as one query on the given tables with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linrec.sources.tables import load_table, micros_of

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def _query(sql: str | None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


@_query("SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity >= 46")
def scan_pruned(spark, d):
    """A scan of three columns with a pushed filter."""
    return load_table(spark, d, "lineitem").where("l_quantity >= 46").select("l_orderkey", "l_linenumber", "l_quantity")


@_query("SELECT 'C' || o_custkey AS parent, 'O' || o_orderkey AS child FROM orders")
def proj_flip(spark, d):
    """Arcs of child to parent, turned round."""
    o = load_table(spark, d, "orders")
    return o.select(F.concat(F.lit("C"), F.col("o_custkey").cast("string")).alias("parent"), F.concat(F.lit("O"), F.col("o_orderkey").cast("string")).alias("child"))


@_query("SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_orderkey BETWEEN 100 AND 5000 AND o_orderpriority LIKE '%-%' AND o_custkey IS NOT NULL")
def filter_predicates(spark, d):
    o = load_table(spark, d, "orders")
    return o.where(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_orderkey").between(100, 5000) & F.col("o_orderpriority").like("%-%") & F.col("o_custkey").isNotNull()).select("o_orderkey", "o_orderpriority")


@_query("SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey")
def join_inner(spark, d):
    o, c = load_table(spark, d, "orders"), load_table(spark, d, "customer")
    return o.join(c, o.o_custkey == c.c_custkey).select("o_orderkey", "c_mktsegment")


@_query("SELECT l_orderkey, l_linenumber, l_quantity, o_orderstatus FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def join_sort_merge(spark, d):
    li, o = load_table(spark, d, "lineitem").hint("merge"), load_table(spark, d, "orders")
    return li.join(o, li.l_orderkey == o.o_orderkey).select("l_orderkey", "l_linenumber", "l_quantity", "o_orderstatus")


@_query("SELECT l_orderkey, l_suppkey, s_nationkey FROM lineitem JOIN supplier ON l_suppkey = s_suppkey")
def join_shuffle_hash(spark, d):
    li, s = load_table(spark, d, "lineitem"), load_table(spark, d, "supplier").hint("shuffle_hash")
    return li.join(s, li.l_suppkey == s.s_suppkey).select("l_orderkey", "l_suppkey", "s_nationkey")


@_query("SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey")
def join_left(spark, d):
    c, o = load_table(spark, d, "customer"), load_table(spark, d, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left").select("c_custkey", "o_orderkey")


@_query("SELECT c_custkey, o_orderkey FROM customer RIGHT JOIN orders ON c_custkey = o_custkey")
def join_right(spark, d):
    c, o = load_table(spark, d, "customer"), load_table(spark, d, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "right").select("c_custkey", "o_orderkey")


@_query("SELECT s_suppkey, c_custkey FROM supplier FULL JOIN customer ON s_suppkey = c_custkey")
def join_full(spark, d):
    s, c = load_table(spark, d, "supplier"), load_table(spark, d, "customer")
    return s.join(c, s.s_suppkey == c.c_custkey, "full").select("s_suppkey", "c_custkey")


@_query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_semi(spark, d):
    c, o = load_table(spark, d, "customer"), load_table(spark, d, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@_query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def join_anti(spark, d):
    c, o = load_table(spark, d, "customer"), load_table(spark, d, "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey")


@_query("SELECT n_name, r_name FROM nation, region")
def join_cross(spark, d):
    """Two tables of fixed size (25 and 5 rows at every scale)."""
    return load_table(spark, d, "nation").crossJoin(load_table(spark, d, "region")).select("n_name", "r_name")


@_query("SELECT n_nationkey, r_regionkey FROM nation JOIN region ON n_regionkey < r_regionkey")
def join_theta(spark, d):
    n, r = load_table(spark, d, "nation"), load_table(spark, d, "region")
    return n.join(F.broadcast(r), n.n_regionkey < r.r_regionkey).select("n_nationkey", "r_regionkey")


@_query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def join_range(spark, d):
    """Events of a user within ten minutes: equality on the user and a ten-minute slot, then the range."""
    events = load_table(spark, d, "events")
    e = events.select("event_id", "user_id", micros_of(events).alias("t"))
    width = 600_000_000
    a = e.select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("ta"), F.explode(F.array(F.floor(F.col("t") / width), F.floor(F.col("t") / width) + 1)).alias("slot"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"), F.floor(F.col("t") / width).alias("slot"))
    return a.join(b, ["user_id", "slot"]).where((F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + width)).select("a", "b")


@_query("""SELECT x, y FROM (SELECT a.event_id AS x, b.event_id AS y, row_number() OVER (PARTITION BY a.event_id ORDER BY b.ts, b.event_id) AS k
    FROM events a JOIN events b ON b.user_id = a.user_id + 1 AND b.event_type = a.event_type AND b.ts > a.ts) WHERE k = 1""")
def join_asof(spark, d):
    from linrec.workloads import event_exits

    return event_exits(spark, d).select("x", "y")


@_query("SELECT DISTINCT a.l_suppkey AS a, b.l_suppkey AS b FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey < b.l_suppkey")
def join_self(spark, d):
    li = load_table(spark, d, "lineitem").select("l_orderkey", "l_suppkey").distinct()
    return li.withColumnRenamed("l_suppkey", "a").join(li.withColumnRenamed("l_suppkey", "b"), "l_orderkey").where("a < b").select("a", "b").distinct()


@_query("SELECT a.k AS k, a.n AS n_a, b.n AS n_b FROM (SELECT nullif(c_nationkey, 3) AS k, count(*) AS n FROM customer GROUP BY 1) a JOIN (SELECT nullif(s_nationkey, 3) AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k IS NOT DISTINCT FROM b.k")
def join_nullsafe(spark, d):
    a = load_table(spark, d, "customer").groupBy(F.nullif(F.col("c_nationkey"), F.lit(3)).alias("k")).agg(F.count("*").alias("n_a"))
    b = load_table(spark, d, "supplier").groupBy(F.nullif(F.col("s_nationkey"), F.lit(3)).alias("k2")).agg(F.count("*").alias("n_b"))
    return a.join(b, a.k.eqNullSafe(b.k2)).select("k", "n_a", "n_b")


@_query("SELECT o_orderstatus, count(*) AS n, min(o_orderkey) AS least, max(o_orderkey) AS most, sum(o_custkey) AS total FROM orders GROUP BY o_orderstatus")
def agg_basic(spark, d):
    return load_table(spark, d, "orders").groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.min("o_orderkey").alias("least"), F.max("o_orderkey").alias("most"), F.sum("o_custkey").alias("total"))


@_query("SELECT o_custkey, arg_min(o_orderkey, (o_orderdate, o_orderkey)) AS first_order FROM orders GROUP BY o_custkey")
def agg_min_by(spark, d):
    return load_table(spark, d, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("first_order"))


@_query("SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")
def agg_distinct(spark, d):
    return load_table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("suppliers"))


@_query(None)
def agg_approx(spark, d):
    return load_table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


@_query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def agg_rollup(spark, d):
    return load_table(spark, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@_query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def agg_cube(spark, d):
    return load_table(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@_query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")
def agg_grouping_sets(spark, d):
    load_table(spark, d, "orders").createOrReplaceTempView("__orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM __orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")


@_query("SELECT l_linenumber, count(*) FILTER (WHERE l_returnflag = 'A') AS a, count(*) FILTER (WHERE l_returnflag = 'N') AS n, count(*) FILTER (WHERE l_returnflag = 'R') AS r FROM lineitem GROUP BY l_linenumber")
def agg_pivot(spark, d):
    p = load_table(spark, d, "lineitem").groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count("l_returnflag"))
    return p.na.fill(0).select("l_linenumber", F.col("A").alias("a"), F.col("N").alias("n"), F.col("R").alias("r"))


@_query("SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY l_suppkey HAVING count(*) > 10")
def agg_having(spark, d):
    return load_table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n")).where("n > 10")


@_query("SELECT l_suppkey, count(*) FILTER (WHERE l_quantity >= 46) AS large, count(*) AS n FROM lineitem GROUP BY l_suppkey")
def agg_filtered(spark, d):
    return load_table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.count_if(F.col("l_quantity") >= 46).alias("large"), F.count("*").alias("n"))


@_query("SELECT l_orderkey, array_to_string(list_sort(list_distinct(list(l_linenumber))), ',') AS lines FROM lineitem GROUP BY l_orderkey")
def agg_collect(spark, d):
    return load_table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.array_join(F.array_sort(F.collect_set("l_linenumber")), ",").alias("lines"))


def _user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


def _events(spark, d):
    return load_table(spark, d, "events").select("event_id", "user_id", "event_type", "ts")


@_query("SELECT event_id, lead(event_id) OVER w AS next, lag(event_id) OVER w AS prior FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lead_lag(spark, d):
    return _events(spark, d).select("event_id", F.lead("event_id").over(_user()).alias("next"), F.lag("event_id").over(_user()).alias("prior"))


@_query("SELECT event_id, CAST(row_number() OVER w AS INTEGER) AS k, CAST(ntile(4) OVER w AS INTEGER) AS quarter FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_row_number(spark, d):
    return _events(spark, d).select("event_id", F.row_number().over(_user()).alias("k"), F.ntile(4).over(_user()).alias("quarter"))


@_query("SELECT event_id, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_type)")
def win_rank(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_type")
    return _events(spark, d).select("event_id", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"))


@_query("SELECT event_id, CAST(sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, CAST(sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS last_three FROM events")
def win_running_sum(spark, d):
    return _events(spark, d).select("event_id", F.sum("event_id").over(_user().rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.sum("event_id").over(_user().rowsBetween(-2, 0)).alias("last_three"))


@_query("SELECT event_id, first_value(event_id) OVER w AS first, last_value(event_id) OVER w AS last, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last(spark, d):
    w = _user().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _events(spark, d).select("event_id", F.first("event_id").over(w).alias("first"), F.last("event_id").over(w).alias("last"), F.nth_value("event_id", 2).over(w).alias("second"))


@_query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS near FROM orders")
def win_range_frame(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey").rangeBetween(-1000, 0)
    return load_table(spark, d, "orders").select("o_orderkey", F.count("*").over(w).alias("near"))


@_query("SELECT l_suppkey, count(*) AS degree FROM lineitem GROUP BY l_suppkey ORDER BY degree DESC, l_suppkey LIMIT 20")
def sort_topk(spark, d):
    return load_table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("degree")).orderBy(F.desc("degree"), "l_suppkey").limit(20)


@_query("SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 10 OFFSET 25")
def limit_offset(spark, d):
    return load_table(spark, d, "customer").select("c_custkey").orderBy("c_custkey").offset(25).limit(10)


def _keys(spark, d):
    return load_table(spark, d, "customer").select(F.col("c_custkey").alias("k")), load_table(spark, d, "orders").select(F.col("o_custkey").alias("k"))


@_query("SELECT c_custkey AS k FROM customer UNION SELECT o_custkey FROM orders")
def set_union(spark, d):
    a, b = _keys(spark, d)
    return a.union(b).distinct()


@_query("SELECT c_custkey AS k FROM customer UNION ALL SELECT o_custkey FROM orders")
def set_union_all(spark, d):
    a, b = _keys(spark, d)
    return a.unionByName(b)


@_query("SELECT c_custkey AS k FROM customer INTERSECT SELECT o_custkey FROM orders")
def set_intersect(spark, d):
    a, b = _keys(spark, d)
    return a.intersect(b)


@_query("SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
def set_except(spark, d):
    a, b = _keys(spark, d)
    return a.subtract(b)


@_query("SELECT o_custkey AS k FROM orders EXCEPT ALL SELECT c_custkey FROM customer")
def set_except_all(spark, d):
    a, b = _keys(spark, d)
    return b.exceptAll(a)
