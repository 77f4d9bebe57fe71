"""Scalar functions, and the few user-defined ones, on the given tables with their SQL."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linrec.sources.tables import load_table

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


@_query("SELECT p_partkey, upper(p_brand) AS up, substring(p_type, 1, 4) AS head, length(p_type) AS n, string_split(p_type, ' ')[1] AS word, regexp_extract(p_brand, '[0-9]+') AS digits, concat_ws('-', p_brand, p_type) AS joined FROM part")
def fn_string(spark, d):
    return load_table(spark, d, "part").select(
        "p_partkey", F.upper("p_brand").alias("up"), F.substring("p_type", 1, 4).alias("head"), F.length("p_type").cast("long").alias("n"), F.split("p_type", " ")[0].alias("word"),
        F.regexp_extract("p_brand", "[0-9]+", 0).alias("digits"), F.concat_ws("-", "p_brand", "p_type").alias("joined"),
    )


@_query("SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS first_day, CAST(o_orderdate AS DATE) + 30 AS later FROM orders")
def fn_date(spark, d):
    o = load_table(spark, d, "orders")
    return o.select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.date_trunc("month", "o_orderdate").cast("date").alias("first_day"), F.date_add(F.col("o_orderdate").cast("date"), 30).alias("later"))


@_query("SELECT p_partkey, p_size % 7 AS rest, CAST(floor(p_size / 10) AS BIGINT) AS bucket, abs(p_size - 25) AS away, greatest(p_size, 10) AS at_least, least(p_size, 40) AS at_most FROM part")
def fn_math(spark, d):
    p = F.col("p_size")
    return load_table(spark, d, "part").select("p_partkey", (p % 7).alias("rest"), F.floor(p / 10).alias("bucket"), F.abs(p - 25).alias("away"), F.greatest(p, F.lit(10)).alias("at_least"), F.least(p, F.lit(40)).alias("at_most"))


@_query("""SELECT l_orderkey, CAST(len(s) AS BIGINT) AS n, array_to_string(list_transform(s, lambda x: x + 1), ',') AS moved, array_to_string(list_filter(s, lambda x: x > 2), ',') AS above, list_contains(s, 1) AS has_one
    FROM (SELECT l_orderkey, list_sort(list_distinct(list(l_linenumber))) AS s FROM lineitem GROUP BY l_orderkey)""")
def fn_array(spark, d):
    s = load_table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.array_sort(F.collect_set("l_linenumber")).alias("s"))
    return s.select(
        "l_orderkey", F.size("s").cast("long").alias("n"), F.array_join(F.transform("s", lambda x: x + 1), ",").alias("moved"), F.array_join(F.filter("s", lambda x: x > 2), ",").alias("above"), F.array_contains("s", 1).alias("has_one")
    )


@_query("SELECT o_orderstatus, count(*) FILTER (WHERE o_orderpriority = '1-URGENT') AS urgent, count(DISTINCT o_orderpriority) AS kinds FROM orders GROUP BY o_orderstatus")
def fn_map(spark, d):
    n = load_table(spark, d, "orders").groupBy("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))
    m = n.groupBy("o_orderstatus").agg(F.map_from_entries(F.collect_list(F.struct("o_orderpriority", "n"))).alias("m"))
    return m.select("o_orderstatus", F.coalesce(F.try_element_at("m", F.lit("1-URGENT")), F.lit(0)).alias("urgent"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


@_query("SELECT event_id, json_type(props) AS kind, len(json_keys(props)) > 0 AS filled FROM events")
def fn_json(spark, d):
    parsed = F.from_json("props", "map<string,string>")
    return load_table(spark, d, "events").select("event_id", F.when(parsed.isNotNull(), F.lit("OBJECT")).alias("kind"), (F.size(parsed) > 0).alias("filled"))


@_query("SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS kind, coalesce(nullif(p_size, 1), -1) AS sized FROM part")
def fn_conditional(spark, d):
    p = F.col("p_size")
    return load_table(spark, d, "part").select("p_partkey", F.when(p < 10, "small").when(p < 30, "middle").otherwise("large").alias("kind"), F.coalesce(F.nullif(p, F.lit(1)), F.lit(-1)).alias("sized"))


@_query("SELECT l_orderkey + l_linenumber AS both, count(*) AS n FROM (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem) GROUP BY 1")
def fn_struct(spark, d):
    """Composite keys: a struct of two columns as one key."""
    k = load_table(spark, d, "lineitem").select(F.struct("l_orderkey", "l_linenumber").alias("k")).distinct()
    return k.groupBy((F.col("k.l_orderkey") + F.col("k.l_linenumber")).alias("both")).agg(F.count("*").alias("n"))


@F.pandas_udf(T.StringType())
def node_tag_udf(letter: pd.Series, key: pd.Series) -> pd.Series:
    """A node tag: one letter and a key."""
    return letter + key.astype("int64").astype(str)


@F.pandas_udf(T.LongType())
def index_span(level: pd.Series) -> int:
    """The span of a node's levels."""
    return int(level.max() - level.min())


@_query("SELECT o_orderkey, 'O' || o_orderkey AS tag FROM orders")
def udf_scalar(spark, d):
    return load_table(spark, d, "orders").select("o_orderkey", node_tag_udf(F.lit("O"), F.col("o_orderkey")).alias("tag"))


@_query("SELECT o_custkey, max(o_orderkey) - min(o_orderkey) AS span FROM orders GROUP BY o_custkey")
def udaf_grouped(spark, d):
    return load_table(spark, d, "orders").groupBy("o_custkey").agg(index_span("o_orderkey").alias("span"))


@F.udtf(returnType="level: bigint, node: bigint")
class WalkLevels:
    """Levels of one small arc array, walked in memory up to the number of its nodes."""

    def eval(self, arcs: list, source: int):
        out: dict[int, list[int]] = {}
        for a in arcs:
            out.setdefault(a["x"], []).append(a["x1"])
        now, level = {source}, 0
        bound = len({v for a in arcs for v in (a["x"], a["x1"])})
        while now and level <= bound:
            for v in sorted(now):
                yield level, v
            now = {w for v in now for w in out.get(v, [])}
            level += 1


@_query("SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS level, event_id AS node FROM events")
def udtf_walk(spark, d):
    """Every user's chain of events from its first one, each user's rows gathered as one array and walked by a table function."""
    from pyspark.sql import Window

    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = load_table(spark, d, "events").select("event_id", "user_id", "ts")
    arcs = e.select("user_id", F.col("event_id").alias("x"), F.lead("event_id").over(order).alias("x1"), F.row_number().over(order).alias("k"))
    rows = arcs.groupBy("user_id").agg(F.collect_list(F.when(F.col("x1").isNotNull(), F.struct("x", "x1"))).alias("arcs"), F.min_by("x", "k").alias("source"))
    spark.udtf.register("walk_levels", WalkLevels)
    rows.createOrReplaceTempView("__walks")
    return spark.sql("SELECT user_id, level, node FROM __walks, LATERAL walk_levels(arcs, source)")


@_query("SELECT o_custkey, count(*) - 1 AS steps FROM orders GROUP BY o_custkey")
def apply_local(spark, d):
    """An in-memory walk for each customer's own order chain: groups small enough for one task each."""

    def steps(pdf: pd.DataFrame) -> pd.DataFrame:
        keys = pdf.sort_values(["o_orderdate", "o_orderkey"])["o_orderkey"].tolist()
        follow = dict(zip(keys[:-1], keys[1:]))
        now, n = keys[0], 0
        while now in follow:
            now, n = follow[now], n + 1
        return pd.DataFrame({"o_custkey": [pdf["o_custkey"].iloc[0]], "steps": [n]})

    o = load_table(spark, d, "orders").select("o_custkey", "o_orderkey", "o_orderdate")
    return o.groupBy("o_custkey").applyInPandas(steps, "o_custkey long, steps long")
