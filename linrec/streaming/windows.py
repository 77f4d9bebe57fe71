"""Streams: windows, deduplication, joins and chains of events; reachability and the split kept up under new arcs.  Each is run to the end of what is there and returned as a table."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linrec.plans.iterate import new_path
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


def table_stream(spark: SparkSession, sf_dir: str, name: str, **options) -> DataFrame:
    """One table as a stream of files, whether the table is a file or a folder; a table that is not there is an error, not an empty stream."""
    path = f"{sf_dir}/{name}.parquet"
    reader = spark.readStream.schema(load_table(spark, sf_dir, name).schema).options(**options)
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(target).isDirectory():
        return reader.parquet(path)
    return reader.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``events`` as a stream."""
    read = table_stream(spark, sf_dir, "events")
    return read.withColumn("ts", F.timestamp_micros(micros_of(read)))


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream until its sources hold nothing new; the sink is a Parquet table, for other modes than append one rewritten by every batch."""
    spark = stream.sparkSession
    out, state = new_path(spark, "stream-out"), new_path(spark, "stream-state")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).queryName(f"q{uuid.uuid4().hex}")
    if mode == "append":
        query = writer.format("parquet").option("path", out).start()
    else:
        query = writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(out)).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


@_query("SELECT epoch_ms(time_bucket(INTERVAL 1 HOUR, ts)) // 1000 AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark, d):
    e = event_stream(spark, d).withWatermark("ts", "1 day")
    return drained(e.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n")), "complete").select(F.unix_seconds("window.start").alias("start"), "event_type", "n")


@_query("SELECT epoch_ms(time_bucket(INTERVAL 1 HOUR, ts)) // 1000 - 3600 * k AS start, count(*) AS n FROM events, (VALUES (0), (1)) AS v(k) GROUP BY 1")
def stream_sliding(spark, d):
    e = event_stream(spark, d)
    return drained(e.groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("n")), "complete").select(F.unix_seconds("window.start").alias("start"), "n")


@_query("""SELECT user_id, epoch_us(min(ts)) AS first, count(*) AS n FROM (
    SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM (
        SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, session""")
def stream_session(spark, d):
    e = event_stream(spark, d)
    s = e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"), F.min("ts").alias("first"))
    return drained(s, "complete").select("user_id", F.unix_micros("first").alias("first"), "n")


@_query("SELECT DISTINCT user_id, event_type, epoch_ms(date_trunc('hour', ts)) // 1000 AS hour FROM events")
def stream_dedup(spark, d):
    """Each user's event types once an hour; hours older than the watermark leave the state."""
    e = event_stream(spark, d).withColumn("hour", F.date_trunc("hour", "ts")).withWatermark("hour", "1 day")
    return drained(e.dropDuplicates(["user_id", "event_type", "hour"]).select("user_id", "event_type", "hour")).withColumn("hour", F.unix_seconds("hour"))


def chain_arcs(events: DataFrame) -> DataFrame:
    """``x, x1``: a stream of events (``user_id, event_id, ts``) as arcs from each event to its user's next one.

    The state of a user is the last event so far.  Events of a batch are put in the
    order of time and id; one that comes in a later batch than a younger one is
    linked behind what was last, as arcs that went out cannot be taken back.
    """

    def link(key, parts, state):
        last = state.get[0] if state.exists else None
        frame = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        ids = frame["event_id"].tolist()
        tails = ([] if last is None else [last]) + ids[:-1]
        heads = ids if last is not None else ids[1:]
        state.update((ids[-1],))
        yield pd.DataFrame({"x": pd.Series(tails, dtype="int64"), "x1": pd.Series(heads, dtype="int64")})

    wanted = events.select("user_id", "event_id", F.unix_micros("ts").alias("ts"))
    return wanted.groupBy("user_id").applyInPandasWithState(link, "x long, x1 long", "last long", "append", "NoTimeout")


@_query("SELECT * FROM (SELECT event_id AS x, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS x1 FROM events) WHERE x1 IS NOT NULL")
def stream_chain_arcs(spark, d):
    return drained(chain_arcs(event_stream(spark, d)))


@_query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_interval_join(spark, d):
    e = event_stream(spark, d).withWatermark("ts", "400 days")
    a = e.where("event_type = 'signup'").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"))
    met = a.join(b, F.expr("ua = ub AND tb >= ta AND tb <= ta + INTERVAL 1 HOUR"))
    return drained(met.select("a", "b"))


class Increments:
    """Tables that batches add to, each a folder of one part a batch below ``root``.

    What a batch reads are the parts of the batches before it, so a batch that is run
    again after a restart finds what it found the first time and writes the same.
    """

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root

    def _parts(self, name: str, before: int) -> list[str]:
        jvm = self.spark.sparkContext._jvm
        folder = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}")
        fs = folder.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        if not fs.exists(folder):
            return []
        names = [x.getPath().getName() for x in fs.listStatus(folder)]
        return [f"{self.root}/{name}/{n}" for n in names if n.startswith("b") and int(n[1:]) < before]

    def read(self, name: str, schema, before: int = 1 << 62) -> DataFrame:
        parts = self._parts(name, before)
        return self.spark.read.schema(schema).parquet(*parts) if parts else self.spark.createDataFrame([], schema)

    def add(self, name: str, rows: DataFrame, batch: int) -> DataFrame:
        path = f"{self.root}/{name}/b{batch}"
        rows.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(rows.schema).parquet(path)


def _followed(arcs: DataFrame, step, root: str) -> None:
    """Runs ``step(batch of distinct arcs, number)`` over a stream of arcs to its end; progress is kept below ``root``."""
    run = lambda batch, number: step(batch.select("x", "x1").dropna().distinct(), number)
    arcs.writeStream.foreachBatch(run).option("checkpointLocation", f"{root}/progress").trigger(availableNow=True).start().awaitTermination()


def maintain_reach(spark: SparkSession, arcs: DataFrame, source: DataFrame, root: str | None = None) -> DataFrame:
    """``node``: what a stream of arcs ``x, x1`` makes reachable from ``source`` (one row ``node``).

    Every batch adds its arcs to a table and goes on, semi-naive, from those of its
    arcs whose tail is reachable already, through nodes that are not reached yet;
    what was reached stays so under insertions.  All state lies below ``root``: a
    stream that is started again with it goes on where the last one ended.
    """
    from linrec.plans.frontier import reach_from
    from linrec.plans.iterate import Engine

    engine, root = Engine(spark), root or new_path(spark, "reach-state")
    tables = Increments(spark, root)
    node = source.select("node").schema
    kinds = arcs.select("x", "x1").schema

    def step(batch: DataFrame, number: int) -> None:
        fresh = tables.add("arcs", batch, number)
        known = tables.read("arcs", kinds, number).union(fresh)
        reached = tables.read("reach", node, number)
        if not reached.limit(1).count():
            starts, reached = source.select("node"), source.select("node").limit(0)
        else:
            starts = fresh.join(reached.select(F.col("node").alias("x")), "x", "left_semi").select(F.col("x1").alias("node")).join(reached, "node", "left_anti")
        tables.add("reach", reach_from(engine, known, starts, avoid=reached), number)

    _followed(arcs, step, root)
    found = tables.read("reach", node)
    return found if found.limit(1).count() else source.select("node")


_TREE = """l AS (SELECT 'C' || o_custkey AS x, 'O' || o_orderkey AS x1 FROM orders UNION SELECT 'O' || l_orderkey, 'S' || l_suppkey FROM lineitem WHERE l_quantity >= 49
    UNION SELECT 'S' || s_suppkey, 'N' || s_nationkey FROM supplier UNION SELECT 'C' || c_custkey, 'N' || c_nationkey FROM customer)"""


@_query("""WITH RECURSIVE l AS (SELECT 'C' || o_custkey AS x, 'O' || o_orderkey AS x1 FROM orders UNION SELECT 'O' || l_orderkey, 'S' || l_suppkey FROM lineitem WHERE l_quantity >= 49),
    reach(node) AS (SELECT 'C0' UNION SELECT x1 FROM reach JOIN l ON x = node) SELECT node FROM reach""")
def stream_reach(spark, d):
    """Reachability kept up over two streams of arcs: a customer's orders, and suppliers of large lines."""
    tag = lambda letter, c: F.concat(F.lit(letter), F.col(c).cast("string"))
    a = table_stream(spark, d, "orders").select(tag("C", "o_custkey").alias("x"), tag("O", "o_orderkey").alias("x1"))
    b = table_stream(spark, d, "lineitem").where("l_quantity >= 49").select(tag("O", "l_orderkey").alias("x"), tag("S", "l_suppkey").alias("x1"))
    return maintain_reach(spark, a.union(b), spark.range(1).select(F.lit("C0").alias("node")))


def maintain_split(spark: SparkSession, arcs: DataFrame, source: DataFrame, root: str | None = None) -> tuple[DataFrame, DataFrame]:
    """``node, level`` and ``node``: the level part and the pair part of the multiple strategy, kept up under a stream of arcs.

    A node's class only moves from one distance to several or to infinitely many as
    arcs come in, so a node leaves the level part for good once it is reached at
    another level or from the pair part; this is what guards counting against cycles
    that updates bring.  Each round looks at what the last one changed, and no node
    changes more than twice.  State lies below ``root`` as in ``maintain_reach``.
    """
    from linrec.plans.iterate import Engine

    engine, root = Engine(spark), root or new_path(spark, "split-state")
    tables = Increments(spark, root)
    kinds = arcs.select("x", "x1").schema
    states = source.select("node", F.lit(0).cast("long").alias("level"), F.lit(True).alias("demoted")).schema

    def standing(before: int) -> DataFrame:
        """``node, level``; the level of a demoted node is null."""
        rows = tables.read("states", states, before).groupBy("node").agg(F.max("demoted").alias("demoted"), F.min("level").alias("level"))
        return rows.select("node", F.when(~F.col("demoted"), F.col("level")).alias("level"))

    def step(batch: DataFrame, number: int) -> None:
        fresh = tables.add("arcs", batch, number)
        known = tables.read("arcs", kinds, number).union(fresh)
        now, n = engine.cut(standing(number))
        first = source.select("node", F.lit(0).cast("long").alias("level"))
        changes, changed, moved = None, first, 1
        if n:
            changed, moved = now, n
        through = known if not n else fresh  # what stood before is followed through new arcs only
        if not n:
            now, _ = engine.cut(first)
            changes = now.withColumn("demoted", F.lit(False))
        while moved:
            # levels that reach a node in this round; one from the pair part, or a second one, demotes
            met = through.join(changed.select(F.col("node").alias("x"), (F.col("level") + 1).alias("level")), "x").groupBy(F.col("x1").alias("node")).agg(
                F.min("level").alias("level"), ((F.count("level") < F.count("*")) | (F.min("level") < F.max("level"))).alias("demoted")
            )
            old = now.select("node", F.col("level").alias("old"), F.lit(True).alias("there"))
            met = met.join(old, "node", "left")
            fresh_node, counted = F.col("there").isNull(), F.col("old").isNotNull()
            demoted = F.col("demoted") | (counted & (F.col("level") != F.col("old")))
            met = met.where(fresh_node | (counted & demoted)).select("node", "level", demoted.alias("demoted"))
            changed, moved = engine.cut(met)
            if not moved:
                break
            changes = changed if changes is None else changes.unionByName(changed)
            changed = changed.select("node", F.when(~F.col("demoted"), F.col("level")).alias("level"))
            now, _ = engine.cut(now.join(changed.select("node"), "node", "left_anti").union(changed))
            through = known
        none = spark.createDataFrame([], states)
        tables.add("states", none if changes is None else changes.select("node", "level", "demoted"), number)

    _followed(arcs, step, root)
    found, _ = engine.cut(standing(1 << 62))
    return found.where("level is not null"), found.where("level is null").select("node")


def _tree_split(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    tag = lambda letter, c: F.concat(F.lit(letter), F.col(c).cast("string"))
    arc = lambda t, a, b: t.select(a.alias("x"), b.alias("x1"))
    arcs = arc(table_stream(spark, d, "orders"), tag("C", "o_custkey"), tag("O", "o_orderkey"))
    arcs = arcs.union(arc(table_stream(spark, d, "lineitem").where("l_quantity >= 49"), tag("O", "l_orderkey"), tag("S", "l_suppkey")))
    arcs = arcs.union(arc(table_stream(spark, d, "supplier"), tag("S", "s_suppkey"), tag("N", "s_nationkey")))
    arcs = arcs.union(arc(table_stream(spark, d, "customer"), tag("C", "c_custkey"), tag("N", "c_nationkey")))
    return maintain_split(spark, arcs, spark.range(1).select(F.lit("C0").alias("node")))


_SPLIT = f"""WITH RECURSIVE {_TREE}, lv(level, node) AS (SELECT CAST(0 AS BIGINT), 'C0' UNION SELECT level + 1, x1 FROM lv JOIN l ON x = node)
    SELECT node, {{}} FROM lv GROUP BY node HAVING count(*) {{}} 1"""


@_query(_SPLIT.format("min(level) AS level", "="))
def stream_split_level(spark, d):
    """The level part over streams of orders, lines, suppliers and customers, by the distance from one customer."""
    return _tree_split(spark, d)[0].select("node", "level")


@_query(_SPLIT.format("count(*) > 1 AS demoted", ">"))
def stream_split_pair(spark, d):
    """The pair part of the same: nations that are met both as the customer's own and as a supplier's."""
    return _tree_split(spark, d)[1].select("node", F.lit(True).alias("demoted"))
