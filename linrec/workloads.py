"""The workloads: literal graphs, graphs carried by the given tables, and generated families."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linrec.plans.query import LinearQuery
from linrec.sources.tables import literal_arcs, load_table

#: Fixed graphs of the small examples; right arcs are (y, y1), walked from y1 to y.
_W1_LEFT = [("a", "a1"), ("a", "a2"), ("a1", "a3"), ("a2", "a3"), ("a1", "a4"), ("a3", "a5")]
_W1_EXIT = [("a1", "b8"), ("a4", "b4"), ("a5", "b1")]
_W1_RIGHT = [("b5", "b8"), ("b6", "b1"), ("b1", "b6"), ("b9", "b1"), ("b3", "b4"), ("b7", "b3"), ("b8", "b3")]
_W4_LEFT = [("a", "b"), ("a", "c"), ("a", "d"), ("c", "e"), ("c", "f"), ("d", "f"), ("c", "h"), ("e", "h"), ("h", "k"), ("d", "g"), ("g", "i"), ("i", "j"), ("j", "g"), ("j", "l")]
_W4_EXIT = [("b", "q1"), ("f", "q2"), ("h", "q3"), ("k", "q4"), ("g", "q6"), ("l", "q6")]
_W4_RIGHT = [("q5", "q6"), ("q4", "q5"), ("q3", "q4"), ("q2", "q3"), ("q1", "q2"), ("q0", "q1"), ("q4", "q2")]


def literal_parts(name: str) -> tuple[list, list, list]:
    """Left, exit and right arcs of an example: ``regular``, ``acyclic``, ``cyclic`` or ``mixed``."""
    left = {"regular": _W1_LEFT, "acyclic": [*_W1_LEFT, ("a2", "a5")], "cyclic": [*_W1_LEFT, ("a5", "a2")], "mixed": _W4_LEFT}[name]
    return (left, _W4_EXIT, _W4_RIGHT) if name == "mixed" else (left, _W1_EXIT, _W1_RIGHT)


def small_graph(spark: SparkSession, name: str) -> LinearQuery:
    """A literal example as a query, source ``a``."""
    return from_lists(spark, *literal_parts(name), "a", name)


def from_lists(spark: SparkSession, left, exit_, right, source, name: str = "") -> LinearQuery:
    cross = None if exit_ is None else literal_arcs(spark, exit_, "x", "y")
    return LinearQuery(literal_arcs(spark, left, "x", "x1"), cross, literal_arcs(spark, right, "y", "y1"), source, name)


def _tag(letter: str, column: str):
    return F.concat(F.lit(letter), F.col(column).cast("string"))


def _arc(df: DataFrame, a, b) -> DataFrame:
    return df.select(a.alias("x"), b.alias("x1"))


def _pair(a, b):
    return F.struct(a.alias("x"), b.alias("x1"))


def _flip(left: DataFrame, names: tuple[str, str] = ("y", "y1")) -> DataFrame:
    """The arcs the other way round, marked as such so that ``prepare`` need not compute them again."""
    out = left.select(F.col("x1").alias(names[0]), F.col("x").alias(names[1]))
    out._linrec_reverse_of = left
    return out


def _parents(spark: SparkSession, d: str) -> DataFrame:
    orders = load_table(spark, d, "orders").select("o_orderkey", "o_custkey")
    customer = load_table(spark, d, "customer").select("c_custkey", "c_nationkey")
    nation = load_table(spark, d, "nation").select("n_nationkey", "n_regionkey")
    return (
        _arc(orders, _tag("O", "o_orderkey"), _tag("C", "o_custkey"))
        .union(_arc(customer, _tag("C", "c_custkey"), _tag("N", "c_nationkey")))
        .union(_arc(nation, _tag("N", "n_nationkey"), _tag("R", "n_regionkey")))
    )


def kin_climb(spark: SparkSession, d: str) -> LinearQuery:
    """Same generation upward: order, customer, nation, region."""
    up = _parents(spark, d)
    return LinearQuery(up, None, up.select(F.col("x").alias("y"), F.col("x1").alias("y1")), "O0", "kin_climb")


def region_fanout(spark: SparkSession, d: str) -> LinearQuery:
    """From a region down to orders, over to parts, up to brands, types and sizes."""
    left = _flip(_parents(spark, d), ("x", "x1"))
    lines = load_table(spark, d, "lineitem").where("l_linenumber = 1")
    cross = lines.select(_tag("O", "l_orderkey").alias("x"), _tag("P", "l_partkey").alias("y"))
    part = load_table(spark, d, "part")
    size = F.concat(F.lit("Z"), F.floor(F.col("p_size") / 10).cast("string"))
    right = (
        part.select(F.col("p_brand").alias("y"), _tag("P", "p_partkey").alias("y1"))
        .union(part.select(F.col("p_type").alias("y"), F.col("p_brand").alias("y1")))
        .union(part.select(size.alias("y"), F.col("p_type").alias("y1")))
    )
    return LinearQuery(left, cross, right, "R0", "region_fanout")


def _next_event(spark: SparkSession, d: str, *more: str) -> DataFrame:
    order = Window.partitionBy("user_id", *more).orderBy("ts", "event_id")
    e = load_table(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    return e.select(F.col("event_id").alias("x"), F.lead("event_id").over(order).alias("x1")).dropna()


def _first_event(spark: SparkSession, d: str) -> int:
    e = load_table(spark, d, "events").select("user_id", "event_id")
    return e.agg(F.min(F.struct("user_id", "event_id")).alias("m")).first()["m"]["event_id"]


def event_exits(spark: SparkSession, d: str) -> DataFrame:
    """Each event to the first strictly later event of the same type of the next user: an as-of join.

    Both sides stand in one order of time, latest first, so the last event of the next
    user before a row is the one wanted: one sort, linear in the events.
    """
    e = load_table(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    asking = e.select("user_id", "event_type", "ts", F.lit(1).alias("asks"), "event_id", F.lit(None).cast("long").alias("y"))
    later = e.select((F.col("user_id") - 1).alias("user_id"), "event_type", "ts", F.lit(0).alias("asks"), "event_id", F.col("event_id").cast("long").alias("y"))
    before = Window.partitionBy("user_id", "event_type").orderBy(F.desc("ts"), F.desc("asks"), F.desc("event_id")).rowsBetween(Window.unboundedPreceding, -1)
    met = asking.union(later).select("asks", F.col("event_id").alias("x"), F.last("y", ignorenulls=True).over(before).alias("y"))
    return met.where("asks = 1 and y is not null").select("x", "y")


def event_chain(spark: SparkSession, d: str) -> LinearQuery:
    """A user's events in a row; long and regular."""
    left = _next_event(spark, d)
    return LinearQuery(left, event_exits(spark, d), _flip(left), _first_event(spark, d), "event_chain")


def event_dag(spark: SparkSession, d: str) -> LinearQuery:
    """As ``event_chain`` with shortcuts to the next event of the same type; acyclic."""
    chain = _next_event(spark, d)
    left = chain.union(_next_event(spark, d, "event_type")).distinct()
    return LinearQuery(left, event_exits(spark, d), _flip(chain), _first_event(spark, d), "event_dag")


def type_cycle(spark: SparkSession, d: str) -> LinearQuery:
    """Which event type follows which: all nodes recur."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = load_table(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    left = e.select(F.col("event_type").alias("x"), F.lead("event_type").over(order).alias("x1")).dropna().distinct()
    return LinearQuery(left, None, _flip(left), "signup", "type_cycle")


def supply_mix(spark: SparkSession, d: str) -> LinearQuery:
    """Customers, their orders, suppliers of large lines and of neighbouring lines: nodes of all classes.

    Arcs repeat: ``prepare`` makes them distinct, and doing it here too sorts the millions twice.
    """
    orders = load_table(spark, d, "orders").select("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    by_customer = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    by_priority = Window.partitionBy("o_custkey", "o_orderpriority").orderBy("o_orderdate", "o_orderkey")
    # all arcs of orders from one pass: a customer's orders are shuffled once
    ranked = orders.select("o_custkey", "o_orderkey", "o_orderpriority", F.row_number().over(by_customer).alias("k"), F.lead("o_orderkey").over(by_customer).alias("n"), F.lead("o_orderkey").over(by_priority).alias("m"))
    here, urgent = _tag("O", "o_orderkey"), F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")
    steps = (F.when(F.col("k") == 1, _pair(_tag("C", "o_custkey"), here)), _pair(here, _tag("O", "n")), F.when(urgent, _pair(here, _tag("O", "m"))))
    lines = load_table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_suppkey", "l_quantity", "l_returnflag")
    large = lines.where("l_quantity >= 46")
    a = large.select("l_orderkey", "l_linenumber", F.col("l_suppkey").alias("s"), F.col("l_returnflag").alias("flag"))
    b = large.select("l_orderkey", (F.col("l_linenumber") - 1).alias("l_linenumber"), F.col("l_suppkey").alias("t"))
    beside = a.join(b, ["l_orderkey", "l_linenumber"])
    left = (
        ranked.select(F.explode(F.array(*steps)).alias("arc")).select("arc.x", "arc.x1")
        .union(_arc(lines.where("l_quantity >= 49"), _tag("O", "l_orderkey"), _tag("S", "l_suppkey")))
        .union(_arc(beside, _tag("S", "s"), _tag("S", "t")))
        .dropna()
    )
    supplier = load_table(spark, d, "supplier").select("s_suppkey")
    n = supplier.count()
    turned = F.concat(F.lit("S"), ((F.col("s_suppkey") * 7 + 3) % n).cast("string"))
    cross = lines.where("l_returnflag = 'R' and l_linenumber = 2").select(_tag("O", "l_orderkey").alias("x"), _tag("S", "l_suppkey").alias("y")).union(supplier.select(_tag("S", "s_suppkey").alias("x"), turned.alias("y")))
    right = beside.where("flag = 'R'").select(_tag("S", "t").alias("y"), _tag("S", "s").alias("y1"))
    return LinearQuery(left, cross, right, "C0", "supply_mix")


def accident(spark: SparkSession, d: str) -> LinearQuery:
    """``kin_climb`` with one corrupt arc from the source's region back to its customer."""
    q = kin_climb(spark, d)
    o = load_table(spark, d, "orders").where("o_orderkey = 0").select("o_custkey")
    c = load_table(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    n = load_table(spark, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_regionkey")
    back = o.join(c, "o_custkey").join(n, "c_nationkey").select(_tag("R", "n_regionkey").alias("x"), _tag("C", "o_custkey").alias("x1"))
    return LinearQuery(q.left.union(back), None, q.right, "O0", "accident")


def turn_chain(spark: SparkSession, d: str) -> LinearQuery:
    """Turns of a conversation, keys of two columns packed as structs."""
    t = load_table(spark, d, "conversations").select("conv_id", "turn").distinct()
    here = F.struct("conv_id", "turn")
    nxt = t.select("conv_id", (F.col("turn") - 1).alias("turn"))
    left = t.join(nxt, ["conv_id", "turn"]).select(here.alias("x"), F.struct("conv_id", (F.col("turn") + 1).alias("turn")).alias("x1"))
    other = t.select((F.col("conv_id") - 1).alias("conv_id"), "turn")
    cross = t.join(other, ["conv_id", "turn"]).select(here.alias("x"), F.struct((F.col("conv_id") + 1).alias("conv_id"), "turn").alias("y"))
    return LinearQuery(left, cross, _flip(left), (0, 0), "turn_chain")


def page_dag(spark: SparkSession, d: str) -> LinearQuery:
    """A page to the next page (by id) that shares a link with it."""
    pages = load_table(spark, d, "pages").select("page_id", "html")
    links = pages.select("page_id", F.explode(F.array_distinct(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)"))).alias("href"))
    order = Window.partitionBy("href").orderBy("page_id")
    left = links.select(F.col("page_id").alias("x"), F.lead("page_id").over(order).alias("x1")).dropna().distinct()
    return LinearQuery(left, None, _flip(left), 0, "page_dag")


def _dates(spark: SparkSession, d: str, kind: str) -> LinearQuery:
    """Dates of orders from all of them to years, months and days: a tree; the other kinds of graph have more arcs.

    ``acyclic``: urgent orders also lead from the year to the day.  ``cyclic``: they lead
    from the month back to the year, and there are no days.  ``mixed``: as ``acyclic``, and all orders lead to
    their status, which leads to their priorities and these back to it.
    """
    orders = load_table(spark, d, "orders").select(F.col("o_orderdate").cast("string").alias("date"), "o_orderstatus", "o_orderpriority").distinct()
    year, month, day = (F.substring("date", 1, n) for n in (4, 7, 10))
    every, urgent = F.lit("all"), orders.where("o_orderpriority = '1-URGENT'")
    left = _arc(orders, every, year).union(_arc(orders, year, month))
    if kind != "cyclic":
        left = left.union(_arc(orders, month, day))
    if kind in ("acyclic", "mixed"):
        left = left.union(_arc(urgent, year, day))
    if kind == "cyclic":
        left = left.union(_arc(urgent, month, year))
    if kind == "mixed":
        status, priority = F.col("o_orderstatus"), F.col("o_orderpriority")
        left = left.union(_arc(orders, every, status)).union(_arc(orders, status, priority)).union(_arc(orders, priority, status))
    left = left.distinct()
    return LinearQuery(left, None, _flip(left), "all", f"dates_{kind}")


def _dated(kind: str) -> Callable[[SparkSession, str], LinearQuery]:
    return lambda spark, d: _dates(spark, d, kind)


#: The literal examples by workload name; no table is read.
LITERAL = {f"literal_{name}": name for name in ("regular", "acyclic", "cyclic", "mixed")}
TABLE_WORKLOADS: dict[str, Callable[[SparkSession, str], LinearQuery]] = {
    f.__name__: f for f in (kin_climb, region_fanout, event_chain, event_dag, type_cycle, supply_mix, accident, turn_chain, page_dag)
} | {f"dates_{kind}": _dated(kind) for kind in ("regular", "acyclic", "cyclic", "mixed")}


def family(spark: SparkSession, kind: str, k: int) -> LinearQuery:
    """Generated families of size ``k``, identity exit, right arcs the left ones reversed.

    ``ladder`` (regular): rungs of two nodes, each to both of the next rung.
    ``comb`` (acyclic): a chain with arcs that skip one node.
    ``ring`` (cyclic): a cycle with a handle of ``k`` nodes before it.
    """
    i = F.col("id")
    if kind == "ladder":
        rung = spark.range(k).select(F.explode(F.array(F.lit(0), F.lit(1))).alias("s"), i).select("s", i, F.explode(F.array(F.lit(0), F.lit(1))).alias("t"))
        left = rung.select((2 * i + F.col("s")).alias("x"), (2 * i + 2 + F.col("t")).alias("x1")).where("x <> 1")
    elif kind == "comb":
        left = spark.range(k).select(i.alias("x"), (i + 1).alias("x1")).union(spark.range(k - 1).select(i.alias("x"), (i + 2).alias("x1")))
    elif kind == "ring":
        left = spark.range(2 * k).select(i.alias("x"), F.when(i == 2 * k - 1, F.lit(k)).otherwise(i + 1).cast("long").alias("x1"))
    else:
        raise ValueError("kind is ladder, comb or ring")
    return LinearQuery(left, None, _flip(left), 0, f"{kind}_{k}")


def with_gadget(q: LinearQuery, node, k: int) -> LinearQuery:
    """``q`` with an exit from ``node`` into a fresh right chain of ``k`` steps: its last value ``z0`` is an answer if ``node`` is at distance ``k``."""
    spark = q.left.sparkSession
    cross = q.exit.union(spark.createDataFrame([(node, f"z{k}")], q.exit.schema))
    chain = [(f"z{j - 1}", f"z{j}") for j in range(k, 0, -1)]
    right = q.right.union(spark.createDataFrame(chain, q.right.schema)) if chain else q.right
    return q.with_(exit=cross, right=right)
