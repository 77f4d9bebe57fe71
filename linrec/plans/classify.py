"""Node and graph classes, graph sizes, and the sizes that the cost bounds use."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linrec.plans.frontier import level_set, marked_reach, peel, reach_from, reach_set
from linrec.plans.iterate import Engine
from linrec.plans.prepare import activate
from linrec.plans.query import LinearQuery


def classify_nodes(engine: Engine, q: LinearQuery) -> DataFrame:
    """``node, node_class, first_level, levels``: single, multiple or recurring; ``levels`` is null for a recurring node."""
    marks = marked_reach(engine, q, mark=False)
    reach = marks.reach
    active, _ = engine.cut(activate(q.left, reach))
    free, n = peel(engine, active, reach, marks.n)
    if not n:
        levels = reach.limit(0).select(F.col("first_level").alias("level"), "node")
    else:
        inner, _ = engine.cut(active.join(free.select(F.col("node").alias("x1")), "x1", "left_semi").select("x", "x1"))
        levels = level_set(engine, q, left=inner, max_level=n).rows
    kept = levels.groupBy("node").agg(F.array_sort(F.collect_set("level")).alias("levels"))
    kind = F.when(F.col("levels").isNull(), "recurring").when(F.size("levels") > 1, "multiple").otherwise("single")
    return reach.join(kept, "node", "left").select("node", kind.alias("node_class"), "first_level", "levels")


def classify_graph(engine: Engine, q: LinearQuery, nodes: DataFrame | None = None) -> str:
    """regular (all nodes single), acyclic (some multiple) or cyclic (some recurring)."""
    nodes = classify_nodes(engine, q) if nodes is None else nodes
    found = {r[0] for r in nodes.select("node_class").distinct().collect()}  # three values at most
    return "cyclic" if "recurring" in found else "acyclic" if "multiple" in found else "regular"


def is_regular(engine: Engine, q: LinearQuery) -> bool:
    """Whether every active arc leads one first level on: a check of regularity in one pass after the reach loop."""
    reach = reach_set(engine, q)
    at = reach.select(F.col("node").alias("x"), F.col("first_level").alias("d"))
    to = reach.select(F.col("node").alias("x1"), F.col("first_level").alias("d1"))
    return not q.left.join(at, "x").join(to, "x1").where("d1 <> d + 1").limit(1).count()


def graph_arcs(q: LinearQuery) -> DataFrame:
    """``kind, a_side, a, b_side, b``: the arcs of the whole graph; a value on both sides is two nodes, right arcs are reversed.

    Exit arcs count only between values of left and of right.
    """
    left = q.left.select(F.lit("left").alias("kind"), F.lit("L").alias("a_side"), F.col("x").alias("a"), F.lit("L").alias("b_side"), F.col("x1").alias("b"))
    right = q.right.select(F.lit("right").alias("kind"), F.lit("R").alias("a_side"), F.col("y1").alias("a"), F.lit("R").alias("b_side"), F.col("y").alias("b"))
    ls = q.left.select(F.col("x").alias("v")).union(q.left.select("x1")).distinct()
    rs = q.right.select(F.col("y").alias("v")).union(q.right.select("y1")).distinct()
    cross = ls.select(F.col("v").alias("x"), F.col("v").alias("y")) if q.exit is None else q.exit
    cross = cross.join(ls.withColumnRenamed("v", "x"), "x", "left_semi").join(rs.withColumnRenamed("v", "y"), "y", "left_semi")
    exits = cross.select(F.lit("exit").alias("kind"), F.lit("L").alias("a_side"), F.col("x").alias("a"), F.lit("R").alias("b_side"), F.col("y").alias("b"))
    return left.union(exits).union(right)


def query_graph(engine: Engine, q: LinearQuery) -> DataFrame:
    """The arcs of ``graph_arcs`` whose tail can be reached from the source."""
    reach = reach_set(engine, q).select("node")
    arcs, _ = engine.cut(graph_arcs(q))
    left = arcs.where("kind = 'left'").join(reach.withColumnRenamed("node", "a"), "a", "left_semi")
    exits = arcs.where("kind = 'exit'").join(reach.withColumnRenamed("node", "a"), "a", "left_semi")
    right = arcs.where("kind = 'right'")
    walked = reach_from(engine, right.select(F.col("a").alias("x"), F.col("b").alias("x1")), exits.select(F.col("b").alias("node")))
    right = right.join(walked.withColumnRenamed("node", "a"), "a", "left_semi")
    cols = ["kind", "a_side", "a", "b_side", "b"]
    return left.select(cols).union(exits.select(cols)).union(right.select(cols))


def graph_sizes(engine: Engine, q: LinearQuery) -> DataFrame:
    """One row of node and arc numbers of the query graph and its left, exit and right parts."""
    arcs, _ = engine.cut(query_graph(engine, q))
    ends = arcs.select("kind", F.col("a_side").alias("side"), F.col("a").alias("v")).union(arcs.select("kind", F.col("b_side"), "b"))
    reach = reach_set(engine, q).select(F.lit("L").alias("side"), F.col("node").alias("v"))
    nodes = ends.select("side", "v").union(reach).distinct().agg(
        F.count("*").alias("n"), F.count_if(F.col("side") == "L").alias("n_left"), F.count_if(F.col("side") == "R").alias("n_right")
    )
    cross = ends.where("kind = 'exit'").select("side", "v").distinct().agg(F.count("*").alias("n_exit"))
    m = arcs.agg(
        F.count("*").alias("m"), F.count_if(F.col("kind") == "left").alias("m_left"), F.count_if(F.col("kind") == "exit").alias("m_exit"), F.count_if(F.col("kind") == "right").alias("m_right")
    )
    return nodes.crossJoin(cross).crossJoin(m)  # three tables of one row


def split_sizes(engine: Engine, q: LinearQuery, by: str) -> dict[str, int]:
    """Sizes of the part that counting may take: ``n`` nodes, ``m`` arcs inside, ``n_safe`` nodes from which no path leads out, ``m_safe`` arcs that enter these.

    ``by``: ``cut`` (nodes below the cut level), ``single`` (nodes with one
    distance) or ``nonrecurring`` (nodes with finitely many).
    """
    nodes, _ = engine.cut(classify_nodes(engine, q))
    if by == "cut":
        odd = nodes.where("node_class <> 'single'").agg(F.min("first_level")).first()[0]
        inside = F.lit(True) if odd is None else F.col("first_level") < odd
    elif by == "single":
        inside = F.col("node_class") == "single"
    elif by == "nonrecurring":
        inside = F.col("node_class") != "recurring"
    else:
        raise ValueError("by is cut, single or nonrecurring")
    own, out = nodes.where(inside).select("node"), nodes.where(~inside).select("node")
    active = activate(q.left, nodes)
    m = active.join(own.withColumnRenamed("node", "x"), "x", "left_semi").join(own.withColumnRenamed("node", "x1"), "x1", "left_semi").count()
    leading = reach_from(engine, active.select(F.col("x1").alias("x"), F.col("x").alias("x1")), out)
    safe = own.join(leading, "node", "left_anti")
    m_safe = active.join(safe.withColumnRenamed("node", "x1"), "x1", "left_semi").count()
    return {"n": own.count(), "m": m, "n_safe": safe.count(), "m_safe": m_safe}


def all_sizes(engine: Engine, q: LinearQuery) -> dict[str, int]:
    """The three kinds of split sizes with those of the whole graph, as the cost bounds name them."""
    whole = graph_sizes(engine, q).first().asDict()
    out = {k: int(v) for k, v in whole.items()}
    for by, tag in (("cut", "x"), ("single", "s"), ("nonrecurring", "m")):
        s = split_sizes(engine, q, by)
        out |= {f"n_{tag}": s["n"], f"m_{tag}": s["m"], f"n_{tag}_safe": s["n_safe"], f"m_{tag}_safe": s["m_safe"]}
    return out


def check_size_order(sizes: dict[str, int]) -> list[str]:
    """The order facts between split sizes that do not hold."""
    pairs = [(f"{a}_{t}", f"{a}_{t}_safe") for a in "nm" for t in "xsm"]
    pairs += [(f"{a}_{big}{tail}", f"{a}_{small}{tail}") for a in "nm" for big, small in (("s", "x"), ("m", "s")) for tail in ("", "_safe")]
    return [f"{big} < {small}" for big, small in pairs if big in sizes and small in sizes and sizes[big] < sizes[small]]
