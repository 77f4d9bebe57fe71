"""Cost measures: closed forms of what the loops retrieve, asymptotic bounds, and the order of methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linrec.plans.query import LinearQuery

METHODS = [
    "counting",
    "magic",
    "basic",
    "single_independent",
    "single_integrated",
    "multiple_independent",
    "multiple_integrated",
    "recurring_independent",
    "recurring_integrated",
]
CLASSES = ["regular", "acyclic", "cyclic"]


def expected_reach(q: LinearQuery, reach: DataFrame) -> DataFrame:
    """``retrieved`` of a loop that expands every node once: the active left arcs."""
    return q.left.join(reach.select(F.col("node").alias("x")), "x", "left_semi").agg(F.count("*").alias("retrieved"))


def expected_up(q: LinearQuery, levels: DataFrame) -> DataFrame:
    """``retrieved`` of a loop that expands every (level, node) once."""
    out = q.left.groupBy(F.col("x").alias("node")).agg(F.count("*").alias("d"))
    return levels.join(out, "node").agg(F.coalesce(F.sum("d"), F.lit(0)).alias("retrieved"))


def expected_pairs(q: LinearQuery, pairs: DataFrame, seed_nodes: DataFrame, guard: DataFrame) -> DataFrame:
    """``retrieved`` of the pair phase: its exits, and for every pair the in-arcs from the guard times the right arcs."""
    into = q.left.join(guard.select(F.col("node").alias("x")), "x", "left_semi").groupBy(F.col("x1").alias("x")).agg(F.count("*").alias("i"))
    right = q.right.groupBy(F.col("y1").alias("y")).agg(F.count("*").alias("d"))
    seeds = seed_nodes if q.exit is None else q.exit.join(seed_nodes.select(F.col("node").alias("x")), "x", "left_semi")
    steps = pairs.join(into, "x").join(right, "y").agg(F.coalesce(F.sum(F.col("i") * F.col("d")), F.lit(0)).alias("s"))
    return steps.crossJoin(seeds.agg(F.count("*").alias("e"))).select((F.col("s") + F.col("e")).alias("retrieved"))  # two rows in all


def touched_and_active(q: LinearQuery, pairs: DataFrame, reach: DataFrame) -> DataFrame:
    """``touched, active``: what the pair phase retrieves if left arcs are met first and filtered by reach afterwards, and if they are restricted first (as the library does)."""
    nodes = reach.select("node")
    active = expected_pairs(q, pairs, nodes, nodes).withColumnRenamed("retrieved", "active")
    into = q.left.groupBy(F.col("x1").alias("x")).agg(F.count("*").alias("i"))
    right = q.right.groupBy(F.col("y1").alias("y")).agg(F.count("*").alias("d"))
    steps = pairs.join(into, "x").join(right, "y").agg(F.coalesce(F.sum(F.col("i") * F.col("d")), F.lit(0)).alias("s"))
    seeds = nodes if q.exit is None else q.exit.join(nodes.withColumnRenamed("node", "x"), "x", "left_semi")
    touched = steps.crossJoin(seeds.agg(F.count("*").alias("e"))).select((F.col("s") + F.col("e")).alias("touched"))
    return touched.crossJoin(active)  # one row each


def expected_descent(q: LinearQuery, sets: DataFrame) -> DataFrame:
    """``retrieved`` of the descent whose sets are ``level, y``: the right arcs of every value above level 0."""
    right = q.right.groupBy(F.col("y1").alias("y")).agg(F.count("*").alias("d"))
    return sets.where("level > 0").join(right, "y").agg(F.coalesce(F.sum("d"), F.lit(0)).alias("retrieved"))


def expected_transfer(q: LinearQuery, level_part: DataFrame, pairs: DataFrame) -> DataFrame:
    """``retrieved`` of the transfer: for every row of the level part its left arcs into pairs, times the right arcs there."""
    right = q.right.groupBy(F.col("y1").alias("y")).agg(F.count("*").alias("d"))
    value = pairs.join(right, "y").groupBy(F.col("x").alias("x1")).agg(F.sum("d").alias("v"))
    arcs = q.left.join(value, "x1").groupBy(F.col("x").alias("node")).agg(F.sum("v").alias("v"))
    return level_part.join(arcs, "node").agg(F.coalesce(F.sum("v"), F.lit(0)).alias("retrieved"))


def bound(method: str, graph_class: str, sizes: dict[str, int]) -> float:
    """The asymptotic bound of a method with all constants 1; infinite where it is unsafe.

    ``sizes``: ``n_left, m_left, m_right`` and the split sizes ``n_x, m_x, n_x_safe,
    m_x_safe`` (below the cut), ``_s`` (single) and ``_m`` (not recurring).
    """
    n, m, r = sizes["n_left"], sizes["m_left"], sizes["m_right"]
    if method == "magic":
        return m * r
    if graph_class == "regular":
        return m + n * r
    if method == "counting":
        return n * m + n * r if graph_class == "acyclic" else float("inf")
    if method == "basic":
        return m * r
    strategy, coupling = method.split("_")
    tail = "" if coupling == "integrated" else "_safe"
    tag = {"single": "x", "multiple": "s", "recurring": "m"}[strategy]
    if strategy == "recurring" and graph_class == "acyclic":
        return n * m + n * r
    first = n * m if strategy == "recurring" else m
    return first + (m - sizes[f"m_{tag}{tail}"]) * r + sizes[f"n_{tag}{tail}"] * r


def bound_peeled(coupling: str, graph_class: str, sizes: dict[str, int]) -> float:
    """The recurring bound where recurring nodes are found in linear time and only others carry distances."""
    first = sizes["m_left"] + sizes["n_m"] * sizes["m_m"]
    return bound(f"recurring_{coupling}", graph_class, sizes) - sizes["n_left"] * sizes["m_left"] + first if graph_class != "regular" else bound("counting", "regular", sizes)


#: (cheaper or equal, other, class, whether only on the average).
HIERARCHY: list[tuple[str, str, str, bool]] = [
    ("counting", "magic", "regular", False),
    ("counting", "magic", "acyclic", True),
    ("magic", "counting", "cyclic", False),
    ("basic", "counting", "regular", False),
    ("counting", "basic", "regular", False),
    ("counting", "basic", "acyclic", True),
    ("basic", "counting", "cyclic", False),
    *((a, b, c, False) for a, b in (("basic", "magic"), ("magic", "basic")) for c in ("acyclic", "cyclic")),
    *((f"{s}_{p}", f"{s}_{o}", "regular", False) for s in ("single", "multiple", "recurring") for p, o in (("integrated", "independent"), ("independent", "integrated"))),
    *((f"{s}_integrated", f"{s}_independent", c, False) for s in ("single", "multiple", "recurring") for c in ("acyclic", "cyclic")),
    *(("single_independent", "basic", c, False) for c in CLASSES),
    *((f"multiple_{p}", f"single_{p}", c, False) for p in ("independent", "integrated") for c in CLASSES),
    *((f"recurring_{p}", f"multiple_{p}", c, c != "regular") for p in ("independent", "integrated") for c in CLASSES),
]


def check_hierarchy(costs: dict[str, float], graph_class: str, slack: float = 1.0, average: bool = True) -> list[str]:
    """Edges of the hierarchy that ``costs`` break: the cheaper method costs more than ``slack`` times the other.

    Edges that hold only on the average (left arcs of the order of right arcs) are
    skipped without ``average``.
    """
    out = []
    for a, b, c, only in HIERARCHY:
        if c == graph_class and a in costs and b in costs and (average or not only) and costs[a] > slack * costs[b]:
            out.append(f"{a} > {b}")
    return out
