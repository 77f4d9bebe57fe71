"""Step 1 of the hybrids: four ways to part reachable nodes between counting and pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linrec.plans.frontier import Levels, Marks, level_set, marked_reach, peel
from linrec.plans.iterate import Engine
from linrec.plans.prepare import activate
from linrec.plans.query import LinearQuery, Split


def _leveled(reach: DataFrame) -> DataFrame:
    return reach.select(F.col("first_level").alias("level"), "node")


def _pieces(engine: Engine, level_part: DataFrame, pair_part: DataFrame, counted: Levels | None = None, **more) -> Split:
    """The split of two parts, written; ``counted`` is a level part that is written already."""
    pair_part, m = engine.cut(pair_part)
    engine.rounds -= 1
    if counted is not None:
        return Split(counted.rows, pair_part, rounds=engine.rounds, level_rows=counted.n, pair_rows=m, max_level=counted.last, **more)
    level_part, n = engine.cut(level_part)
    engine.rounds -= 1
    top = level_part.agg(F.max("level")).first()[0]
    return Split(level_part, pair_part, rounds=engine.rounds, level_rows=n, pair_rows=m, max_level=-1 if top is None else top, **more)


def split_basic(engine: Engine, q: LinearQuery) -> Split:
    """Everything to counting if every node has one distance, else everything to pairs."""
    m = marked_reach(engine, q)
    regular = m.n_again == 0
    levels, nodes = _leveled(m.reach), m.reach.select("node")
    return _pieces(engine, levels if regular else levels.limit(0), nodes.limit(0) if regular else nodes, reach=m.reach, strategy="basic", regular=regular)


def cut_level_of(m: Marks) -> int | None:
    """The least first level of a node that is reached again, below which every node is single; None if there is none."""
    if not m.n_again:
        return None
    return m.reach.join(m.again, "node", "left_semi").agg(F.min("first_level")).first()[0]


def split_single(engine: Engine, q: LinearQuery) -> Split:
    """Counting below the first level with a node of several distances, pairs from there on."""
    m = marked_reach(engine, q)
    cut = cut_level_of(m)
    levels = _leveled(m.reach)
    if cut is None:
        return _pieces(engine, levels, m.reach.select("node").limit(0), reach=m.reach, strategy="single", regular=True)
    return _pieces(engine, levels.where(F.col("level") < cut), levels.where(F.col("level") >= cut).select("node"), reach=m.reach, strategy="single", cut_level=cut, regular=False)


def split_multiple(engine: Engine, q: LinearQuery) -> Split:
    """Counting for the nodes with one distance, pairs for all others; every arc is used twice at most."""
    m = marked_reach(engine, q, expand_second=True)
    levels = _leveled(m.reach).join(m.again, "node", "left_anti").select("level", "node")
    return _pieces(engine, levels, m.again.distinct(), reach=m.reach, strategy="multiple", regular=m.n_again == 0)


def split_recurring(engine: Engine, q: LinearQuery, impl: str = "peel") -> Split:
    """Counting, with all distances, for nodes without a cycle upstream; pairs for the rest.

    ``levels`` counts on to twice the number of nodes: a node with a distance that
    high recurs.  ``peel`` takes nodes without in-arcs away until only recurring ones
    are left, which needs as many rounds as the longest acyclic path, and counts on
    the others alone.
    """
    if impl == "levels":
        return _recurring_by_levels(engine, q)
    if impl != "peel":
        raise ValueError("impl is peel or levels")
    m = marked_reach(engine, q, mark=False)
    active, _ = engine.cut(activate(q.left, m.reach))
    free, n = peel(engine, active, m.reach, m.n)
    inner = active.join(free.select(F.col("node").alias("x1")), "x1", "left_semi").select("x", "x1")
    start = q.source_row().join(free, "node", "left_semi")
    if n:
        inner, _ = engine.cut(inner)
        counted = level_set(engine, q, left=inner, max_level=n, start=start, whole=active)
    else:
        counted = Levels(_leveled(m.reach).limit(0), 0, -1)
    return _pieces(engine, counted.rows, m.reach.select("node").join(free, "node", "left_anti"), counted=counted if n else None, reach=m.reach, strategy="recurring")


def _recurring_by_levels(engine: Engine, q: LinearQuery) -> Split:
    counted = level_set(engine, q, on_cycle="double")
    reach, k = engine.cut(counted.rows.groupBy("node").agg(F.min("level").alias("first_level")))
    engine.rounds -= 1
    recurring = counted.rows.where(F.col("level") >= k).select("node").distinct()
    levels = counted.rows.join(recurring, "node", "left_anti").select("level", "node")
    return _pieces(engine, levels, recurring, reach=reach, strategy="recurring")


def complete_for_integrated(engine: Engine, q: LinearQuery, split: Split) -> Split:
    """The split with (0, source) in its level part where that part is empty, as integrated coupling needs."""
    if split.level_rows:
        return split
    row, n = engine.cut(q.source_row().select(F.lit(0).cast("long").alias("level"), "node"))
    engine.rounds -= 1
    split.level_part, split.level_rows, split.max_level = row, n, 0
    return split


STRATEGIES = {"basic": split_basic, "single": split_single, "multiple": split_multiple, "recurring": split_recurring}


def check_split(q: LinearQuery, split: Split, truth: DataFrame, coupling: str) -> list[str]:
    """What makes a split incorrect; empty if it is correct for every exit and right relation.

    ``truth`` has ``level, node`` with all distances of the nodes outside the pair
    part.  The two parts must cover what is reachable; a node outside the pair part
    must have all its distances; integrated coupling needs (0, source).
    """
    faults = []
    nodes = split.level_part.select("node").distinct()
    covered = nodes.union(split.pair_part.select("node")).distinct()
    reach = split.reach.select("node")
    if reach.exceptAll(covered).limit(1).count() or covered.exceptAll(reach.distinct()).limit(1).count():
        faults.append("the parts do not cover the reachable nodes")
    alone = nodes.join(split.pair_part, "node", "left_anti")
    needed = truth.join(alone, "node", "left_semi").select("level", "node")
    have = split.level_part.join(alone, "node", "left_semi").select("level", "node")
    if needed.exceptAll(have).limit(1).count():
        faults.append("a node outside the pair part lacks a distance")
    if coupling == "integrated":
        at_source = split.level_part.where("level = 0").join(q.source_row(), "node", "left_semi")
        if not at_source.limit(1).count():
            faults.append("the source at level 0 is not in the level part")
    return faults
