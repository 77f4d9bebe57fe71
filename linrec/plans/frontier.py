"""Forward loops over left arcs: all levels, first levels, marked occurrences, peeling."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linrec.plans import compact, local
from linrec.plans.iterate import Engine, Grown
from linrec.plans.prepare import activate, prepare
from linrec.plans.query import LinearQuery, UnsafeRecursion


#: Levels that one job counts from a frontier of few rows.
UNROLL = 4
#: Hops of one job, and the most rows they start from, while what is reachable is looked for among many arcs; and the most nodes that are.
HOPS, FEW, FOCUS = 3, 1000, 100_000
#: Most arcs that one task holds as hashes for that.
HASHED = 16_000_000


def _hop(engine: Engine, frontier: DataFrame, n: int, left: DataFrame, phase: str, whole: DataFrame | None = None) -> DataFrame:
    """Heads of the arcs that leave the frontier, not yet deduplicated.

    Where ``left`` is a part of ``whole`` without the arcs that lead out of a set of
    nodes, the cost model still has all that leave the frontier retrieved.
    """
    small = engine.small(frontier.select(F.col("node").alias("x")), n)
    step = left.join(small, "x").select(F.col("x1").alias("node"))
    if whole is not None and engine.measure:
        engine.retrieved(whole.join(small, "x"), phase, "left")
        return step
    return engine.retrieved(step, phase, "left")


def _level(df: DataFrame, level: int, name: str = "level") -> DataFrame:
    return df.withColumn(name, F.lit(level).cast("long"))


@dataclass
class Levels:
    rows: DataFrame  # level, node
    n: int
    last: int  # the highest level that has a row


def level_set(engine: Engine, q: LinearQuery, left: DataFrame | None = None, max_level: int | None = None, on_cycle: str = "error", start: DataFrame | None = None, whole: DataFrame | None = None) -> Levels:
    """Every (distance, node) pair from the source; ends with the first empty level or after ``max_level``.

    Without ``max_level`` a level as high as the number of nodes seen proves a
    cycle, which raises ``UnsafeRecursion``; with ``on_cycle="double"`` the loop goes on
    to twice that number.
    """
    left = q.left if left is None else left
    first, n = engine.cut(_level(q.source_row() if start is None else start, 0).select("level", "node"))
    total = Grown(engine, first, n)
    nodes, known = (Grown(engine, first.select("node"), n), n) if max_level is None else (None, 0)
    frontier, level = first, 0
    arcs = left.select("x", "x1", F.lit(True).alias("live"))
    if whole is not None and engine.measure:
        arcs, _ = engine.cut(whole.join(arcs, ["x", "x1"], "left").select("x", "x1", F.coalesce("live", F.lit(False)).alias("live")))
        engine.rounds -= 1
    if n and local.fits(engine, left.select("x", "x1"), engine.arcs.get("left")):
        rows, counts = local.levels(engine, first, arcs, max_level, on_cycle)
        if counts["cycle"]:
            raise UnsafeRecursion(f"level {counts['cycle']} with {counts['known']} nodes seen: the left graph has a cycle")
        if engine.measure:
            engine.cost.add("up", "left", counts["got"])
        return Levels(rows, counts["n"], counts["last"])
    while n:
        limit = max_level if max_level is not None else 2 * known - 1 if on_cycle == "double" else None
        if limit is not None and level >= limit:
            break
        few = compact.fits(engine, n, "left")
        many = compact.ROUNDS if few else UNROLL if n <= engine.broadcast_rows // UNROLL else 1
        many = many if limit is None else min(many, limit - level)
        if few:
            run = compact.level_rounds(frontier.withColumns({"got": compact.zero(), "now": F.col("level")}), arcs, many)
            of = [F.col("level") == F.col("now") - (many - k) for k in range(1, many + 1)]
        else:
            steps = [frontier]
            for k in range(1, many + 1):
                steps.append(_level(_hop(engine, steps[-1], n, left, "up", whole).distinct(), level + k).select("level", "node"))
            run = reduce(DataFrame.union, steps[1:]).withColumns({"got": compact.zero(), "now": F.lit(level + many).cast("long")})
            of = [F.col("level") == level + k for k in range(1, many + 1)]
        if nodes is not None:
            seen = nodes.all().select("node", F.lit(False).alias("fresh"))
            run = run.join(seen, "node", "left").select("level", "node", F.coalesce("fresh", F.lit(True)).alias("fresh"), "got", "now")
        run, counts = engine.cut_observing(run, {f"n{k}": F.count_if(c) for k, c in enumerate(of, 1)} | {"got": F.sum("got")})
        engine.rounds += many - 1
        got = counts.pop("got")
        if few and engine.measure:
            engine.cost.add("up", "left", got)
        run = run.where(F.col("level") > F.col("now") - many)
        done = next((k - 1 for k in range(1, many + 1) if not counts[f"n{k}"]), many)
        if done:
            total.add(run.select("level", "node"), sum(counts.values()))
        if nodes is not None and done:
            fresh, k = engine.cut(run.where("fresh").select("node").distinct())
            engine.rounds -= 1
            if k:
                nodes.add(fresh, k)
                known += k
        level += done
        if done < many:
            break
        frontier, n = run.where(F.col("level") == F.col("now")).select("level", "node"), counts[f"n{many}"]
        if nodes is not None and level >= known and on_cycle == "error":
            raise UnsafeRecursion(f"level {level} with {known} nodes seen: the left graph has a cycle")
    return Levels(total.all(), total.rows, level if total.rows else -1)


@dataclass
class Marks:
    """Reachable nodes with their first level, and those found again at a later level."""

    reach: DataFrame  # node, first_level
    n: int
    again: DataFrame  # node
    n_again: int
    last: int


def marked_reach(engine: Engine, q: LinearQuery, expand_second: bool = False, left: DataFrame | None = None, mark: bool = True, phase: str = "reach") -> Marks:
    """The semi-naive reach loop; with ``mark`` it records nodes that a later level reaches again.

    First occurrences are expanded, with ``expand_second`` second ones too; a node
    marked as seen again is not looked at any more then.  Two arcs that reach a node in
    one round are one occurrence.
    """
    left = q.left if left is None else left
    first, n = engine.cut(_level(q.source_row(), 0, "first_level"))
    if local.fits(engine, left.select("x", "x1"), engine.arcs.get("left")):
        rows, counts = local.mark(engine, first, left, expand_second)
        if engine.measure:
            engine.cost.add(phase, "left", counts["got"])
        n_again = counts["again"] if mark else 0
        return Marks(rows.select("node", F.col("first").alias("first_level")), counts["n"], rows.where("second is not null" if n_again else "false").select("node"), n_again, counts["last"])
    seen = Grown(engine, first, n)
    again: Grown | None = None
    frontier, level, last = first, 0, 0
    state, state_rows = first.select("node", F.col("first_level").alias("first"), compact.none().alias("second"), compact.zero().alias("now")), n
    while n and compact.fits(engine, state_rows, "left"):
        at_top = F.col("first") == F.col("now")
        if expand_second:
            at_top = at_top | (F.col("second") == F.col("now"))
        measures = {"n": F.count(F.lit(1)), "again": F.count("second"), "last": F.max("first"), "deep": F.max(F.greatest("first", "second")), "open": F.count_if(at_top), "got": F.sum("got")}
        state, counts = engine.cut_observing(compact.mark_rounds(state.withColumn("got", compact.zero()), left, compact.ROUNDS, expand_second), measures)
        engine.rounds += min(compact.ROUNDS, counts["deep"] + 1 - level) - 1
        if engine.measure:
            engine.cost.add(phase, "left", counts["got"])
        level, last, n, state_rows = level + compact.ROUNDS, counts["last"], counts["open"], counts["n"]
        seen = Grown(engine, state.select("node", F.col("first").alias("first_level")), state_rows)
        again = Grown(engine, state.where("second is not null").select("node"), counts["again"]) if mark and counts["again"] else None
        frontier = state.where(at_top).select("node")
    while n:
        level += 1
        step = _hop(engine, frontier, n, left, phase).distinct()
        if not mark:
            frontier, n = engine.cut(_level(step.join(seen.all().select("node"), "node", "left_anti"), level, "first_level"))
            if n:
                seen.add(frontier, n)
                last = level
            continue
        if expand_second and again is not None:
            step = step.join(again.all(), "node", "left_anti")
        earlier = seen.all().select("node", F.lit(2).alias("occ"))
        step = step.join(earlier, "node", "left").select("node", F.coalesce("occ", F.lit(1)).alias("occ"))
        if not expand_second and again is not None:  # marked already: 3
            marked_before = again.all().select("node", F.lit(3).alias("more"))
            step = step.join(marked_before, "node", "left").select("node", F.coalesce("more", "occ").alias("occ"))
        marked, counts = engine.cut_counting(step, {"new": F.col("occ") == 1, "old": F.col("occ") == 2})
        n_new, n_old = counts["new"], counts["old"]
        if not n_new and not n_old:
            break
        new = _level(marked.where("occ = 1").select("node"), level, "first_level")
        old = marked.where("occ = 2").select("node")
        if n_old:
            if again is None:
                again = Grown(engine, old, n_old)
            else:
                again.add(old, n_old)
        if n_new:
            seen.add(new, n_new)
            last = level
        frontier, n = (marked, n_new + n_old) if expand_second else (new, n_new)
    none = first.select("node").limit(0)
    return Marks(seen.all(), seen.rows, none if again is None else again.all(), 0 if again is None else again.rows, last)


def focus(engine: Engine, q: LinearQuery) -> LinearQuery:
    """``q`` with the left arcs that leave reachable nodes alone, where all of them are too many for one task and these are not.

    No method from the source ever follows another arc.  ``q`` comes back as it is
    where too many nodes are reachable or costs are measured.  Up to ``HASHED`` arcs go to
    one task as hashes, more are walked by rounds.
    """
    if engine.measure or local.fits(engine, q.left, engine.arcs["left"]) or not local.fits(engine, q.left, 0):
        return q
    if engine.arcs["left"] <= HASHED:
        found, n = local.reached(engine, q.source_row(), q.left)
        engine.rounds = 0
        if n > engine.broadcast_rows:
            return q
        return _focused(engine, q, _leaving(q.left, found))
    frontier, n = engine.cut(q.source_row())
    seen = Grown(engine, frontier, n)
    while n and seen.rows <= FOCUS:
        many = HOPS if n <= FEW else 1
        steps = [frontier]
        for _ in range(many):
            steps.append(_hop(engine, steps[-1], n, q.left, "reach").distinct())
        run = reduce(DataFrame.union, (_level(s, k) for k, s in enumerate(steps[1:], 1))).groupBy("node").agg(F.min("level").alias("level"))
        run, counts = engine.cut_counting(run.join(seen.all(), "node", "left_anti").select("node", "level"), {"new": F.lit(True), "open": F.col("level") == many})
        if counts["new"]:
            seen.add(run.select("node"), counts["new"])
        frontier, n = run.where(F.col("level") == many).select("node"), counts["open"]
    return q if n else _focused(engine, q, activate(q.left, seen.all()))


def prepare_from_source(engine: Engine, q: LinearQuery) -> LinearQuery:
    """``prepare`` and ``focus`` in one: left arcs too many for one task are cut before they are deduplicated, where they go to one as hashes."""

    def cut_left(left: DataFrame, n: int) -> DataFrame | None:
        if engine.measure or n > HASHED or local.fits(engine, left, n) or not local.fits(engine, left, 0):
            return None
        found, k = local.reached(engine, q.source_row(), left)
        return None if k > engine.broadcast_rows else _leaving(left, found)

    return focus(engine, prepare(q, engine, cut_left))


def _leaving(left: DataFrame, found: DataFrame) -> DataFrame:
    return left.join(F.broadcast(found), F.xxhash64("x") == F.col("h"), "left_semi")


def _focused(engine: Engine, q: LinearQuery, active: DataFrame) -> LinearQuery:
    active, k = engine.cut(active)
    engine.rounds = 0
    if k > engine.task_arcs:
        return q
    engine.arcs["left"] = k
    return q.with_(left=active)


def reach_set(engine: Engine, q: LinearQuery, left: DataFrame | None = None) -> DataFrame:
    """``node, first_level`` of every node that left arcs reach from the source."""
    return marked_reach(engine, q, left=left, mark=False).reach


def reach_from(engine: Engine, arcs: DataFrame, starts: DataFrame, avoid: DataFrame | None = None) -> DataFrame:
    """``node``: what the arcs ``x, x1`` reach from a set of nodes, these included, without passing through the nodes ``avoid``."""
    first, n = engine.cut(starts.select("node").distinct())
    seen, frontier = Grown(engine, first, n), first
    while n:
        step = arcs.join(engine.small(frontier.select(F.col("node").alias("x")), n), "x").select(F.col("x1").alias("node")).distinct()
        if avoid is not None:
            step = step.join(avoid.select("node"), "node", "left_anti")
        frontier, n = engine.cut(step.join(seen.all(), "node", "left_anti"))
        if n:
            seen.add(frontier, n)
    return seen.all()


def peel(engine: Engine, active: DataFrame, reach: DataFrame, reach_rows: int) -> tuple[DataFrame, int]:
    """Reachable nodes with no cycle upstream, and their number.

    Nodes without in-arcs are taken away round by round with their arcs; what no
    round takes lies on a cycle or behind one.
    """
    if local.fits(engine, active, engine.arcs.get("left")):
        free, counts = local.peel(engine, active, reach)
        if engine.measure:
            engine.cost.add("peel", "left", counts["got"])
        return free, counts["n"]
    entering = active.groupBy(F.col("x1").alias("node")).agg(F.count("*").alias("due"))
    state, _ = engine.cut(reach.select("node").join(entering, "node", "left").select("node", F.coalesce("due", F.lit(0)).alias("due")))
    if compact.fits(engine, reach_rows, "left"):
        return _peel_compact(engine, active, state)
    free, n = engine.cut(state.where("due = 0").select("node"))
    engine.rounds -= 1
    state = state.where("due > 0")
    peeled: Grown | None = None
    while n:
        if peeled is None:
            peeled = Grown(engine, free, n)
        else:
            peeled.add(free, n)
        leaving = engine.retrieved(active.join(engine.small(free.select(F.col("node").alias("x")), n), "x"), "peel", "left")
        freed = leaving.groupBy(F.col("x1").alias("node")).agg(F.count("*").alias("gone"))
        state, counts = engine.cut_counting(state.join(freed, "node", "left").select("node", (F.col("due") - F.coalesce("gone", F.lit(0))).alias("due")), {"free": F.col("due") == 0})
        free, n = state.where("due = 0").select("node"), counts["free"]
        state = state.where("due > 0")
    if peeled is None:
        return reach.select("node").limit(0), 0
    return peeled.all(), peeled.rows


def _peel_compact(engine: Engine, active: DataFrame, state: DataFrame) -> tuple[DataFrame, int]:
    state = state.select("node", "due", F.when(F.col("due") == 0, compact.zero()).alias("freed"), compact.zero().alias("now"))
    done, n = 0, 1
    while n:
        measures = {"n": F.count("freed"), "open": F.count_if(F.col("freed") == F.col("now")), "last": F.max("freed"), "got": F.sum("got")}
        state, counts = engine.cut_observing(compact.peel_rounds(state.withColumn("got", compact.zero()), active, compact.ROUNDS), measures)
        engine.rounds += min(compact.ROUNDS, counts["last"] + 1 - done) - 1
        if engine.measure:
            engine.cost.add("peel", "left", counts["got"])
        done, n = done + compact.ROUNDS, counts["open"]
    return state.where("freed is not null").select("node"), counts["n"]
