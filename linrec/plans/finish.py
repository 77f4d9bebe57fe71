"""Step 2: descent along right arcs, the pair fixpoint, and how the two are coupled."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linrec.plans import compact, local
from linrec.plans.iterate import Engine, Grown, new_path
from linrec.plans.query import LinearQuery, Split

#: Levels of the descent that one job does.
UNROLL = 8
#: Rows of a level's seeds that one task writes.
LEVEL_ROWS = 1_000_000


def exit_seed(engine: Engine, q: LinearQuery, nodes: DataFrame, keep: list[str], phase: str) -> DataFrame:
    """The columns ``keep`` and ``y`` of the exits of ``nodes`` (which has ``node``)."""
    if q.exit is None:
        return engine.retrieved(nodes.select(*keep, F.col("node").alias("y")), phase, "exit")
    crossed = nodes.join(q.exit.withColumnRenamed("x", "node"), "node")
    return engine.retrieved(crossed.select(*keep, "y"), phase, "exit")


def descend(engine: Engine, q: LinearQuery, seeds: DataFrame, max_level: int, written: bool = False) -> DataFrame:
    """``y`` at level 0: from the highest level on, one right step lowers a value's level by one.

    Seeds (``level, y``) of several levels are written partitioned by level, so each
    level reads its own; ``UNROLL`` levels are one job, and the steps stop at 0
    whatever cycles right arcs have.  ``written`` says that the seeds are columns of a
    written result, which is read again and not computed.
    """
    if max_level < 0:
        return q.right.select("y").limit(0)
    if max_level and local.fits(engine, q.right, engine.arcs.get("right"), seeds.select("y")):
        if not written:
            seeds, _ = engine.cut(seeds)
            engine.rounds -= 1
        low, counts = local.descend(engine, seeds, q.right)
        engine.rounds += max_level - 1
        if not counts["over"]:
            if engine.measure:
                engine.cost.add("down", "right", counts["got"])
            out, _ = engine.cut(low.union(seeds.where("level = 0").select("y")).distinct())
            return out
    if max_level and engine.arcs.get("right", engine.broadcast_rows + 1) <= engine.broadcast_rows:
        seeds, n = engine.cut(seeds.distinct())
        engine.rounds -= 1
        low = _descend_compact(engine, q, seeds, max_level, n)
        if low is not None:
            return low
    if max_level >= 4:
        path = new_path(engine.spark, "seeds")
        seeds, n = engine.cut(seeds.distinct())
        engine.rounds -= 1
        spread = F.pmod(F.xxhash64("y"), F.lit(1 + n // LEVEL_ROWS))  # a level is as many tasks and files as its rows ask for
        seeds.repartition("level", spread).write.partitionBy("level").parquet(path)
        stored = engine.spark.read.schema(seeds.select("y", "level").schema).parquet(path)
    else:
        stored, _ = engine.cut(seeds.distinct())
        engine.rounds -= 1
    right = q.right.withColumnRenamed("y1", "__at")

    def at(level: int) -> DataFrame:
        return stored.where(F.col("level") == level).select("y")

    now = at(max_level)
    for level in range(max_level, 0, -1):
        stepped = engine.retrieved(right.join(now.select(F.col("y").alias("__at")), "__at").select("y"), "down", "right")
        now = stepped.union(at(level - 1)).distinct()
        if (level - 1) % UNROLL == 0 and level > 1:
            now, _ = engine.cut(now)
    out, _ = engine.cut(now.distinct())
    return out


def _descend_compact(engine: Engine, q: LinearQuery, seeds: DataFrame, level: int, n: int) -> DataFrame | None:
    """The descent over a small state; None, with nothing counted, where the state outgrows that."""
    state, got = seeds.withColumn("now", F.lit(level).cast("long")), 0
    while level and compact.fits(engine, n, "right"):
        many = min(compact.ROUNDS, level)
        level -= many
        below = F.col("level") <= F.col("now")
        measures = {"n": F.count_if(below), "got": F.sum("got")}
        state, counts = engine.cut_observing(compact.descend_rounds(state.withColumn("got", compact.zero()), q.right, many), measures)
        state, n, got = state.where(below), counts["n"], got + counts["got"]
    if level:
        return None
    if engine.measure:
        engine.cost.add("down", "right", got)
    return state.select("y")


def pair_fixpoint(engine: Engine, q: LinearQuery, seed_nodes: DataFrame, guard: DataFrame, left: DataFrame | None = None, factor: bool = True, seminaive: bool = True, wanted: DataFrame | None = None) -> tuple[DataFrame, int]:
    """``x, y`` for every walk of equally many left and right steps around one exit that starts and stays in ``guard``.

    Seeds are the exits of ``seed_nodes``.  With ``factor`` the value pairs that a
    right step makes are deduplicated before the left step, which avoids the product
    of in-arcs and right arcs; without it, each combination is made and counted.
    ``seminaive=False`` joins the whole set in every round.  A caller that looks at the
    pairs of some left values alone names them as ``wanted`` (``x``): all pairs are
    found and counted, but those of other left values need not be written.
    """
    left = q.left if left is None else left
    into = left.join(guard.select(F.col("node").alias("x")), "x", "left_semi").select("x", F.col("x1").alias("__x1"))
    into, n_into = engine.cut(into)
    right = q.right.select(F.col("y").alias("__y"), F.col("y1").alias("y"))
    engine.rounds -= 1
    seed = exit_seed(engine, q, seed_nodes.select("node").distinct(), ["node"], "pairs").select(F.col("node").alias("x"), "y")
    first, n = engine.cut(seed.distinct())
    total, delta = Grown(engine, first, n), first
    one_task = local.fits(engine, into, n_into, first.select("x")) and local.fits(engine, q.right, engine.arcs.get("right"), first.select("y"))
    if n and n <= local.SEEDS and seminaive and one_task:
        if wanted is not None:
            wanted, _ = engine.cut(wanted.distinct())
            engine.rounds -= 1
        pairs, counts = local.pairs(engine, first, into, right, factor, wanted)
        if not counts["over"]:
            if engine.measure:
                if factor:
                    engine.cost.add("pairs", "right", counts["got_right"])
                engine.cost.add("pairs", "left" if factor else "left,right", counts["got"])
            return pairs, counts["rows"]
    state, done, rows = first.select("x", "y", compact.zero().alias("found"), compact.zero().alias("now")), 0, n
    while n and seminaive and compact.fits_pairs(engine, rows):
        measures = {"rows": F.count(F.lit(1)), "open": F.count_if(F.col("found") == F.col("now")), "last": F.max("found"), "got_right": F.sum("got_right"), "got": F.sum("got")}
        state = state.withColumn("got_right", compact.zero()).withColumn("got", compact.zero())
        state, counts = engine.cut_observing(compact.pair_rounds(state, into, right, compact.ROUNDS, factor), measures)
        engine.rounds += min(compact.ROUNDS, counts["last"] + 1 - done) - 1
        if engine.measure:
            if factor:
                engine.cost.add("pairs", "right", counts["got_right"])
            engine.cost.add("pairs", "left" if factor else "left,right", counts["got"])
        done, n, rows = done + compact.ROUNDS, counts["open"], counts["rows"]
        delta = state.where(F.col("found") == F.col("now")).select("x", "y")
        total = Grown(engine, state.select("x", "y"), rows)
    while n:
        source = delta if seminaive else total.all()
        back = source.select(F.col("x").alias("__x1"), "y").join(right, "y").select("__x1", F.col("__y").alias("y"))
        if factor:
            back = engine.retrieved(back, "pairs", "right").distinct()
        step = engine.retrieved(back.join(into, "__x1").select("x", "y"), "pairs", "left" if factor else "left,right")
        delta, n = _unseen(engine, step.distinct(), total)
        if n:
            total.add(delta, n)
    return total.all(), total.rows


def _unseen(engine: Engine, step: DataFrame, total: Grown) -> tuple[DataFrame, int]:
    """The rows of ``step`` that are not in ``total``, written, and their number.

    Once ``total`` is large, a small step is written first and broadcast to find which of
    its rows are known, so that what was found so far is read but never shuffled.
    """
    if total.rows <= engine.broadcast_rows:
        return engine.cut(step.join(total.all(), ["x", "y"], "left_anti"))
    step, n = engine.cut(step)
    engine.rounds -= 1
    if n <= engine.broadcast_rows:
        known = total.all().join(F.broadcast(step), ["x", "y"], "left_semi").distinct()
        return engine.cut(step.join(F.broadcast(known), ["x", "y"], "left_anti"))
    return engine.cut(step.join(total.all(), ["x", "y"], "left_anti"))


def transfer(engine: Engine, q: LinearQuery, level_part: DataFrame, pairs: DataFrame, left: DataFrame | None = None) -> DataFrame:
    """``level, y``: a left arc from a node of the level part to the start of a pair, then a right step from its end."""
    left = q.left if left is None else left
    arc = level_part.join(left.select(F.col("x").alias("node"), F.col("x1").alias("x")), "node").select("level", "x")
    met = arc.join(pairs, "x").select("level", F.col("y").alias("y1"))
    return engine.retrieved(met.join(q.right, "y1").select("level", "y"), "transfer", "left,right").distinct()


def _answers_at(q: LinearQuery, pairs: DataFrame) -> DataFrame:
    return pairs.join(F.broadcast(q.source_row().select(F.col("node").alias("x"))), "x", "left_semi").select("y")


def finish_independent(engine: Engine, q: LinearQuery, split: Split, factor: bool = True) -> DataFrame:
    """Counting on the level part and pairs seeded by the pair part but guarded by all that is reachable; answers of both."""
    down = q.right.select("y").limit(0)
    if split.level_rows:
        down = descend(engine, q, exit_seed(engine, q, split.level_part, ["level"], "down"), split.max_level, written=q.exit is None)
    if not split.pair_rows:
        return down
    pairs, _ = pair_fixpoint(engine, q, split.pair_part, split.reach, factor=factor, wanted=q.source_row().select(F.col("node").alias("x")))
    return down.union(_answers_at(q, pairs)).distinct()


def finish_integrated(engine: Engine, q: LinearQuery, split: Split, factor: bool = True) -> DataFrame:
    """Pairs within the pair part, handed over to the level part by one left and one right step, then counting alone."""
    seeds, written = exit_seed(engine, q, split.level_part, ["level"], "down"), q.exit is None
    if split.pair_rows:
        heads = split.level_part.join(q.left.select(F.col("x").alias("node"), "x1"), "node").select(F.col("x1").alias("x"))
        pairs, n = pair_fixpoint(engine, q, split.pair_part, split.pair_part, factor=factor, wanted=heads)
        if n:
            seeds, written = seeds.union(transfer(engine, q, split.level_part, pairs)), False
    return descend(engine, q, seeds, split.max_level, written)
