"""The methods: two baselines and their variants, eight hybrids, and a dispatcher."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linrec.plans.finish import _answers_at, descend, exit_seed, finish_independent, finish_integrated, pair_fixpoint
from linrec.plans.frontier import level_set, prepare_from_source, reach_set
from linrec.plans.iterate import Engine
from linrec.plans.prepare import activate, prepare
from linrec.plans.query import LinearQuery, Result, Split
from linrec.plans.split import STRATEGIES, complete_for_integrated, split_recurring


def _engine(q: LinearQuery, measure: bool, engine: Engine | None, from_source: bool = True) -> tuple[Engine, LinearQuery]:
    if engine is not None:
        return engine, q
    engine = Engine(q.left.sparkSession, measure)
    return engine, prepare_from_source(engine, q) if from_source else prepare(q, engine)


def solve_unbound(q: LinearQuery, seminaive: bool = True, engine: Engine | None = None) -> Result:
    """Evaluates the recursion for all first arguments and selects the source last: what every other method must equal."""
    engine, q = _engine(q, False, engine, from_source=False)
    ends = q.left.select(F.col("x").alias("node")).union(q.left.select("x1")).union(q.source_row())
    nodes = ends.distinct() if q.exit is None else q.exit.select(F.col("x").alias("node")).distinct()
    everything = ends if q.exit is None else ends.union(q.exit.select("x"))
    pairs, _ = pair_fixpoint(engine, q, nodes, everything.distinct(), seminaive=seminaive)
    answer, _ = engine.cut(_answers_at(q, pairs).distinct())
    return Result(answer, None, engine.cost, engine.rounds, "unbound")


def solve_counting(q: LinearQuery, on_cycle: str = "error", measure: bool = False, engine: Engine | None = None) -> Result:
    """All distances up, as many right steps down.

    A cycle among left arcs raises ``UnsafeRecursion``; with ``on_cycle="bounded"``
    distances end where they can add nothing: a shortest witness of an answer
    never repeats a pair of a left and a right node.
    """
    engine, q = _engine(q, measure, engine)
    bound = None
    if on_cycle == "bounded":
        n_left = reach_set(engine, q).count()
        n_right = q.right.select("y").union(q.right.select("y1")).distinct().count() + 1
        bound = max(0, n_left * n_right - 1)
    elif on_cycle != "error":
        raise ValueError("on_cycle is error or bounded")
    levels = level_set(engine, q, max_level=bound)
    part = Split(levels.rows, levels.rows.select("node").limit(0), levels.rows, "counting", level_rows=levels.n, max_level=levels.last)
    answer = descend(engine, q, exit_seed(engine, q, levels.rows, ["level"], "down"), levels.last, written=q.exit is None)
    return Result(answer, part, engine.cost, engine.rounds, "counting")


def solve_magic(q: LinearQuery, measure: bool = False, factor: bool = True, engine: Engine | None = None) -> Result:
    """The reachable nodes as a filter of the pair fixpoint; stops on all data."""
    engine, q = _engine(q, measure, engine)
    reach = reach_set(engine, q)
    part = Split(reach.limit(0).select(F.col("first_level").alias("level"), "node"), reach.select("node"), reach, "magic")
    pairs, part.pair_rows = pair_fixpoint(engine, q, reach, reach, factor=factor, wanted=q.source_row().select(F.col("node").alias("x")))
    answer, _ = engine.cut(_answers_at(q, pairs).distinct())
    return Result(answer, part, engine.cost, engine.rounds, "magic")


def solve_split(q: LinearQuery, split: Split, coupling: str, factor: bool = True, engine: Engine | None = None) -> Result:
    """Step 2 alone on a caller's split; ``check_split`` tells whether that is correct."""
    engine, q = _engine(q, False, engine)
    if coupling not in ("independent", "integrated"):
        raise ValueError("coupling is independent or integrated")
    finish = finish_integrated if coupling == "integrated" else finish_independent
    return Result(finish(engine, q, split, factor), split, engine.cost, engine.rounds, f"{split.strategy}_{coupling}")


def solve_hybrid(q: LinearQuery, strategy: str, coupling: str = "integrated", recurring_impl: str = "peel", measure: bool = False, factor: bool = True, engine: Engine | None = None) -> Result:
    """One of the eight hybrids: how step 1 splits, and how step 2 couples the parts."""
    engine, q = _engine(q, measure, engine)
    split = split_recurring(engine, q, recurring_impl) if strategy == "recurring" else STRATEGIES[strategy](engine, q)
    if coupling == "integrated":
        split = complete_for_integrated(engine, q, split)
    return solve_split(q, split, coupling, factor, engine)


def solve_basic_independent(q: LinearQuery, **options) -> Result:
    return solve_hybrid(q, "basic", "independent", **options)


def solve_basic_integrated(q: LinearQuery, **options) -> Result:
    return solve_hybrid(q, "basic", "integrated", **options)


def solve_single_independent(q: LinearQuery, **options) -> Result:
    return solve_hybrid(q, "single", "independent", **options)


def solve_single_integrated(q: LinearQuery, **options) -> Result:
    return solve_hybrid(q, "single", "integrated", **options)


def solve_multiple_independent(q: LinearQuery, **options) -> Result:
    return solve_hybrid(q, "multiple", "independent", **options)


def solve_multiple_integrated(q: LinearQuery, **options) -> Result:
    return solve_hybrid(q, "multiple", "integrated", **options)


def solve_recurring_independent(q: LinearQuery, **options) -> Result:
    return solve_hybrid(q, "recurring", "independent", **options)


def solve_recurring_integrated(q: LinearQuery, **options) -> Result:
    return solve_hybrid(q, "recurring", "integrated", **options)


def solve(q: LinearQuery, strategy: str = "auto", coupling: str = "integrated", **options) -> Result:
    """Any method by name: ``auto``, ``unbound``, ``counting``, ``magic`` or a hybrid's strategy."""
    if strategy == "auto":
        from linrec.plans.planner import solve_auto

        return solve_auto(q, **options)
    if strategy == "unbound":
        return solve_unbound(q, **options)
    if strategy == "counting":
        return solve_counting(q, **options)
    if strategy == "magic":
        return solve_magic(q, **options)
    return solve_hybrid(q, strategy, coupling, **options)


def solve_many(q: LinearQuery, sources: DataFrame) -> DataFrame:
    """``src, y`` for every distinct source (column ``src``): the reach-filtered method with the source carried along.

    A source's pairs start at it, so one fixpoint over everything that any source
    reaches serves all of them.
    """
    from linrec.plans.frontier import reach_from

    engine, q = _engine(q, False, None, from_source=False)
    starts = sources.select(F.col("src").alias("node")).dropna().distinct()
    reach = reach_from(engine, q.left, starts)
    pairs, _ = pair_fixpoint(engine, q, reach, reach)
    answer, _ = engine.cut(pairs.join(starts.select(F.col("node").alias("x")), "x", "left_semi").select(F.col("x").alias("src"), "y").distinct())
    return answer


def _twins(arcs: DataFrame, node: str, at: str) -> DataFrame:
    """``node, twin``: the tails of arcs with the least of all that have the same heads."""
    heads = arcs.groupBy(F.col(node).alias("node")).agg(F.array_sort(F.collect_set(at)).alias("heads"))
    return heads.join(heads.groupBy("heads").agg(F.min("node").alias("twin")), "heads").select("node", "twin")


def count_many(q: LinearQuery, sources: DataFrame) -> DataFrame:
    """``src, n``: the number of rows that ``solve_many`` has for every source with any, without making them.

    What steps derive for a left value depends on its left arcs alone, and right values
    that come from the same values are derived together.  So one value stands for all
    such twins in the fixpoint, and the derived pairs are counted by how many they stand for.
    """
    from linrec.plans.frontier import reach_from

    engine, q = _engine(q, False, None, from_source=False)
    starts, _ = engine.cut(sources.select(F.col("src").alias("node")).dropna().distinct())
    reach = reach_from(engine, q.left, starts)
    active = activate(q.left, reach)
    lefts, _ = engine.cut(_twins(active, "x", "x1"))
    rights, _ = engine.cut(_twins(q.right, "y", "y1"))
    left, _ = engine.cut(active.join(lefts.withColumnRenamed("node", "x"), "x").select(F.col("twin").alias("x"), "x1").distinct())
    right, _ = engine.cut(q.right.join(rights.withColumnRenamed("node", "y"), "y").select(F.col("twin").alias("y"), "y1").distinct())
    seeds = exit_seed(engine, q, reach.select("node"), ["node"], "pairs").select(F.col("node").alias("x1"), F.col("y").alias("y1"))
    small = {"exit": seeds.join(left, "x1").join(right, "y1").select("x", "y").distinct()}
    small["left"] = left.join(lefts.withColumnRenamed("node", "x1"), "x1").select("x", F.col("twin").alias("x1")).distinct()
    small["right"] = right.join(rights.withColumnRenamed("node", "y1"), "y1").select("y", F.col("twin").alias("y1")).distinct()
    for name, df in small.items():
        small[name], engine.arcs[name] = engine.cut(df)
    nodes = small["exit"].select(F.col("x").alias("node")).union(small["left"].select("x")).distinct()
    pairs, _ = pair_fixpoint(engine, q.with_(**small), nodes, nodes)
    weight = rights.groupBy(F.col("twin").alias("y")).agg(F.count("*").alias("size"))
    derived = pairs.join(weight, "y").groupBy(F.col("x").alias("twin")).agg(F.sum("size").alias("derived"))
    crossed = exit_seed(engine, q, starts, ["node"], "pairs").join(lefts.withColumnRenamed("twin", "x"), "node", "left").join(rights.select(F.col("node").alias("y"), F.col("twin").alias("__y")), "y", "left")
    known = pairs.select("x", F.col("y").alias("__y"), F.lit(True).alias("known"))
    alone = crossed.join(known, ["x", "__y"], "left").groupBy("node").agg(F.count_if(F.col("known").isNull()).alias("alone"))
    n = F.coalesce("derived", F.lit(0)) + F.coalesce("alone", F.lit(0))
    return starts.join(lefts, "node", "left").join(derived, "twin", "left").join(alone, "node", "left").select(F.col("node").alias("src"), n.alias("n")).where("n > 0")
