"""Loops over small relations: several rounds are one job.

Where the relations and what was found so far can be broadcast, a round needs neither
a shuffle nor a written table of its own: the state (every key with the round that found
it) lies in one task, meets the arcs that leave the last round's keys and is grouped by
key again, so rounds are links of one chain and the state is written once in ``ROUNDS``
of them.  The state counts the tuples it retrieves, and holds the round as a column ``now``
in place of a literal, so that all chains share their generated code.  Larger relations, and states beyond
``STATE_ROWS``, take the loops of ``frontier`` and ``finish``, with the same results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from linrec.plans.iterate import Engine

#: Rounds that one job does.
ROUNDS = 8
#: Most rows of a state that is grouped anew in every round.
STATE_ROWS = 100_000
#: Most pairs that the relations of a pair fixpoint could make, by the product of their arcs.
PAIR_ROWS = 100_000_000


def none() -> Column:
    return F.lit(None).cast("long")


def zero() -> Column:
    return F.lit(0).cast("long")


def following() -> Column:
    return F.col("now") + 1


def fits(engine: Engine, state_rows: int, *relations: str) -> bool:
    """Whether the prepared relations were counted and can be broadcast, and the state is small."""
    return state_rows <= STATE_ROWS and all(engine.arcs.get(r, engine.broadcast_rows + 1) <= engine.broadcast_rows for r in relations)


def fits_pairs(engine: Engine, state_rows: int) -> bool:
    return fits(engine, state_rows, "left", "right") and engine.arcs["left"] * engine.arcs["right"] <= PAIR_ROWS


def _met(state: DataFrame, arcs: DataFrame, on: Column) -> DataFrame:
    return state.join(F.broadcast(arcs), on, "left")


def _spread(met: DataFrame, kept: list[Column], arrival: list[Column], keys: list[str]) -> DataFrame:
    """A kept row and an arrival for every match; the arrival's keys are null where there was none."""
    rows = met.select(F.explode(F.array(F.struct(*kept), F.struct(*arrival))).alias("r")).select("r.*")
    return rows.where(F.col(keys[0]).isNotNull())


def _named(**columns: Column) -> list[Column]:
    return [c.alias(k) for k, c in columns.items()]


def mark_rounds(state: DataFrame, arcs: DataFrame, rounds: int, twice: bool) -> DataFrame:
    """``node, first, second, got, now`` after further rounds: a node's first level, and the next one at which it was reached.

    Nodes at their first level are expanded, with ``twice`` those at their second as well.
    """
    arcs = arcs.select(F.col("x").alias("__x"), F.col("x1").alias("__x1"))
    state = state.coalesce(1)
    for _ in range(rounds):
        live = F.col("first") == F.col("now")
        if twice:
            live = live | (F.col("second") == F.col("now"))
        met = _met(state, arcs, (F.col("node") == F.col("__x")) & live)
        kept = _named(node=F.col("node"), first=F.col("first"), second=F.col("second"), got=F.col("got"), hit=F.col("__x").isNotNull().cast("long"), come=F.lit(False), now=following())
        arrival = _named(node=F.col("__x1"), first=none(), second=none(), got=zero(), hit=zero(), come=F.lit(True), now=following())
        grouped = _spread(met, kept, arrival, ["node"]).groupBy("node").agg(
            F.min("first").alias("first"), F.min("second").alias("second"), (F.max("got") + F.sum("hit")).alias("got"), F.bool_or("come").alias("come"), F.max("now").alias("now")
        )
        again = F.when(F.col("first").isNotNull() & F.col("come"), F.coalesce("second", "now")).otherwise(F.col("second"))
        state = grouped.select("node", F.coalesce("first", "now").alias("first"), again.alias("second"), "got", "now")
    return state


def level_rounds(state: DataFrame, arcs: DataFrame, rounds: int) -> DataFrame:
    """``level, node, got, now`` with the further levels of a frontier; arcs that are not ``live`` are retrieved and lead nowhere."""
    arcs = arcs.select(F.col("x").alias("__x"), F.col("x1").alias("__x1"), F.col("live").alias("__live"))
    state = state.coalesce(1)
    for _ in range(rounds):
        met = _met(state, arcs, (F.col("node") == F.col("__x")) & (F.col("level") == F.col("now")))
        kept = _named(node=F.col("node"), level=F.col("level"), got=F.col("got"), hit=F.col("__x").isNotNull().cast("long"), now=following())
        arrival = _named(node=F.when(F.col("__live"), F.col("__x1")), level=following(), got=zero(), hit=zero(), now=following())
        state = _spread(met, kept, arrival, ["node"]).groupBy("level", "node").agg((F.max("got") + F.sum("hit")).alias("got"), F.max("now").alias("now"))
    return state


def peel_rounds(state: DataFrame, arcs: DataFrame, rounds: int) -> DataFrame:
    """``node, due, freed, got, now`` after further rounds: what a round freed takes its arcs away from the in-arcs that are due."""
    arcs = arcs.select(F.col("x").alias("__x"), F.col("x1").alias("__x1"))
    state = state.coalesce(1)
    for _ in range(rounds):
        met = _met(state, arcs, (F.col("node") == F.col("__x")) & (F.col("freed") == F.col("now")))
        kept = _named(node=F.col("node"), due=F.col("due"), freed=F.col("freed"), got=F.col("got"), hit=F.col("__x").isNotNull().cast("long"), gone=zero(), now=following())
        arrival = _named(node=F.col("__x1"), due=none(), freed=none(), got=zero(), hit=zero(), gone=F.lit(1).cast("long"), now=following())
        grouped = _spread(met, kept, arrival, ["node"]).groupBy("node").agg(
            (F.max("due") - F.sum("gone")).alias("due"), F.min("freed").alias("freed"), (F.max("got") + F.sum("hit")).alias("got"), F.max("now").alias("now")
        )
        state = grouped.select("node", "due", F.coalesce("freed", F.when(F.col("due") == 0, F.col("now"))).alias("freed"), "got", "now")
    return state


def descend_rounds(state: DataFrame, right: DataFrame, rounds: int) -> DataFrame:
    """``level, y, got, now`` with the values that right steps bring from the level ``now`` to those below."""
    right = right.select(F.col("y").alias("__y"), F.col("y1").alias("__y1"))
    state = state.coalesce(1)
    for _ in range(rounds):
        met = _met(state, right, (F.col("y") == F.col("__y1")) & (F.col("level") == F.col("now")))
        kept = _named(y=F.col("y"), level=F.col("level"), got=F.col("got"), hit=F.col("__y").isNotNull().cast("long"), now=F.col("now") - 1)
        arrival = _named(y=F.col("__y"), level=F.col("now") - 1, got=zero(), hit=zero(), now=F.col("now") - 1)
        state = _spread(met, kept, arrival, ["y"]).groupBy("level", "y").agg((F.max("got") + F.sum("hit")).alias("got"), F.max("now").alias("now"))
    return state


def pair_rounds(state: DataFrame, into: DataFrame, right: DataFrame, rounds: int, factor: bool) -> DataFrame:
    """``x, y, found, got_right, got, now`` after further rounds of a right step and a left step.

    With ``factor`` the rows between the two are deduplicated, and ``got_right`` counts
    the right arcs, ``got`` the left ones; without, ``got`` counts the combinations.
    """
    into = into.select(F.col("x").alias("__x"), F.col("__x1"))
    right = right.select("__y", F.col("y").alias("__y1"))
    state = state.coalesce(1)
    for _ in range(rounds):
        met = _met(state, right, (F.col("y") == F.col("__y1")) & (F.col("found") == F.col("now")))
        if factor:
            kept = _named(x=F.col("x"), y=F.col("y"), found=F.col("found"), moved=F.lit(False), got_right=F.col("got_right"), got=F.col("got"), hit=F.col("__y").isNotNull().cast("long"), now=following())
            arrival = _named(x=F.col("x"), y=F.col("__y"), found=none(), moved=F.lit(True), got_right=zero(), got=zero(), hit=zero(), now=following())
            between = _spread(met, kept, arrival, ["y"]).groupBy("x", "y", "moved").agg(
                F.min("found").alias("found"), (F.max("got_right") + F.sum("hit")).alias("got_right"), F.max("got").alias("got"), F.max("now").alias("now")
            )
            met = _met(between, into, (F.col("x") == F.col("__x1")) & F.col("moved"))
            moved = F.col("moved")
            rows = met.select(
                F.when(moved, F.col("__x")).otherwise(F.col("x")).alias("x"),
                "y",
                F.when(moved, F.col("now")).otherwise(F.col("found")).alias("found"),
                "got_right",
                "got",
                moved.cast("long").alias("hit"),
                "now",
            ).where(F.col("x").isNotNull())
        else:
            met = _met(met, into, (F.col("x") == F.col("__x1")) & F.col("__y").isNotNull())
            kept = _named(x=F.col("x"), y=F.col("y"), found=F.col("found"), got_right=zero(), got=F.col("got"), hit=F.col("__x").isNotNull().cast("long"), now=following())
            arrival = _named(x=F.col("__x"), y=F.col("__y"), found=following(), got_right=zero(), got=zero(), hit=zero(), now=following())
            rows = _spread(met, kept, arrival, ["x"])
        state = rows.groupBy("x", "y").agg(F.min("found").alias("found"), F.max("got_right").alias("got_right"), (F.max("got") + F.sum("hit")).alias("got"), F.max("now").alias("now"))
    return state
