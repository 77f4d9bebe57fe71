"""Ingestion: set semantics once, null endpoints out, one key column a side."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from linrec.plans.iterate import Engine, observed
from linrec.plans.query import LinearQuery


def arcs(df: DataFrame, a: str, b: str, names: tuple[str, str]) -> DataFrame:
    """Two columns or expressions of ``df`` as distinct arcs without null ends."""
    return df.select(F.col(a).alias(names[0]), F.col(b).alias(names[1])).dropna().distinct()


def pack(df: DataFrame, columns: list[str], name: str) -> DataFrame:
    """Several key columns as one struct column, so that every operator keeps a single key."""
    return df.withColumn(name, F.struct(*columns)).drop(*columns)


def prepare(q: LinearQuery, engine: Engine, cut_left: Callable[[DataFrame, int], DataFrame | None] | None = None) -> LinearQuery:
    """Deduplicated relations, written once; ``dropped`` counts rows that had a null end, observed on the way.

    Right arcs that are marked as the left ones reversed are read from these.  Where they are not, left arcs are
    first written as they come; ``cut_left`` may then say (given them and their number) which of them are
    enough, so that only those are deduplicated.
    """
    q.validate()
    out, dropped = {}, {}
    for name in ("left", "exit", "right"):
        df = getattr(q, name)
        if df is None:
            continue
        if name == "right" and getattr(df, "_linrec_reverse_of", None) is q.left:
            out[name] = out["left"].select(F.col("x1").alias("y"), F.col("x").alias("y1"))
            dropped[name], engine.arcs[name] = dropped["left"], engine.arcs["left"]
            continue
        a, b = df.columns
        null = F.col(a).isNull() | F.col(b).isNull()
        seen = Observation()
        kept = df.observe(seen, F.count_if(null).alias("n")).where(~null)
        if name == "left" and cut_left is not None and getattr(q.right, "_linrec_reverse_of", None) is not q.left:
            every, n = engine.cut(kept)
            enough = cut_left(every, n)
            out[name], n = engine.cut((every if enough is None else enough).distinct())
        else:
            out[name], n = engine.cut(kept.distinct())
        dropped[name] = observed(seen)
        engine.arcs[name] = n
    engine.rounds = 0
    return q.with_(**out, dropped=dropped)


def activate(left: DataFrame, reach: DataFrame) -> DataFrame:
    """Left arcs whose tail is reachable; the head then is, too."""
    return left.join(reach.select(F.col("node").alias("x")), "x", "left_semi")
