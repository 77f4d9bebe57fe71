"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linrec.llm.common import forget, heavy_from, join_spread, materialize


def _least(pairs: DataFrame, most: int) -> DataFrame:
    """``a, m, hub``: the least neighbour ``b`` of each node ``a``, and whether the node has more than ``most`` rows."""
    return pairs.groupBy("a").agg(F.min("b").alias("m"), (F.count("*") > most).alias("hub"))


def _large_star(edges: DataFrame, most: int) -> DataFrame:
    """Every larger neighbour of a node is tied to the least of the node and its neighbours."""
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = _least(both, most).withColumn("m", F.least("a", "m"))
    met = join_spread(both.where("b > a"), least, "a", "hub")
    return met.select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()


def _small_star(edges: DataFrame, most: int) -> DataFrame:
    """A node and its smaller neighbours are tied to the least of them."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = _least(down, most)
    moved = join_spread(down, least, "a", "hub").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.union(least.select("a", F.col("m").alias("b"))).distinct()


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def components(edges: DataFrame, tag: str = "components") -> DataFrame:
    """``node, component`` for every node of the edges ``a, b`` (longs); the component is its least node.

    Both steps keep components and only lower labels; the table of each round is
    written to the shared folder and the one before it deleted, so neither lineage
    nor disk grows with the rounds, whose number grows as the square of the
    logarithm of a component's size at most.  A hub's rows are pre-aggregated to a
    minimum, which reaches them by a broadcast of the hubs: a node is one from half of a
    partition's rows on, so there are at most two a partition.
    """
    spark = edges.sparkSession
    now = materialize(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), tag)
    mark = _mark(now)
    while mark[0]:
        turned = materialize(_large_star(now, heavy_from(spark, 2 * mark[0])), tag)
        after = materialize(_small_star(turned, heavy_from(spark, mark[0])), tag)
        forget(now, turned)
        now, (old, mark) = after, (mark, _mark(after))
        if old == mark:
            break
    roots = now.select(F.col("b").alias("node")).distinct().select("node", F.col("node").alias("component"))
    out = now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(roots)
    out._linrec_path = now._linrec_path
    return out
