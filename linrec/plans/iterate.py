"""Rounds: cutting lineage, counting what is retrieved, joining a frontier.

A round is one small Catalyst query.  Its result is written to the shared folder and
read back, which cuts lineage, survives lost executors and gives the next round's
planner exact sizes; its row count is observed on the way, so the loop test costs no
job of its own.
"""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid
from dataclasses import dataclass, field

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

#: Most rows of a frontier or relation that is broadcast; more are joined by a shuffle.
BROADCAST_ROWS = 500_000
#: Most arcs of a relation that one task takes whole (``local``).
TASK_ARCS = 2_000_000
#: So many pieces of an accumulated relation are kept before they are rewritten as one.
SEGMENTS = 8


_WRITTEN: dict[str, SparkSession] = {}


def shared_dir(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; a temporary folder only where none is set, in local mode."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        jsc = spark.sparkContext._jsc.sc()
        if not jsc.getCheckpointDir().isDefined():
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="linrec-rounds-"))
        found = jsc.getCheckpointDir().get()
    return found.rstrip("/")


def new_path(spark: SparkSession, tag: str) -> str:
    if not _WRITTEN:
        atexit.register(lambda: delete(list(_WRITTEN)))
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    _WRITTEN[path] = spark
    return path


def delete(paths: list[str]) -> None:
    for path in paths:
        spark = _WRITTEN.pop(path, None)
        if spark is None or spark.sparkContext._jsc is None:
            continue
        with contextlib.suppress(Exception):  # the session may be gone at exit
            target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@dataclass
class CostReport:
    """Tuples retrieved from the database relations by phase and relation."""

    entries: dict[tuple[str, str], int] = field(default_factory=dict)

    def add(self, phase: str, relation: str, n: int) -> None:
        self.entries[phase, relation] = self.entries.get((phase, relation), 0) + n

    @property
    def total(self) -> int:
        return sum(self.entries.values())

    def by_phase(self) -> dict[str, int]:
        out: dict[str, int] = {}
        for (phase, _), n in self.entries.items():
            out[phase] = out.get(phase, 0) + n
        return out

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(p, r, n) for (p, r), n in sorted(self.entries.items())]
        return spark.createDataFrame(rows, "phase string, relation string, retrieved long")


def observed(seen: Observation, name: str = "n") -> int:
    """An observed count; 0 where the optimizer found that part of the plan empty and dropped it."""
    try:
        return seen.get.get(name, 0) or 0
    except Py4JJavaError:
        return 0


class Engine:
    """State of one evaluation: rounds run and, where ``measure`` is set, tuples retrieved."""

    def __init__(self, spark: SparkSession, measure: bool = False, broadcast_rows: int = BROADCAST_ROWS):
        self.spark, self.measure, self.broadcast_rows = spark, measure, broadcast_rows
        self.task_arcs = TASK_ARCS
        self.rounds, self.cost = 0, CostReport()
        self.arcs: dict[str, int] = {}  # rows of the prepared relations

    def retrieved(self, df: DataFrame, phase: str, relation: str) -> DataFrame:
        """A join's output, each row of which retrieves a tuple of the relation; counted by a job of its own where costs are measured."""
        if self.measure:
            self.cost.add(phase, relation, df.count())
        return df

    def cut(self, df: DataFrame) -> tuple[DataFrame, int]:
        """``df`` computed, written and read back, and its number of rows."""
        out, counts = self.cut_counting(df, {"n": F.lit(True)})
        return out, counts["n"]

    def cut_counting(self, df: DataFrame, conditions: dict[str, Column]) -> tuple[DataFrame, dict[str, int]]:
        """``df`` computed, written and read back in one job, and the number of rows that meet each condition."""
        return self.cut_observing(df, {k: F.count_if(c) for k, c in conditions.items()})

    def cut_observing(self, df: DataFrame, measures: dict[str, Column]) -> tuple[DataFrame, dict[str, int]]:
        """``df`` computed, written and read back in one job, and aggregates of its rows."""
        seen, path = Observation(), new_path(self.spark, "round")
        df.observe(seen, *(c.alias(k) for k, c in measures.items())).write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.rounds += 1
        return out, {k: observed(seen, k) for k in measures}

    def small(self, df: DataFrame, n: int) -> DataFrame:
        """``df`` with a broadcast hint if its known number of rows allows."""
        return F.broadcast(df) if n <= self.broadcast_rows else df


class Grown:
    """A relation that grows by rounds, held as a few written pieces."""

    def __init__(self, engine: Engine, first: DataFrame, n: int):
        self.engine, self.pieces, self.rows = engine, [first], n

    def add(self, piece: DataFrame, n: int) -> None:
        self.pieces.append(piece)
        self.rows += n
        if len(self.pieces) > SEGMENTS:
            merged, _ = self.engine.cut(self.all())
            self.engine.rounds -= 1
            self.pieces = [merged]

    def all(self) -> DataFrame:
        out = self.pieces[0]
        for p in self.pieces[1:]:
            out = out.union(p)
        return out
