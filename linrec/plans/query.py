"""The query: three binary relations and a bound first argument; and what a method returns.

``left(x, x1)`` steps away from the source, ``exit(x, y)`` crosses over and
``right(y, y1)`` is walked from ``y1`` to ``y``.  A value ``y`` is an answer if some
walk from the source takes ``k`` left arcs, one exit arc and ``k`` right arcs.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from typing import Any

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


class UnsupportedQuery(ValueError):
    """The rules are not one exit rule and one linear recursive rule with a bound first argument."""


class UnsafeRecursion(RuntimeError):
    """Counting was asked to follow a cycle."""


@dataclass(frozen=True)
class LinearQuery:
    """``exit=None`` is the identity over the nodes that the method at hand reaches."""

    left: DataFrame
    exit: DataFrame | None
    right: DataFrame
    source: Any
    name: str = ""
    dropped: dict[str, int] = field(default_factory=dict, compare=False)

    def validate(self) -> LinearQuery:
        """Checks column names and key types from the schemas alone, without running a job."""
        wanted = {"left": ("x", "x1"), "exit": ("x", "y"), "right": ("y", "y1")}
        for name, cols in wanted.items():
            df = getattr(self, name)
            if df is None:
                continue
            if tuple(df.columns) != cols:
                raise UnsupportedQuery(f"{name} needs the columns {cols}, not {tuple(df.columns)}")
            for c in cols:
                if isinstance(df.schema[c].dataType, T.MapType):
                    raise UnsupportedQuery(f"{name}.{c}: a map cannot be a key")
        same = [(self.left, "x", self.left, "x1"), (self.right, "y", self.right, "y1")]
        if self.exit is not None:
            same += [(self.exit, "x", self.left, "x"), (self.exit, "y", self.right, "y")]
        else:
            same += [(self.left, "x", self.right, "y")]
        for a, c, b, d in same:
            s, t = a.schema[c].dataType, b.schema[d].dataType
            if type(s) is not type(t) and not (isinstance(s, T.NumericType) and isinstance(t, T.NumericType)):
                raise UnsupportedQuery(f"{c} ({s.simpleString()}) and {d} ({t.simpleString()}) do not unify")
        if self.source is None:
            raise UnsupportedQuery("the first argument is not bound")
        return self

    @property
    def key_type(self) -> T.DataType:
        return self.left.schema["x"].dataType

    def source_row(self) -> DataFrame:
        """The source as one row ``node``, of the key's type."""
        spark = self.left.sparkSession
        if isinstance(self.key_type, T.StructType):
            return spark.createDataFrame([(tuple(self.source),)], T.StructType([T.StructField("node", self.key_type)]))
        return spark.range(1).select(F.lit(self.source).cast(self.key_type).alias("node"))

    def with_(self, **changes) -> LinearQuery:
        return replace(self, **changes)


@dataclass
class Split:
    """Step 1's outcome: the part treated by counting, the part treated by pairs, and what is reachable."""

    level_part: DataFrame  # level, node
    pair_part: DataFrame  # node
    reach: DataFrame  # node, first_level
    strategy: str
    cut_level: int | None = None
    regular: bool | None = None
    rounds: int = 0
    level_rows: int = 0
    pair_rows: int = 0
    max_level: int = -1


@dataclass
class Result:
    """Answers ``y`` (distinct), the split, the tuples retrieved, and how many rounds were run."""

    answer: DataFrame
    parts: Split | None
    cost: Any
    rounds: int
    method: str
