"""Best-fit packing of token pieces into sequences, with dominance reduction.

The instance is a histogram: lengths are 1 to the capacity, so however many pieces
there are, the plan is made on at most ``capacity`` counts.  Only that histogram
reaches the driver.  The plan is a list of sequence patterns with multiplicities;
every piece finds its place by its rank among pieces of its length, which needs
one count a partition and length.

Reduction.  For a piece, a small set that contains it dominates all other feasible
sets when it can take their place in any packing: the piece alone if nothing fits
beside it; it and the longest partner that fits, if the two fill the sequence, no
two others fit beside it, or no three do and the partner is as long as any fitting
pair; or it and the best pair, if no three fit, the pair holds the longest partner
and every other pair has a piece no longer than the pair's shorter one or is no
longer than the partner.  Such sets are closed for good, as many at a time as the
histogram allows, from long pieces to short ones until none is found.  What is left
is packed best-fit, longest first.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linrec.llm.common import materialize, small_enough
from linrec.llm.textops import slices, trimmed
from linrec.llm.tokenfile import crc32_of
from linrec.llm.tokens import encoder, id_lists

CAPACITY = 4096
#: Most bytes of text that are encoded at once; the memory beside the encoder's cache grows with it.
SLICE_BYTES = 1 << 19


class Histogram:
    """Counts of lengths with quick search for the longest length in stock up to a bound."""

    def __init__(self, counts: np.ndarray):
        self.n = counts.astype(np.int64).copy()
        self.n[0] = 0

    def longest(self, bound: int, less: tuple = ()) -> int:
        """The longest length up to ``bound`` in stock when one piece of each length in ``less`` is out; 0 if none."""
        if bound < 1:
            return 0
        at = np.flatnonzero(self.n[: bound + 1])
        for x in at[::-1]:
            if self.n[x] > less.count(int(x)):
                return int(x)
        return 0

    def shortest(self, k: int, less: tuple = ()) -> int | None:
        """The sum of the ``k`` shortest pieces in stock; None if there are fewer."""
        total, left = 0, k
        for x in np.flatnonzero(self.n):
            take = min(left, int(self.n[x]) - less.count(int(x)))
            total, left = total + take * int(x), left - take
            if left <= 0:
                return total
        return None

    def best_pair(self, bound: int, less: tuple, above: int = 0) -> tuple[int, int] | None:
        """Two pieces longer than ``above`` in stock with the largest sum up to ``bound``; among those the one with the longest piece."""
        free = self.n.copy()
        for x in less:
            free[x] -= 1
        free[: above + 1] = 0
        at = np.flatnonzero(free[: max(bound, 0) + 1] > 0)
        if not len(at):
            return None
        fit = np.searchsorted(at, np.minimum(bound - at, at), "right") - 1
        twin = (fit >= 0) & (at[np.maximum(fit, 0)] == at) & (free[at] < 2)
        fit = np.where(twin, fit - 1, fit)
        total = np.where(fit >= 0, at + at[np.maximum(fit, 0)], -1)
        if total.max() < 0:
            return None
        k = int(np.flatnonzero(total == total.max())[-1])
        return int(at[k]), int(at[fit[k]])


def _dominating(stock: Histogram, j: int, capacity: int) -> tuple[int, ...] | None:
    """A set with a piece of length ``j`` that dominates every other feasible set with it, or None.

    A set dominates another if the other's pieces can be grouped so that each group
    is no longer than a piece of its own: swapping them then needs no new sequence.
    """
    room = capacity - j
    partner = stock.longest(room, (j,))
    if not partner:
        return (j,)
    two = stock.shortest(2, (j,))
    if partner == room or two is None or two > room:
        return (j, partner)
    three = stock.shortest(3, (j,))
    if three is not None and three <= room:
        return None
    pair = stock.best_pair(room, (j,))
    if pair is None or partner >= sum(pair):
        return (j, partner)
    if pair[0] == partner:
        rival = stock.best_pair(room, (j,), above=pair[1])
        if rival is None or sum(rival) <= partner:
            return (j, *pair)
    return None


def plan(counts: np.ndarray, capacity: int = CAPACITY) -> list[tuple[dict[int, int], int]]:
    """Patterns and how many sequences have each: (pieces of each length, multiplicity), from counts by length 0 to ``capacity``.

    A dominating set stays dominating while pieces only leave the stock, so it is
    closed as often as its pieces last.
    """
    stock, out, changed = Histogram(counts), [], True
    while changed:
        changed = False
        for j in np.flatnonzero(stock.n)[::-1]:
            j = int(j)
            while stock.n[j] and (chosen := _dominating(stock, j, capacity)):
                need = {x: chosen.count(x) for x in chosen}
                times = min(int(stock.n[x]) // k for x, k in need.items())
                for x, k in need.items():
                    stock.n[x] -= k * times
                out.append((need, times))
                changed = True
    return out + _best_fit(stock.n, capacity)


def _best_fit(counts: np.ndarray, capacity: int) -> list[tuple[dict[int, int], int]]:
    """Best-fit decreasing on counts: each piece goes to the fullest open sequence that takes it; like sequences move together."""
    open_: dict[int, list[tuple[dict[int, int], int]]] = {}
    done: list[tuple[dict[int, int], int]] = []
    rooms = np.zeros(capacity + 1, bool)

    def put(pattern: dict[int, int], room: int, times: int) -> None:
        if times:
            open_.setdefault(room, []).append((pattern, times))
            rooms[room] = True

    for x in np.flatnonzero(counts)[::-1]:
        x, n = int(x), int(counts[x])
        while n:
            fit = np.flatnonzero(rooms[x:])
            if not len(fit):
                each = capacity // x
                full, rest = divmod(n, each)
                put({x: each}, capacity - each * x, full)
                if rest:
                    put({x: rest}, capacity - rest * x, 1)
                break
            room = x + int(fit[0])
            pattern, times = open_[room].pop()
            if not open_[room]:
                del open_[room]
                rooms[room] = False
            each = room // x
            take = min(times, n // each)
            put(pattern | {x: each}, room - each * x, take)
            n -= take * each
            if take < times and n < each:
                if n:
                    put(pattern | {x: n}, room - n * x, 1)
                    put(pattern, room, times - take - 1)
                    n = 0
                else:
                    put(pattern, room, times - take)
    for groups in open_.values():
        done += groups
    return done


def places(patterns: list[tuple[dict[int, int], int]]) -> dict[str, np.ndarray]:
    """Where pieces go by length and rank: arrays sorted by ``key`` = length << 44 | first rank of the run that the entry holds.

    The pieces of one run fill, ``each`` to a sequence, the sequences from
    ``sequence`` on, the first of them at ``offset``.
    """
    seen: dict[int, int] = {}
    rows, sequence = [], 0
    for need, times in patterns:
        offset = 0
        for x, k in sorted(need.items(), reverse=True):
            rank = seen.get(x, 0)
            rows.append((x << 44 | rank, sequence, k, offset))
            seen[x] = rank + k * times
            offset += k * x
        sequence += times
    table = np.array(sorted(rows), np.int64).reshape(-1, 4)
    return dict(zip(("key", "sequence", "each", "offset"), table.T.copy()))


def _cutting(path: str, end_id: int, capacity: int):
    end, most = np.array([end_id], "<u4").tobytes(), SLICE_BYTES

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, part = encoder(path), TaskContext.get().partitionId()
        seen = np.zeros(capacity + 1, np.int64)
        for whole in batches:
            for batch in slices(whole, "text", most):
                rows, ids = [], []
                for doc, b in zip(batch.column("doc_id").to_pylist(), enc.encode(batch.column("text"))):
                    b += end
                    for k, at in enumerate(range(0, len(b), 4 * capacity)):
                        one = b[at : at + 4 * capacity]
                        n = len(one) >> 2
                        rows.append((doc, k, at >> 2, n, part, int(seen[n])))
                        seen[n] += 1
                        ids.append(one)
                cols = list(zip(*rows))
                types = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
                yield pa.RecordBatch.from_arrays([*(pa.array(c, t) for c, t in zip(cols, types)), id_lists(ids)], ["doc_id", "piece", "start", "length", "part", "rank", "ids"])

    return run


def cut_pieces(docs: DataFrame, tokenizer_path: str, end_id: int, capacity: int = CAPACITY, digests: bool = False) -> DataFrame:
    """``doc_id, piece, start, length, part, rank, ids`` of every row of ``docs`` (columns ``doc_id`` and ``text``).

    A document is its ids and the end id; a null text is empty.  Only documents of
    more than ``capacity`` ids are cut, into pieces of ``capacity``.  ``part`` and
    ``rank`` (among the part's pieces of that length) tell pieces apart, so
    repeated rows stay apart.  With ``digests`` the worker that has the ids turns
    them into ``ids_crc32``, so they need not travel.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    cut = _cutting(tokenizer_path, end_id, capacity)
    last, batches = ("ids_crc32 long", lambda b: crc32_of(cut(b))) if digests else ("ids array<int>", cut)
    return rows.mapInArrow(batches, "doc_id long, piece int, start long, length long, part int, rank long, " + last)


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Adds ``sequence_id`` and ``offset`` to a written table of pieces (``length, part, rank`` and any others).

    Pieces in a sequence are gapless from offset 0 and have ``capacity`` ids
    together at most.  No pieces give no rows.
    """
    spark = pieces.sparkSession
    local = pieces.groupBy("length", "part").agg(F.count("*").alias("n"))  # at most capacity rows a part
    order = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    local = materialize(local, "piece-counts")
    base = local.select("length", "part", F.coalesce(F.sum("n").over(order), F.lit(0)).alias("ahead"))
    counts = np.zeros(capacity + 1, np.int64)
    for row in local.groupBy("length").agg(F.sum("n").alias("n")).collect():  # at most capacity rows
        counts[row["length"]] = row["n"]
    shared = spark.sparkContext.broadcast(places(plan(counts, capacity)))
    named = pieces.drop("part", "rank").columns
    schema = pieces.drop("part", "rank").withColumns({"sequence_id": F.lit(0).cast("long"), "offset": F.lit(0).cast("long")}).schema

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = shared.value
        for b in batches:
            length = np.asarray(b.column("length"))
            rank = np.asarray(b.column("rank")) + np.asarray(b.column("ahead"))
            k = np.searchsorted(t["key"], length << 44 | rank, "right") - 1
            within = rank - (t["key"][k] & ((1 << 44) - 1))
            sequence = t["sequence"][k] + within // t["each"][k]
            offset = t["offset"][k] + within % t["each"][k] * length
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in named), pa.array(sequence), pa.array(offset)], [*named, "sequence_id", "offset"])

    if small_enough(local):
        base = F.broadcast(base)
    return pieces.join(base, ["length", "part"]).select(*pieces.columns, "ahead").mapInArrow(run, schema)
