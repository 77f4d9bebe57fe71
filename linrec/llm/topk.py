"""Exact top-k by inner product: ball trees, branch and bound, a shared k-th score.

Candidates are dealt into shards that fit a task; a task builds one ball tree over
its shard and streams the queries through it.  No inner product in a ball exceeds that
with its centre plus the query's norm times the radius; nodes are opened in the order
of this bound until the best bound is below the k-th score.  Shards are searched in
waves, each some times larger than all before it; a query's k-th score over the waves so
far is where its search of the next ones starts, so fewer and fewer nodes are opened.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from linrec.llm.common import forget, materialize
from linrec.llm.textops import trimmed

SHARD_ROWS, LEAF = 32_768, 128
#: How many times as many shards as all before it a wave has.
GROWTH = 4
_LARGE = float(1 << 62)


def _quantized(scale: float):
    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, out, dims = [], [], []
            for i, v in zip(b.column("vec_id").to_pylist(), b.column("embedding")):
                if i is None or not v.is_valid or v.values.null_count:
                    continue
                x = np.asarray(v.values, np.float64)
                if np.isfinite(x).all():
                    ids.append(i)
                    dims.append(len(x))
                    out.append(np.clip(np.floor(x * scale), -_LARGE, _LARGE).astype(np.int64).tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(dims, pa.int32()), pa.array(out, pa.binary())], ["vec_id", "dim", "vector"])

    return run


class BallTree:
    """Nested balls over integer vectors; ``points`` in tree order, each node a run of them."""

    def __init__(self, points: np.ndarray, ids: np.ndarray, leaf: int = LEAF):
        order = np.argsort(ids, kind="stable")
        x = points.astype(np.float64)
        self.spans, self.kids, centres, radii = [], [], [], []
        stack = [(0, len(ids), -1, 0)]
        while stack:
            a, b, parent, which = stack.pop()
            own = x[order[a:b]]
            centre = own.mean(axis=0)
            away = np.sqrt(((own - centre) ** 2).sum(axis=1))
            me = len(self.spans)
            self.spans.append((a, b))
            self.kids.append([])
            centres.append(centre)
            radii.append(away.max())
            if parent >= 0:
                self.kids[parent].append(me)
            if b - a > leaf and away.max() > 0:
                far = own[away.argmax()]
                other = own[((own - far) ** 2).sum(axis=1).argmax()]
                side = own @ (other - far)
                half = (b - a) // 2
                order[a:b] = order[a:b][np.argpartition(side, half)]
                stack += [(a, a + half, me, 0), (a + half, b, me, 1)]
        self.centres, self.radii = np.array(centres), np.array(radii)
        self.points, self.ids = points[order], ids[order]
        self.floats = x[order]
        self.norm = float(np.abs(x).max(initial=0))

    def products(self, q: np.ndarray, a: int, b: int) -> np.ndarray:
        """Exact integer inner products with a run of points, held within 64 bits."""
        top = float(np.abs(q.astype(np.float64)).max(initial=0)) * self.norm * max(1, len(q))
        if top < 2**53:
            return (self.floats[a:b] @ q.astype(np.float64)).astype(np.int64)
        if top < 2**62:
            return self.points[a:b] @ q
        wide = (self.points[a:b].astype(object) * q.astype(object)).sum(axis=1)
        return np.array([max(-(2**63), min(2**63 - 1, int(v))) for v in wide], np.int64)

    def search(self, q: np.ndarray, own: int, k: int, floor: int | None) -> list[tuple[int, int]]:
        """The ``k`` best (score, id) without the id ``own``, ties to smaller ids; points below ``floor`` need not be found."""
        qf = q.astype(np.float64)
        length = float(np.sqrt((qf**2).sum()))
        bound = self.centres @ qf + length * self.radii
        bound += 1e-6 * (1 + np.abs(bound) + length * (np.abs(self.centres).max(axis=1, initial=0) + self.radii))
        best_s, best_i = np.zeros(0, np.int64), np.zeros(0, np.int64)
        limit = -np.inf if floor is None else floor
        heap = [(-bound[0], 0)]
        while heap and -heap[0][0] >= limit:
            _, node = heapq.heappop(heap)
            if self.kids[node]:
                for c in self.kids[node]:
                    if bound[c] >= limit:
                        heapq.heappush(heap, (-bound[c], c))
                continue
            a, b = self.spans[node]
            s, i = self.products(q, a, b), self.ids[a:b]
            ok = (s >= limit) & (i != own)
            best_s, best_i = np.append(best_s, s[ok]), np.append(best_i, i[ok])
            if len(best_s) > k:
                keep = np.lexsort((best_i, -best_s))[:k]
                best_s, best_i = best_s[keep], best_i[keep]
            if len(best_s) == k:
                limit = max(limit, int(best_s.min()))
        keep = np.lexsort((best_i, -best_s))
        return [(int(best_s[j]), int(best_i[j])) for j in keep]


_FOUND = "qkey long, query_id long, vec_id long, score long"


def _searching(k: int):
    """Rows ``shard, dim, side, qkey, id, vector, floor``, sorted by the first three: a shard's candidates (side 0), then its queries."""

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, ids, vectors, tree = None, [], [], None
        for batch in batches:
            rows = []
            for shard, dim, side, key, i, vector, floor in zip(*(c.to_pylist() for c in batch.columns)):
                if (shard, dim) != now:
                    now, ids, vectors, tree = (shard, dim), [], [], None
                if side == 0:
                    ids.append(i)
                    vectors.append(vector)
                    continue
                if tree is None and ids:
                    tree = BallTree(np.frombuffer(b"".join(vectors), np.int64).reshape(len(ids), dim), np.array(ids, np.int64))
                    vectors = []
                if tree is not None:
                    rows += [(key, i, other, score) for score, other in tree.search(np.frombuffer(vector, np.int64), i, k, floor)]
            cols = list(zip(*rows)) or [[]] * 4
            yield pa.record_batch({c: pa.array(v, pa.int64()) for c, v in zip(("qkey", "query_id", "vec_id", "score"), cols)})

    return run


def top_k(vectors: DataFrame, is_query, k: int = 5, scale: float = 256.0, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` best rows for every row of ``vectors`` (``vec_id, embedding``) where ``is_query`` holds.

    Components count as ``floor(scale * x)`` in double precision, scores are exact
    integers (held within 64 bits), ties go to the smaller id.  Candidates are all
    rows with another id and as many components.  Rows with a null id, a null
    vector or one with null or non-finite components take no part; repeated
    candidates each count, repeated queries once.  No rows give no rows.
    """
    ready = materialize(vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").mapInArrow(_quantized(scale), "vec_id long, dim int, vector binary"), "vectors")
    asked = ready.where(is_query).select(F.col("vec_id").alias("id"), "dim", "vector").distinct().withColumn("qkey", F.xxhash64("id", "vector"))
    asked = materialize(asked, "queries")
    shards = max(1, -(-ready.count() // shard_rows))
    spread = materialize(ready.withColumn("shard", F.pmod(F.xxhash64(F.monotonically_increasing_id(), "vec_id"), F.lit(shards)).cast("int")), "shards")
    order = Window.partitionBy("qkey").orderBy(F.desc("score"), "vec_id")
    best, first = None, 0
    while first < shards:
        last = min(shards, max(1, first * GROWTH)) - 1 if first else 0
        questions = asked.withColumn("floor", F.lit(None).cast("long"))
        if best is not None:
            floors = best.groupBy("qkey").agg(F.count("*").alias("n"), F.min("score").alias("floor")).where(F.col("n") == k)
            questions = asked.join(floors.select("qkey", "floor"), "qkey", "left")
        q = questions.withColumn("shard", F.explode(F.sequence(F.lit(first), F.lit(last)))).select("shard", "dim", F.lit(1).alias("side"), "qkey", "id", "vector", "floor")
        none = F.lit(None).cast("long")
        c = spread.where(F.col("shard").between(first, last)).select("shard", "dim", F.lit(0).alias("side"), none.alias("qkey"), F.col("vec_id").alias("id"), "vector", none.alias("floor"))
        both = c.union(q).repartitionById(last - first + 1, F.col("shard") - first).sortWithinPartitions("shard", "dim", "side")
        found = both.mapInArrow(_searching(k), _FOUND)
        before, found = best, found if best is None else found.union(best)
        best = materialize(found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).drop("rank"), "best")
        forget(before)
        first = last + 1
    return best.withColumn("rank", F.row_number().over(order)).select("query_id", "rank", "vec_id", "score")
