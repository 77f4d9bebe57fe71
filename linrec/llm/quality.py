"""Quality by importance resampling: hashed n-gram models of target and raw text, Gumbel top-k.

Two generative models over hashed word and word-pair buckets are counted: one of the
target (documents labelled good), one of the raw corpus (all documents).  A
document's log importance weight is the sum over its n-grams of the log ratio of
the two.  Adding Gumbel noise to the log weights and taking the largest ``k`` keys draws
``k`` documents without replacement in proportion to the weights.

How many to draw is given, or follows from the labels: the share of good ones among
the labelled documents, with three standard errors added so that the sampling of the
labels costs no good document, times the number of documents.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linrec.llm.common import bounded_batches, forget, materialize, quoted, renamed, unused
from linrec.llm.textops import TOKEN, buffer_of, mix, slices, trimmed, words

BUCKETS, SEED = 1 << 14, 23
#: Added to a bucket's count in each model.
SMOOTHING = 1.0
#: Most labelled documents that the target model and the share are fitted on: the first in the order of a hash of the id.
SAMPLE = 200_000
#: Standard errors by which the share of good documents is raised.
ERRORS = 3.0
_ODD = np.uint64(0x9E3779B97F4A7C15)


def features(text: pa.Array, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """(offset of each text's buckets, buckets of all its words and then of all its word pairs)."""
    data, offsets = buffer_of(text)
    at, h, *_ = words(data, offsets, TOKEN)
    size = np.diff(at)
    pairs = np.maximum(size - 1, 0)
    ends = np.cumsum(size + pairs)
    starts = ends - size - pairs
    out = np.empty(int(ends[-1]) if len(ends) else 0, np.int32)
    owner = np.repeat(np.arange(len(size)), size)
    place = np.arange(len(h)) - at[owner]
    out[starts[owner] + place] = (h % np.uint64(buckets)).astype(np.int32)
    if len(h) > 1:
        two = mix(h[:-1] * _ODD + h[1:]) % np.uint64(buckets)
        same = owner[1:] == owner[:-1]
        out[starts[owner[1:]][same] + size[owner[1:]][same] + place[:-1][same]] = two[same].astype(np.int32)
    return np.append(starts, len(out)), out


@dataclass
class Importance:
    """``ratio``: the log ratio of target and raw model for each bucket; ``share``: of the documents that are worth drawing."""

    ratio: np.ndarray
    share: float


def _counting(buckets: int):
    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, target = np.zeros(buckets + 1, np.int64), np.zeros(buckets + 1, np.int64)
        for whole in batches:
            for batch in slices(whole, "text"):
                at, b = features(batch.column("text"), buckets)
                raw += np.bincount(b, minlength=buckets + 1)
                label = np.asarray(batch.column("label"))
                target += np.bincount(b[np.repeat(label == 1, np.diff(at))], minlength=buckets + 1)
                # the last place counts documents: labelled ones, good ones
                raw[buckets] += (label >= 0).sum()
                target[buckets] += (label == 1).sum()
        at = np.flatnonzero(raw)
        yield pa.record_batch({"bucket": pa.array(at, pa.int32()), "raw": pa.array(raw[at]), "target": pa.array(target[at])})

    return run


def fit(docs: DataFrame, labels: DataFrame, buckets: int = BUCKETS, sample: int = SAMPLE, smoothing: float = SMOOTHING) -> Importance:
    """Counts both models and the share of good documents.

    ``docs`` (``doc_id, text``) all count as raw; those labelled good in ``labels``
    (``doc_id, quality``, 1 for good) count as target too.  At most ``sample`` labelled
    ids are used; of several labels of one id the highest holds, null ids and
    null labels are none.  Without good documents every ratio is zero and the share one.
    """
    known = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.max((F.col("quality") == 1).cast("int")).alias("label"))
    chosen = known.orderBy(F.xxhash64(F.lit(SEED), "doc_id"), "doc_id").limit(sample)
    flagged = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id", "left")
    rows = flagged.select("text", F.coalesce("label", F.lit(-1)).alias("label")).mapInArrow(_counting(buckets), "bucket int, raw long, target long")
    with bounded_batches(docs.sparkSession):
        found = rows.groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).toArrow()  # at most one row a bucket
    raw, target = np.zeros(buckets + 1), np.zeros(buckets + 1)
    at = np.asarray(found.column("bucket"))
    raw[at], target[at] = np.asarray(found.column("raw")), np.asarray(found.column("target"))
    labelled, good = raw[-1], target[-1]
    if not target[:-1].sum():
        return Importance(np.zeros(buckets), 1.0)
    share = good / labelled
    return Importance(log_ratio(raw[:-1], target[:-1], smoothing), min(1.0, share + ERRORS * float(np.sqrt(share * (1 - share) / labelled))))


def log_ratio(raw: np.ndarray, target: np.ndarray, smoothing: float = SMOOTHING) -> np.ndarray:
    """Log of the probability of each bucket in the target model over that in the raw one, both smoothed."""
    n = len(raw)
    return np.log((target + smoothing) / (target.sum() + smoothing * n)) - np.log((raw + smoothing) / (raw.sum() + smoothing * n))


def _weighing(shared, keep: list[str], names: list[str]):
    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ratio = shared.value
        for whole in batches:
            for batch in slices(whole, "text"):
                at, b = features(batch.column("text"), len(ratio))
                weight = np.where(np.diff(at) > 0, np.add.reduceat(np.append(ratio[b], 0.0), at[:-1]), 0.0)
                # rounded, so that a text weighs the same wherever it stands in a batch
                cols = [pa.array(np.round(weight, 6)), pa.array(np.diff(at), pa.int64())]
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), *cols], [*keep, *names])

    return run


def weigh(docs: DataFrame, ratio: np.ndarray, keep: list[str], names: tuple[str, str] = ("log_weight", "n_grams")) -> DataFrame:
    """The columns ``keep`` of ``docs`` with the log weight and the number of n-grams of ``text``, named ``names``; a null or empty text has no n-grams and the log weight 0."""
    picked = renamed(docs.select(*quoted(keep), *([] if "text" in keep else ["text"])))
    kept = picked.columns[: len(keep)]
    fields = [T.StructField(c, f.dataType) for c, f in zip(kept, docs.select(*quoted(keep)).schema.fields)]
    schema = T.StructType([*fields, T.StructField(names[0], T.DoubleType()), T.StructField(names[1], T.LongType())])
    return picked.mapInArrow(_weighing(docs.sparkSession.sparkContext.broadcast(ratio), kept, list(names)), schema).toDF(*keep, *names)


def gumbel(doc_id: str = "doc_id", seed: int = SEED) -> Column:
    """Standard Gumbel noise that the id and the seed fix."""
    unit = (F.pmod(F.xxhash64(F.lit(seed), doc_id), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    return -F.log(-F.log(unit))


def kth_largest(keys: DataFrame, k: int, column: str = "key", enough: int = 10_000) -> float | None:
    """The ``k``-th largest value of a written table's column: counts between approximate quantiles narrow it down until few values are left; None for no rows or ``k`` below 1."""
    low, high, want = -np.inf, np.inf, k
    c = F.col(column)
    n = keys.count()
    if n == 0 or k < 1:
        return None
    want = min(want, n)
    while True:
        inside = keys.where((c > F.lit(float(low))) & (c <= F.lit(float(high))))
        if n <= enough:
            values = sorted((r[0] for r in inside.select(c).collect()), reverse=True)
            return values[want - 1]
        cuts = sorted(set(inside.agg(F.percentile_approx(c, [i / 64 for i in range(1, 64)], 1000)).first()[0]))
        least, most = inside.agg(F.min(c), F.max(c)).first()
        if least == most:
            return least
        cuts = [x for x in cuts if x < most] or [least]
        above = inside.agg(*(F.sum(F.when(c > F.lit(float(x)), 1).otherwise(0)) for x in cuts)).first()
        # the smallest cut with fewer than ``want`` values above it bounds the answer from above
        upper = next((i for i, a in enumerate(above) if a < want), None)
        if upper is None:
            low, n = cuts[-1], above[-1]
            continue
        high_next, skipped = cuts[upper], above[upper]
        low_next, inner = (cuts[upper - 1], above[upper - 1]) if upper else (low, n)
        low, high, want, n = low_next, high_next, want - skipped, inner - skipped


def draw(docs: DataFrame, model: Importance, k: int | None = None, seed: int = SEED) -> tuple[DataFrame, float | None]:
    """(``doc_id, log_weight, n_grams, gumbel_key`` of all documents, as a written table; the least key that is drawn).  ``k``: see ``resample``."""
    weighed = weigh(docs, model.ratio, ["doc_id"])
    keys = materialize(weighed.withColumn("gumbel_key", F.col("log_weight") + gumbel(seed=seed)), "weights")
    if k is None:
        k = math.ceil(model.share * keys.count())
    return keys, kth_largest(keys, k, "gumbel_key")


def resample(docs: DataFrame, labels: DataFrame, k: int | None = None, seed: int = SEED) -> DataFrame:
    """``doc_id, n_grams, log_weight, gumbel_key, selected`` for every row of ``docs`` (``doc_id, text``).

    ``labels``: see ``fit``.  ``selected`` marks the ``k`` largest keys and those that
    tie with the last of them; by default ``k`` is the number of documents times the
    share of good ones.  A null or empty text has the log weight 0.  Repeated
    rows of an id share its noise, as do rows without id.  No rows give no rows.
    """
    keys, cut = draw(docs, fit(docs, labels), k, seed)
    drawn = F.col("gumbel_key") >= F.lit(cut) if cut is not None else F.lit(False)
    return keys.select("doc_id", "n_grams", "log_weight", "gumbel_key", drawn.alias("selected"))


def keep_drawn(docs: DataFrame, labels: DataFrame, k: int | None = None, seed: int = SEED) -> DataFrame:
    """The rows of ``docs``, all columns, that ``resample`` selects; texts are weighed again in place of a join.

    Repeated rows of one id and text stay or go together.
    """
    model = fit(docs, labels)
    keys, cut = draw(docs, model, k, seed)
    forget(keys)
    if cut is None:
        return docs.limit(0)
    names = unused(docs.columns, "__log_weight", "__n_grams")
    weighed = weigh(docs, model.ratio, docs.columns, (names[0], names[1]))
    return weighed.where(F.col(names[0]) + gumbel(seed=seed) >= F.lit(cut)).select(*quoted(docs.columns))
