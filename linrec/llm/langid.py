"""Language identification: multinomial naive Bayes over hashed character n-grams.

Training counts n-grams of 1 to 3 characters of the lower-cased text in every
task and sums them by language and bucket with map-side combining, so what
reaches the driver is at most ``languages * buckets`` counts whatever the corpus
size.  The resulting matrix of log probabilities is broadcast; scoring gathers its
columns for all n-grams of a batch and sums them by document in numpy.

Characters that are no letter count as blanks, so punctuation and digits say
nothing about a language.  Whole texts are read, in blocks.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linrec.llm.common import bounded_batches, quoted, renamed
from linrec.llm.textops import mix, slices, trimmed

UNDETERMINED = "und"
BUCKETS = 1 << 15
ORDERS = 3
#: Most bytes that the broadcast matrix may have.
MODEL_BYTES = 256 << 20
_BLOCK = 1 << 19
_letters: np.ndarray | None = None


def letter_table() -> np.ndarray:
    """For every code point whether it is a letter (general categories L*)."""
    global _letters
    if _letters is None:
        _letters = np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)
    return _letters


def _blocks(texts: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(code points with non-letters as blanks, start of each part, text of each part): parts of texts, each followed by two blanks or by its text's next two characters."""
    letters = letter_table()
    parts, owners, size = [], [], 0

    def packed():
        lens = np.fromiter((len(p) for p in parts), np.int64, len(parts))
        return np.concatenate(parts), np.cumsum(lens) - lens, np.asarray(owners)

    pad = np.full(ORDERS - 1, 32, np.uint32)
    for i, text in enumerate(texts):
        if not text:
            continue
        cp = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
        cp = np.concatenate([np.where(letters[cp], cp, np.uint32(32)), pad])
        for at in range(0, len(cp) - ORDERS + 1, _BLOCK):
            part = cp[at : at + _BLOCK + ORDERS - 1]
            if size and size + len(part) > _BLOCK:
                yield packed()
                parts, owners, size = [], [], 0
            parts.append(part)
            owners.append(i)
            size += len(part)
    if parts:
        yield packed()


def _buckets(cp: np.ndarray, starts: np.ndarray, buckets: int) -> list[np.ndarray]:
    """For each n-gram order the bucket at every place; ``buckets`` where none starts: a gram starts at a letter or at the blank before one, inside its part."""
    n = len(cp)
    wide = cp.astype(np.uint64)
    on = cp != 32
    near = on.copy()
    near[:-1] |= on[1:]
    ends = np.append(starts[1:], n)
    for k in range(1, ORDERS):
        near[ends - k] = False
        on[ends - k] = False
    h, out = np.zeros(n, np.uint64), []
    for k in range(ORDERS):
        h = h * np.uint64(0x100000001B3)
        h[: n - k] += wide[k:] + np.uint64(7 * k + 1)
        idx = (mix(h) % np.uint64(buckets)).astype(np.int32)
        out.append(np.where(on if k == 0 else near, idx, np.int32(buckets)))
    return out


def _counting(buckets: int):
    @trimmed
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        docs: dict[str, int] = {}
        for whole in batches:
            for batch in slices(whole, "text"):
                texts, langs = batch.column("text").to_pylist(), batch.column("lang").to_pylist()
                for lang in dict.fromkeys(langs):
                    own = [t for t, x in zip(texts, langs) if x == lang]
                    total = sums.setdefault(lang, np.zeros(buckets + 1, np.int64))
                    docs[lang] = docs.get(lang, 0) + len(own)
                    for cp, starts, _ in _blocks(own):
                        for idx in _buckets(cp, starts, buckets):
                            total += np.bincount(idx, minlength=buckets + 1)
        for lang, total in sums.items():
            at = np.flatnonzero(total[:buckets])
            yield pa.record_batch(
                {
                    "lang": pa.array([lang] * (len(at) + 1)),
                    "bucket": pa.array(np.append(at, -1), pa.int32()),
                    "n": pa.array(np.append(total[at], docs[lang]), pa.int64()),
                }
            )

    return count


@dataclass
class LanguageModel:
    """``langs`` in ascending order; ``logp``: buckets + 1 rows (the last is zero) by language; ``prior`` by language."""

    langs: list[str]
    logp: np.ndarray
    prior: np.ndarray
    buckets: int


def fit(labelled: DataFrame, buckets: int = BUCKETS, smoothing: float = 0.5) -> LanguageModel:
    """Learns from the columns ``text`` and ``lang`` of every row whose two are not null.

    No rows: a model without languages, which answers ``und`` for every text.  A
    text without letters adds to its language's prior only.  ``ValueError`` if
    the matrix for the languages found would pass ``MODEL_BYTES``; they are counted
    before anything is gathered.
    """
    rows = labelled.select("text", "lang").where(F.col("text").isNotNull() & F.col("lang").isNotNull())
    most = MODEL_BYTES // ((buckets + 1) * 8)
    if rows.select("lang").distinct().limit(most + 1).count() > most:
        raise ValueError(f"more than {most} languages of {buckets} buckets do not fit the bound of {MODEL_BYTES} bytes")
    counts = rows.mapInArrow(_counting(buckets), "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    with bounded_batches(labelled.sparkSession):
        found = counts.toArrow().to_pandas()
    langs = sorted(found["lang"].unique())
    place = {x: i for i, x in enumerate(langs)}
    grams = np.zeros((len(langs), buckets))
    docs = np.zeros(len(langs))
    k = found["lang"].map(place).to_numpy(np.int64)
    b, n = found["bucket"].to_numpy(), found["n"].to_numpy()
    docs[k[b < 0]] = n[b < 0]
    grams[k[b >= 0], b[b >= 0]] = n[b >= 0]
    grams += smoothing
    logp = np.zeros((buckets + 1, len(langs)))
    logp[:buckets] = (np.log(grams) - np.log(grams.sum(axis=1, keepdims=True))).T
    prior = np.log(docs / docs.sum()) if len(langs) else docs
    return LanguageModel(langs, np.asfortranarray(logp), prior, buckets)


def score_texts(texts: list[str | None], model: LanguageModel) -> tuple[list[str], np.ndarray]:
    """The language of each text and its posterior probability; ``und`` and 0 for a null text, a text without letters or a model without languages."""
    k = len(model.langs)
    total = np.tile(model.prior, (len(texts), 1)) if k else np.zeros((len(texts), 0))
    lettered = np.zeros(len(texts), bool)
    for cp, starts, owner in _blocks(texts):
        has = np.maximum.reduceat(cp != 32, starts)
        np.logical_or.at(lettered, owner, has)
        if not k:
            continue
        part = np.zeros((len(starts), k))
        for idx in _buckets(cp, starts, model.buckets):
            for j in range(k):
                part[:, j] += np.add.reduceat(model.logp[:, j].take(idx), starts)
        np.add.at(total, owner, part)
    if not k:
        return [UNDETERMINED] * len(texts), np.zeros(len(texts))
    best = total.argmax(axis=1)
    score = 1 / np.exp(total - total.max(axis=1, keepdims=True)).sum(axis=1)
    names = np.asarray(model.langs, object)[best]
    names[~lettered] = UNDETERMINED
    return list(names), np.where(lettered, score, 0.0)


def predict(docs: DataFrame, model: LanguageModel, keep: list[str], names: tuple[str, str] = ("lang_pred", "lang_score")) -> DataFrame:
    """The columns ``keep`` of ``docs`` with the language and its probability, named ``names`` (not among ``keep``); the text is read by the scorer alone unless kept.

    Ties go to the first language in ascending order; repeated rows stay.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    picked = renamed(docs.select(*quoted(keep), *([] if "text" in keep else ["text"])))
    kept = picked.columns[: len(keep)]
    fields = [T.StructField(c, f.dataType) for c, f in zip(kept, docs.select(*quoted(keep)).schema.fields)]
    schema = T.StructType([*fields, T.StructField(names[0], T.StringType()), T.StructField(names[1], T.DoubleType())])

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text"):
                langs, score = score_texts(batch.column("text").to_pylist(), shared.value)
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array(langs, pa.string()), pa.array(score, pa.float64())], [*kept, *names])

    return picked.mapInArrow(run, schema).toDF(*keep, *names)


def is_held_out(doc_id: str = "doc_id") -> Column:
    """Whether crc32 of the id as text leaves 2 modulo 4; false for a null id."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 4 == 2, F.lit(False))


def fit_on_fold(docs: DataFrame, **options) -> LanguageModel:
    """Learns from the documents that are not held out (a null id is neither)."""
    return fit(docs.where(F.crc32(F.col("doc_id").cast("string")) % 4 != 2), **options)


def identify(docs: DataFrame) -> DataFrame:
    """Language of every row of ``docs`` (``doc_id, text, lang``): ``doc_id, held_out, lang_pred, score``.

    Learns from rows that are not held out and whose text and language are not null.
    A null text, an empty one and one without a letter are ``und`` with the score 0, as
    is every text where there is nothing to learn from.  A null id is not
    held out and not learnt from; repeated rows stay; no rows give no rows.
    """
    found = predict(docs.select("doc_id", "text"), fit_on_fold(docs.select("doc_id", "text", "lang")), ["doc_id"])
    return found.select("doc_id", is_held_out().alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))
