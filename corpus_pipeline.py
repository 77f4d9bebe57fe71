"""A corpus pipeline over ``documents``: five stages, each by one operator of ``linrec.llm``."""

from __future__ import annotations

from collections.abc import Callable

from linrec import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linrec.llm import decontam, langid, neardup, packing, quality
from linrec.llm.common import materialize, quoted, table, unused

#: A document whose language is less probable than this is rejected, as is one without letters.
LEAST_LANGUAGE_SCORE = 0.5


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents whose language is found; the model learns from the labelled documents of the training folds.

    Documents without text or without a letter go, as do all where no document says
    its language; repeated rows, null ids and further columns stay as they are.
    """
    names = unused(docs.columns, "__lang", "__lang_score")
    model = langid.fit_on_fold(docs.select("doc_id", "text", "lang"))
    found = langid.predict(docs, model, docs.columns, (names[0], names[1]))
    ok = (F.col(names[0]) != langid.UNDETERMINED) & (F.col(names[1]) >= LEAST_LANGUAGE_SCORE)
    return found.where(ok).select(*quoted(docs.columns))


def classify_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the documents that importance resampling towards those labelled good draws.

    Null and empty texts have the weight 0; rows of one id and text stay or go
    together; without good labels all documents stay.
    """
    return quality.keep_drawn(docs, table(spark, sf_dir, "labels"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document, that of the least id, of each group of near-duplicates.

    Null and empty texts are in no group and stay; of repeated rows of an id one
    stays; rows without id stay unless a copy has one.
    """
    return neardup.deduplicate(docs, percent=80)


def drop_benchmark_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that hold a copy of a benchmark item.

    Null and empty texts and items hold none; repeated rows go together, and a null
    id goes by its text.
    """
    return decontam.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packs all remaining documents into sequences of 4096 tokens; a row a piece, as ``op8_best_fit_packing``.

    A null or empty text is its end id alone; each repeated row is packed.
    """
    pieces = packing.cut_pieces(docs, _tokenizer_assets.path("word_bpe_49k.json"), end_id=1, digests=True)
    return packing.pack(materialize(pieces, "pieces"))


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", identify_language),
    ("quality_classifier", classify_quality),
    ("near_dedup", drop_near_duplicates),
    ("decontamination", drop_benchmark_copies),
    ("best_fit_packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to ``documents``; each stage's rows are written and read again as the next one's input."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)


#: Tokenisation and the trained models are beyond SQL; tests compare the stages with brute force.
ORACLE_SQL: str | None = None
