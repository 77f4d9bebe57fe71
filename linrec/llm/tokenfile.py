"""Token-id files: ORC with run-length encoded integers, row indexes and Bloom filters on document ids.

Documents are range-partitioned by id and sorted, so every file covers a range of
ids and follows the one before it.  Within a partition documents are encoded one
batch at a time; each row keeps the number of ids before it in its file, and a small
table beside the files holds the ids before each file.  Stripes are read in parallel;
a lookup by id skips files and stripes by their statistics and row groups by the row
index and the Bloom filter.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from linrec.llm.common import bounded_batches, maybe_broadcast, running_totals, scratch_path, tasks_for
from linrec.llm.textops import slices, trimmed
from linrec.llm.tokens import encoder, id_bytes, id_lists

ORC_OPTIONS = {
    "orc.bloom.filter.columns": "doc_id",
    "orc.bloom.filter.fpp": "0.01",
    "orc.row.index.stride": "1000",
    "orc.create.index": "true",
    "orc.stripe.size": str(64 << 20),
    "compression": "zstd",
}
#: Bytes of input, as it is stored, that one file is made from.
FILE_BYTES = 128 << 20
_SCHEMA = "doc_id long, file_no int, before long, n_tokens long, ids array<int>"


def _encoding(path: str, end_id: int):
    end = np.array([end_id], "<u4").tobytes()

    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, file_no, before = encoder(path), TaskContext.get().partitionId(), 0
        for whole in batches:
            for batch in slices(whole, "text"):
                ids = [b + end for b in enc.encode(batch.column("text"))]
                n = np.array([len(b) >> 2 for b in ids], np.int64)
                starts = before + np.cumsum(n) - n
                before += int(n.sum())
                yield pa.RecordBatch.from_arrays(
                    [pc.cast(batch.column("doc_id"), pa.int64()), pa.array(np.full(len(n), file_no, np.int32)), pa.array(starts), pa.array(n), id_lists(ids)],
                    ["doc_id", "file_no", "before", "n_tokens", "ids"],
                )

    return run


def write_token_files(docs: DataFrame, tokenizer_path: str, end_id: int, path: str, file_bytes: int = FILE_BYTES) -> None:
    """Writes ``doc_id, file_no, before, n_tokens, ids`` for every row of ``docs`` (columns ``doc_id`` and ``text``) as ORC to ``path``/ids, and one row a file to ``path``/files.

    Rows are in ascending order of the id over all files; rows that share an id
    are ordered by a hash of the text and the text, and may span files.  A null
    text is empty and has the end id alone; null ids come first.  No rows: no
    files but empty tables.
    """
    spark = docs.sparkSession
    rows = docs.select("doc_id", "text", F.xxhash64("text").alias("tie"))
    ordered = rows.repartitionByRange(*tasks_for(docs, file_bytes), "doc_id", "tie").sortWithinPartitions("doc_id", "tie", "text").select("doc_id", "text")
    with bounded_batches(spark):
        ordered.mapInArrow(_encoding(tokenizer_path, end_id), _SCHEMA).write.options(**ORC_OPTIONS).orc(f"{path}/ids")
    files = spark.read.schema(_SCHEMA).orc(f"{path}/ids").groupBy("file_no").agg(F.sum("n_tokens").alias("n_tokens"), F.min("doc_id").alias("least_id"), F.max("doc_id").alias("most_id"))
    running_totals(files, "file_no", "n_tokens", "offset").write.parquet(f"{path}/files")


def read_token_files(spark: SparkSession, path: str, ids: list[int] | None = None) -> DataFrame:
    """``doc_id, start, n_tokens, ids`` of all rows, or of those whose id is one of ``ids``; ``start`` counts the ids of all rows before."""
    rows = spark.read.schema(_SCHEMA).orc(f"{path}/ids")
    if ids is not None:
        rows = rows.where(F.col("doc_id").isin([int(i) for i in ids]))
    files = spark.read.parquet(f"{path}/files").select("file_no", "offset")
    return rows.join(maybe_broadcast(files), "file_no").select("doc_id", (F.col("offset") + F.col("before")).alias("start"), "n_tokens", "ids")


@trimmed
def crc32_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Replaces the last column ``ids`` by ``ids_crc32``, the unsigned CRC-32 of the ids' little-endian bytes."""
    for batch in batches:
        crc = pa.array([zlib.crc32(b) for b in id_bytes(batch.column("ids"))], pa.int64())
        yield pa.RecordBatch.from_arrays([*batch.columns[:-1], crc], [*batch.schema.names[:-1], "ids_crc32"])


def with_crc32(rows: DataFrame) -> DataFrame:
    """``rows`` whose last column ``ids`` is replaced by ``ids_crc32``."""
    return rows.mapInArrow(crc32_of, rows.drop("ids").withColumn("ids_crc32", F.lit(0).cast("long")).schema)


def token_digests(docs: DataFrame, tokenizer_path: str, end_id: int) -> DataFrame:
    """Writes the files to the shared folder, reads them back and returns ``doc_id, start, n_tokens, ids_crc32``.

    One row for every row of ``docs``; see ``write_token_files`` for nulls, empty texts,
    repeated ids and empty tables.
    """
    spark = docs.sparkSession
    path = scratch_path(spark, "token-files")
    write_token_files(docs, tokenizer_path, end_id, path)
    return with_crc32(read_token_files(spark, path))
