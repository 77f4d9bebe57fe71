"""Sharding by a two-pass external shuffle.

Pass one scatters records uniformly by a seeded hash into buckets that fit memory.
Pass two reads one bucket at a time, puts it into an order that does not depend on
how it arrived, shuffles it (Fisher-Yates, seeded by the bucket) and writes it.  The
buckets in a row are one random permutation of all records; shards are equal runs
of it, so the law is ``rows``: shard sizes differ by one record at most.  The only
global state is one count a bucket.  A task reads whole buckets, one after the
other, and as a rule one bucket.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from linrec.llm.common import materialize, maybe_broadcast, quoted, running_totals, unused
from linrec.llm.textops import trimmed

SHARDS, BUCKET_BYTES, SEED = 40, 32 << 20, 17
#: Most tasks that the buckets are dealt to; with more buckets a task reads several in a row.
TASKS = 50_000
#: Rows of a shard that one task writes, into one file.
FILE_ROWS = 1_000_000


def _shuffled(seed: int, names: list[str]):
    @trimmed
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def emit(parts: list[pa.RecordBatch], bucket: int):
            whole = pa.Table.from_batches(parts)
            n = len(whole)
            order = np.random.Generator(np.random.PCG64([seed, bucket])).permutation(n)
            for at in range(0, n, 2048):
                take = whole.take(pa.array(order[at : at + 2048])).combine_chunks()
                slot = pa.array(np.arange(at, at + len(take)), pa.int64())
                columns = [take.column(k).chunk(0) for k in range(len(names) + 1)]
                yield pa.RecordBatch.from_arrays([*columns, slot], [f"c{k}" for k in range(len(names) + 2)])

        held: list[pa.RecordBatch] = []
        now = None
        for batch in batches:
            keys = np.asarray(batch.column(len(names)))
            cuts = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1), len(keys)]
            for a, b in zip(cuts[:-1], cuts[1:]):
                if a == b:
                    continue
                if keys[a] != now and held:
                    yield from emit(held, now)
                    held = []
                now = int(keys[a])
                held.append(batch.slice(a, b - a))
        if held:
            yield from emit(held, now)

    return run


def shuffle(records: DataFrame, total_bytes: int, seed: int = SEED, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """Every row of ``records`` and, last, ``position`` from 0, gapless: a uniform permutation that ``seed`` fixes.

    ``total_bytes`` (about) sets the number of buckets.  A row's bucket comes from
    its columns and its place in its input partition, so equal rows spread out;
    inputs that are files give the same result each time.  No rows give no rows.
    Where ``records`` has a column ``position``, the new one's name gets underscores.
    """
    names = records.columns
    position, tie, bucket, slot, start, count = unused(names, "position", "__tie", "__bucket", "__slot", "__start", "__count")
    buckets = max(1, -(-total_bytes // bucket_bytes))
    tasks = min(buckets, TASKS)
    keyed = records.withColumn(tie, F.monotonically_increasing_id())
    keyed = keyed.withColumn(bucket, F.pmod(F.xxhash64(F.lit(seed), tie, *quoted(_plain(records))), F.lit(buckets)).cast("int"))
    task = F.floor(F.col(bucket).cast("long") * tasks / buckets).cast("int")
    sorted_ = keyed.repartitionById(tasks, task).sortWithinPartitions(bucket, tie).drop(tie)
    schema = T.StructType([*(T.StructField(f"c{k}", f.dataType) for k, f in enumerate(sorted_.schema.fields)), T.StructField(f"c{len(names) + 1}", T.LongType())])
    numbered = sorted_.toDF(*schema.names[:-1])
    done = materialize(numbered.mapInArrow(_shuffled(seed, names), schema).toDF(*names, bucket, slot), "shuffled")
    sizes = done.groupBy(bucket).agg(F.count("*").alias(count))  # one row a bucket
    starts = materialize(running_totals(sizes, bucket, count, start).select(bucket, start), "bucket-starts")
    out = done.join(maybe_broadcast(starts), bucket)
    return out.select(*quoted(names), (F.col(start) + F.col(slot)).alias(position))


def _plain(records: DataFrame) -> list[str]:
    return [c for c, kind in records.dtypes if kind in ("bigint", "int", "string")]


def deal(shuffled: DataFrame, shards: int = SHARDS) -> DataFrame:
    """Adds ``shard`` and ``slot`` (gapless from 0 in each shard) to rows whose last column is their position: shard sizes differ by one at most, the larger first."""
    n = shuffled.count()
    small, large = divmod(n, shards)
    edge = large * (small + 1)
    p = F.col(quoted(shuffled.columns)[-1])
    shard = F.when(p < edge, F.floor(p / F.lit(small + 1))).otherwise(large + F.floor((p - edge) / F.lit(max(1, small)))).cast("int")
    first = F.least(shard, F.lit(large)) + shard * F.lit(small)
    return shuffled.withColumns({"shard": shard, "slot": (p - first).cast("long")})


def write_shards(dealt: DataFrame, path: str, file_rows: int = FILE_ROWS) -> None:
    """Writes one folder a shard of files of ``file_rows`` rows, in slot order within a file and over file names; each file is one task's."""
    (part,) = unused(dealt.columns, "__part")
    sizes = dealt.agg(F.max("shard"), F.max("slot")).first()
    if sizes[0] is None:
        dealt.limit(0).write.partitionBy("shard").parquet(path)
        return
    each = sizes[1] // file_rows + 1
    numbered = dealt.withColumn(part, (F.col("shard") * each + F.floor(F.col("slot") / file_rows)).cast("int"))
    ordered = numbered.repartitionById((sizes[0] + 1) * each, F.col(part)).sortWithinPartitions("shard", "slot").drop(part)
    ordered.write.partitionBy("shard").parquet(path)


def shard_documents(docs: DataFrame, shards: int = SHARDS, seed: int = SEED) -> DataFrame:
    """``doc_id, text, size, law, shard, slot, grown_shard`` of every row of ``docs``.

    ``size``: UTF-8 bytes of the text (a null has none) plus 16.  The law is
    ``rows``; it decides nothing for one more shard, so ``grown_shard`` is null.
    Null ids and texts and repeated rows are rows like any other; no rows give no rows.
    """
    rows = docs.select("doc_id", "text")
    total = rows.agg(F.sum(F.coalesce(F.octet_length("text"), F.lit(0)) + 16)).first()[0] or 0
    dealt = deal(shuffle(rows, total, seed), shards)
    size = (F.coalesce(F.octet_length("text"), F.lit(0)) + 16).cast("long")
    return dealt.select("doc_id", "text", size.alias("size"), F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def text_crc32(text: str = "text"):
    """Unsigned CRC-32 of the UTF-8 bytes of a text; a null counts as empty."""
    return F.crc32(F.encode(F.coalesce(F.col(text), F.lit("")), "UTF-8"))
