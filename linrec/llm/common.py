"""Shared helpers: tables, written intermediate results, size-checked joins."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Most rows of a narrow table (a key or two longs a row) that is broadcast; more rows are joined by a shuffle.
BROADCAST_ROWS = 1_000_000
#: Most bytes of an Arrow batch on its way to a Python worker.
BATCH_BYTES = 4 << 20

_WRITTEN: dict[str, SparkSession] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir`` of the session.

    Only in local mode, where neither that setting nor a checkpoint folder exists
    (as in a test), a new temporary folder is taken; on a cluster that is an error.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found and (made := spark.sparkContext._jsc.sc().getCheckpointDir()).isDefined():
        found = made.get()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = "file://" + tempfile.mkdtemp(prefix="linrec-checkpoint-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def scratch_path(spark: SparkSession, tag: str) -> str:
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    if not _WRITTEN:
        atexit.register(_forget_all)
    _WRITTEN[path] = spark
    return path


@contextlib.contextmanager
def bounded_batches(spark: SparkSession):
    """While it lasts, Arrow batches to Python workers hold ``BATCH_BYTES`` at most (or one row), so long texts do not add up; the session's own settings come back after it."""
    ours = {"spark.sql.execution.arrow.maxBytesPerBatch": str(BATCH_BYTES), "spark.sql.execution.arrow.maxRecordsPerBatch": "4000"}
    before = {k: spark.conf.get(k) for k in ours}
    try:
        for k, v in ours.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Writes ``df`` to the shared folder and returns the table read back: lineage ends there, and a lost executor loses nothing."""
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    with bounded_batches(spark):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._linrec_path = path
    return out


def forget(*tables: DataFrame | str | None) -> None:
    """Deletes written intermediate tables that no later plan reads."""
    for t in tables:
        path = t if isinstance(t, str) else getattr(t, "_linrec_path", None)
        if path and (spark := _WRITTEN.pop(path, None)) is not None:
            jvm = spark.sparkContext._jvm
            target = jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def _forget_all() -> None:
    for path in list(_WRITTEN):
        try:
            forget(path)
        except Exception:  # the session may be gone at exit
            _WRITTEN.pop(path, None)


def unused(columns: list[str], *names: str) -> list[str]:
    """``names`` with underscores added until none is among ``columns`` (in whatever case)."""
    taken, out = {c.lower() for c in columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def quoted(columns: list[str]) -> list[str]:
    """Column names that may hold dots, quoted for ``select``."""
    return ["`" + c.replace("`", "``") + "`" for c in columns]


def renamed(df: DataFrame) -> DataFrame:
    """``df`` with columns numbered but for ``text``: PySpark's batch functions take no names with dots."""
    return df.toDF(*("text" if c == "text" else f"c{k}" for k, c in enumerate(df.columns)))


def small_enough(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether a written table has at most ``rows`` rows (a count on Parquet metadata)."""
    return df.count() <= rows


def running_totals(df: DataFrame, key: str, value: str, total: str, step: int = 4096) -> DataFrame:
    """``df`` (one row a ``key``, integers from 0) with ``total``: the sum of ``value`` over the smaller keys.

    Keys are summed by runs of ``step``, so that only one row a run passes through one task.
    """
    run, before = unused(df.columns, "__run", "__before")
    cut = df.withColumn(run, F.floor(F.col(key) / step).cast("long"))
    earlier = Window.orderBy(run).rowsBetween(Window.unboundedPreceding, -1)
    runs = cut.groupBy(run).agg(F.sum(value).alias(before)).withColumn(before, F.coalesce(F.sum(before).over(earlier), F.lit(0)))
    inside = Window.partitionBy(run).orderBy(key).rowsBetween(Window.unboundedPreceding, -1)
    summed = cut.withColumn(total, F.coalesce(F.sum(value).over(inside), F.lit(0)))
    return summed.join(runs, run).withColumn(total, (F.col(total) + F.col(before)).cast("long")).drop(run, before)


def tasks_for(df: DataFrame, bytes_each: int) -> list[int]:
    """The number of partitions of about ``bytes_each`` that ``df`` needs by the planner's estimate, as arguments for a repartition; none where the session's own number, which Spark may lower at runtime, is enough."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    need = -(-size // bytes_each)
    return [] if size >> 60 or need <= int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")) else [need]


def join_spread(left: DataFrame, right: DataFrame, key: str, heavy: str) -> DataFrame:
    """The inner join of ``left`` with ``right``, which marks the keys with many rows in ``left`` by its boolean column ``heavy``.

    Rows of heavy keys meet a broadcast and never gather in one task; all others are
    joined by a shuffle.  The caller marks by ``heavy_from``, so few keys are heavy: the
    driver gets these alone.
    """
    keys = [r[0] for r in right.where(F.col(heavy)).select(key).distinct().collect()]  # two a partition at most
    rest = right.drop(heavy)
    if not keys:
        return left.join(rest, key)
    hot = F.col(key).isin(keys)
    spread = left.where(hot).join(F.broadcast(rest.where(hot)), key)
    return spread.unionByName(left.where(~hot).join(rest.where(~hot), key).select(spread.columns))


def heavy_from(spark: SparkSession, rows: int) -> int:
    """From how many rows on a key of a table of ``rows`` rows is heavy: half of a partition's share, so at most two keys a partition are."""
    partitions = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return max(16, rows // (2 * partitions))


def maybe_broadcast(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` with a broadcast hint if its counted size allows; else as it is, for a shuffle join."""
    return F.broadcast(df) if small_enough(df, rows) else df
