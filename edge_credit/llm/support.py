"""Helpers that the corpus operators share: text access, lineage cuts and input checks."""

from __future__ import annotations

import ctypes
import gc
import re
import tempfile
import time
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Work = Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]

# The white space that separates words in every contract of this subpackage.
SPACE_CLASS = r"[\x20\x09-\x0D]"
WORD_CLASS = r"[^\x20\x09-\x0D]"
SPACES = " \t\n\x0b\x0c\r"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, through Spark's reader, so that any store Spark knows will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Only a local master, whose executors are the driver, gets a
    temporary one where the session names none."""
    set_dir = spark.conf.get("spark.checkpoint.dir", None)
    if set_dir:
        return set_dir
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        if not re.fullmatch(r"local(\[[^\]]*\])?", context.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="edge_credit_checkpoint_"))
    return context.getCheckpointDir()


def cut(df: DataFrame, eager: bool = True) -> DataFrame:
    """Write ``df`` to the shared folder and go on from there, so a lost executor costs one stage only."""
    spark = df.sparkSession
    where = shared_dir(spark)
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(where)
    return df.checkpoint(eager)


def stored(df: DataFrame) -> DataFrame:
    """``df`` as a Parquet table in the shared folder, read back: what ``cut`` does, but a tenth of the size for many
    narrow rows. The table is deleted by ``discard``, or when the driver ends."""
    spark = df.sparkSession
    where = f"{shared_dir(spark)}/edge_credit_{uuid.uuid4().hex}"
    df.write.parquet(where)
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(where)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(path)
    out = spark.read.schema(df.schema).parquet(where)
    out._stored_at = where
    return out


def discard(*tables: DataFrame) -> None:
    """Delete what ``stored`` wrote, once all that reads it is written elsewhere."""
    for df in tables:
        context = df.sparkSession.sparkContext
        path = context._jvm.org.apache.hadoop.fs.Path(df._stored_at)
        path.getFileSystem(context._jsc.hadoopConfiguration()).delete(path, True)


def release(df: DataFrame) -> None:
    """Let go of the shuffle files behind what was cut off: Spark drops them when the driver's heap is collected,
    which a driver with little to do may put off until the disks are full. The first round finds the plans that
    Python has let go of, the second what only they held. A local master's one heap is collected often enough."""
    if df.sparkSession.sparkContext.master.startswith("local["):
        return
    for _ in range(2):
        gc.collect()
        df.sparkSession.sparkContext._jvm.System.gc()
        time.sleep(0.4)


def give_back() -> None:
    """Return what this process has freed to the system. Arrow's pool and the C library keep it for the next
    allocation, and Spark keeps a worker for the next stage, so stages' leavings would add up."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError, TypeError):  # another C library
        pass


def frugal(work: Work) -> Work:
    """``work`` of an Arrow stage, whose task gives its memory back when it ends."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from work(batches)
        finally:
            give_back()

    return run


def fresh_name(df: DataFrame, stem: str) -> str:
    """A column name that ``df`` doesn't have yet (names are compared without case, as Spark does)."""
    taken = {c.lower() for c in df.columns}
    name = f"__{stem}"
    while name.lower() in taken:
        name = f"__{stem}_{uuid.uuid4().hex[:6]}"
    return name


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def row_hash(name: str = "text") -> Column:
    """A 64-bit hash of a text, never null; a null text has one of its own."""
    text = F.col(name).cast("string")
    return F.when(text.isNull(), F.lit(0).cast("long")).otherwise(F.xxhash64(text))


def held_out() -> Column:
    """True for the fifth of the documents whose labels no model may see."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(True))


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """Deal rows out evenly by a hash of ``keys``, to as many tasks as a shuffle has in this session."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *keys)


SMALL_KEYS = 200_000


def few(rows: DataFrame) -> bool:
    """Whether ``rows``, narrow ones that are cut off already, are few enough to go to every task. They are counted."""
    return rows.limit(SMALL_KEYS + 1).count() <= SMALL_KEYS


def semi_join(rows: DataFrame, keys: DataFrame, key: str) -> DataFrame:
    """The rows whose ``key`` is among ``keys`` (one column, distinct, cut off already). Up to ``SMALL_KEYS`` keys,
    which are counted first, go to every task so that the rows need not move; more are joined by a shuffle."""
    if few(keys):
        return rows.join(F.broadcast(keys), key, "left_semi")
    return rows.join(keys, key, "left_semi")
