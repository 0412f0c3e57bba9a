"""Helpers shared by the operators: shared folder, checkpoints, byte columns."""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: the session's
    ``spark.checkpoint.dir``. Where that is unset a session of one machine
    (tests) takes a temporary folder; a cluster is refused."""
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        configured = spark.conf.get("spark.checkpoint.dir", None)
        if configured is None and context.master.split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(configured or f"{tempfile.gettempdir()}/checkpoints/certscope")
    return context._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder and go on from the copy.

    The files outlive a lost executor, and Spark removes them once nothing
    refers to them any more (where its cleaner is switched on)."""
    shared_dir(df.sparkSession)
    bounded_batches(df.sparkSession)
    return without_size(df.checkpoint(eager=True))


def without_size(df: DataFrame) -> DataFrame:
    """A checkpointed table without the size that Spark estimated for it.

    A checkpoint keeps that estimate, and a join's is the product of its sides.
    A loop of joins and checkpoints thus multiplies its number of digits each
    round, until numbers of millions of digits fill the driver's memory and
    hold up its plans. How the rows are dealt to partitions stays known."""
    spark, session = df.sparkSession, df._jdf.sparkSession()
    plan, none = df._jdf.queryExecution().logical(), spark._jvm.scala.Option.empty()
    plain = plan.copy(plan.output(), plan.rdd(), plan.outputPartitioning(), plan.outputOrdering(), plan.isStreaming(), plan.stream(), session, none, none)
    return DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(session, plain), spark)


def fresh_dir(spark: SparkSession, label: str) -> str:
    """A new folder name inside the shared folder."""
    return f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"


#: Bytes of an Arrow batch between the engine and a Python worker; the engine
#: itself bounds rows alone (10 000) and bytes loosely.
BATCH_BYTES = "8m"


def bounded_batches(spark: SparkSession) -> None:
    """Let batches to Python workers follow their bytes (a setting of the
    running session, read when a plan starts)."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)


def docs_of(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only (doc_id, text) of a table, whatever else it carries."""
    bounded_batches(docs.sparkSession)
    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def as_bytes(column: pa.Array) -> list[bytes | None]:
    """Text column as UTF-8 byte strings."""
    kind = pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()
    return column.cast(kind).to_pylist()


#: Bytes of texts (or of lists) that a slice holds at most, one long row aside.
MOST_SLICE_BYTES = 4 << 20


def _row_bytes(batch: pa.RecordBatch) -> np.ndarray:
    total = np.full(batch.num_rows, 16, dtype=np.int64)
    for column in batch.columns:
        kind = column.type
        if pa.types.is_string(kind) or pa.types.is_large_string(kind) or pa.types.is_binary(kind) or pa.types.is_large_binary(kind):
            sizes, unit = pc.binary_length(column), 1
        elif pa.types.is_list(kind) or pa.types.is_large_list(kind):
            sizes, unit = pc.list_value_length(column), 16
        else:
            continue
        total += unit * pc.fill_null(sizes, 0).to_numpy(zero_copy_only=False).astype(np.int64)
    return total


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256, most_bytes: int = MOST_SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that memory follows a few documents, not a batch:
    at most so many rows, and so many bytes unless one row alone has more. At
    the end of a task's input what the worker has freed goes back to the
    system, for a worker serves many tasks."""
    try:
        for batch in batches:
            ends = np.cumsum(_row_bytes(batch))
            at, before = 0, 0
            while at < batch.num_rows:
                stop = int(np.searchsorted(ends, before + most_bytes, "right"))
                stop = min(max(stop, at + 1), at + rows, batch.num_rows)
                yield batch.slice(at, stop - at)
                at, before = stop, int(ends[stop - 1])
    finally:
        give_back()


def give_back() -> None:
    """Return freed memory to the system, where the C library can."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def ascii_lower(column):
    """Lower-case A-Z and leave every other character as it is.

    ``lower`` is fast but also maps other letters. It is used where the text
    without its ASCII characters does not change under it; the rest takes the
    slower character table."""
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    rest = F.regexp_replace(column, r"[\x00-\x7F]+", "")
    return F.when(rest == F.lower(rest), F.lower(column)).otherwise(F.translate(column, upper, lower))


#: Identifiers (of 8 bytes) that may be broadcast.
MOST_BROADCAST_IDS = 500_000


def small_or_plain(ids: DataFrame) -> DataFrame:
    """A checkpointed table of identifiers, marked for broadcast where its
    size was checked to be small; a larger one is joined by shuffling."""
    return F.broadcast(ids) if ids.count() <= MOST_BROADCAST_IDS else ids


def release(spark: SparkSession) -> None:
    """Let the driver drop what nothing refers to any more. Checkpoint files
    and broadcasts go only after the driver's garbage collector has seen
    their owners go, and a driver with little to do may never run it."""
    gc.collect()
    spark._jvm.System.gc()


def numbered(docs: DataFrame) -> tuple[DataFrame, str, bool]:
    """(docs with an identifier of its own for every row, that column's name,
    whether rows share or lack a doc_id).

    Where every doc_id is there once, it is the identifier and nothing is
    copied. Otherwise the table is checkpointed once with row numbers, and all
    that follows reads this copy."""
    name = "_row"
    while name in docs.columns:
        name += "_"
    ids = docs.select(docs["doc_id"].cast("long").alias("id"))
    if ids.groupBy("id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1 OR id IS NULL").limit(1).count():
        return cut(docs.withColumn(name, F.monotonically_increasing_id())), name, True
    return docs.withColumn(name, docs["doc_id"].cast("long")), name, False


def without_rows(rows: DataFrame, name: str, gone: DataFrame) -> DataFrame:
    """``rows`` without those whose identifier is in ``gone`` (row), and
    without the identifier. A table of checked size is broadcast."""
    ids = small_or_plain(cut(gone.select(F.col("row").alias("_gone"))))
    return rows.join(ids, rows[name] == ids["_gone"], "left_anti").drop(name)


class Scratch:
    """Parquet tables in the shared folder that go when the block ends."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark, self.root = spark, fresh_dir(spark, label)

    def __enter__(self) -> Scratch:
        return self

    def put(self, df: DataFrame, name: str) -> DataFrame:
        df.write.parquet(f"{self.root}/{name}")
        return self.spark.read.schema(df.schema).parquet(f"{self.root}/{name}")

    def drop(self, name: str = "") -> None:
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}" if name else self.root)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)

    def __exit__(self, *_) -> None:
        self.drop()
