"""What the package needs of a session; settings fixed at start are never touched."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame


def shared_dir(df: DataFrame) -> str:
    """The folder that the session names in ``spark.checkpoint.dir``. Where
    none is named, a session of one machine (tests) takes a temporary folder;
    a cluster is refused."""
    context = df.sparkSession.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        configured = df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if configured is None and context.master.split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(configured or f"{tempfile.gettempdir()}/checkpoints/certscope")
    return context._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Checkpoint ``df`` in the shared folder."""
    shared_dir(df)
    return df.checkpoint(eager=True)


@contextmanager
def stored(df: DataFrame) -> Iterator[DataFrame]:
    """``df`` as a Parquet table in the shared folder while the block lasts, for
    large tables that several passes read some columns of: rows of a checkpoint
    are written and read one object at a time. What leaves the block has to be
    cut."""
    spark, path = df.sparkSession, f"{shared_dir(df).rstrip('/')}/stored-{uuid.uuid4().hex}"
    try:
        df.write.parquet(path)
        yield spark.read.schema(df.schema).parquet(path)
    finally:
        folder = spark._jvm.org.apache.hadoop.fs.Path(path)
        folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)
