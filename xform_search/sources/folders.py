"""Folders for intermediate files."""

from __future__ import annotations

import uuid
from contextlib import contextmanager

#: Bytes of vectors, as doubles, that a batch on its way to a kernel or into the cache may hold.
BATCH_BYTES = 16 << 20


@contextmanager
def wide_rows(spark, d: int):
    """Within it, batches of vectors of d numbers stay bounded in bytes; for actions, as Spark reads these settings when it runs."""
    rows = max(16, BATCH_BYTES // (8 * d))
    before = {k: spark.conf.get(k) for k in ("spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.inMemoryColumnarStorage.batchSize", "spark.sql.parquet.columnarReaderBatchSize")}
    for k, v in before.items():
        spark.conf.set(k, str(min(rows, int(v)) if int(v) > 0 else rows))
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def work_folder(spark, name: str) -> str:
    """A fresh folder in the place that all executors share; a local one only where the session names none and runs on one machine."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        root = "/tmp/checkpoints"
    return f"{root}/{name}-{uuid.uuid4().hex}"


def drop(spark, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def written(data, name: str = "rows"):
    """(folder, the rows written to it and read back)."""
    spark = data.sparkSession
    folder = work_folder(spark, name)
    data.write.parquet(folder)
    return folder, spark.read.schema(data.schema).parquet(folder)


@contextmanager
def stored(data, name: str = "rows"):
    """Within it, the rows written once for several scans. Spark's cache would fill the executors' heap, and again
    when it reads what it has put on disk, as its streams keep hold of a hundred batches."""
    folder, rows = written(data, name)
    try:
        yield rows
    finally:
        drop(data.sparkSession, folder)
