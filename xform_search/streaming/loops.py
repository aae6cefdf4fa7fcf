"""Streams: queries against a static index, vectors into an index, windows, and kernels that learn."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from xform_search.operators.scan import search_exact
from xform_search.plans.reduce import mahalanobis_query
from xform_search.sources.folders import work_folder


def stream_of(spark: SparkSession, sf_dir: str, table: str, columns: list[str] | None = None) -> DataFrame:
    """A table as a stream."""
    path = f"{sf_dir}/{table}.parquet"
    schema = spark.read.parquet(path).schema
    # a table may be one file or a folder of files; a stream reads by pattern
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(_folder_of(spark, path))
    # event times without a zone are taken in the session's zone: watermarks need an instant
    times = {f.name: F.col(f.name).cast("timestamp") for f in schema if f.dataType.typeName() == "timestamp_ntz"}
    rows = rows.withColumns(times) if times else rows
    return rows.select(*columns) if columns else rows


def _folder_of(spark: SparkSession, path: str) -> str:
    jvm = spark._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    fs = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if fs.getFileStatus(p).isDirectory():
        return path
    folder = work_folder(spark, "stream-in")
    spark.read.parquet(path).write.parquet(folder)
    return folder


def run_to_end(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Everything the stream gives when it has read what there is: through a file sink, or, where results change, its last state."""
    spark = stream.sparkSession
    folder, checkpoint = work_folder(spark, "stream-out"), work_folder(spark, "stream-log")
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", folder).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    else:
        query = stream.writeStream.outputMode("complete").foreachBatch(lambda rows, _: rows.write.mode("overwrite").parquet(folder)).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(folder)


def last_updates(stream: DataFrame, key: str) -> DataFrame:
    """The last row that an updating stream gives for each key."""
    spark = stream.sparkSession
    folder = work_folder(spark, "stream-updates")
    act = lambda rows, batch: rows.withColumn("batch", F.lit(batch)).write.mode("append").parquet(folder)
    stream.writeStream.outputMode("update").foreachBatch(act).option("checkpointLocation", work_folder(spark, "stream-log")).trigger(availableNow=True).start().awaitTermination()
    rows = spark.read.parquet(folder)
    return rows.groupBy(key).agg(F.max_by(F.struct(*stream.columns), "batch").alias("r")).select("r.*")


def per_batch(stream: DataFrame, act) -> None:
    """Runs ``act(rows, batch)`` on each micro-batch until the stream has no more."""
    checkpoint = work_folder(stream.sparkSession, "stream-log")
    stream.writeStream.foreachBatch(act).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def learn(sigma: np.ndarray, x: np.ndarray, y: np.ndarray, near: list[tuple[np.ndarray, np.ndarray]], rate: float = 0.05) -> np.ndarray:
    """One step of a metric learner: neighbours of the same label pull, others push; kept positive and of trace d."""
    step = np.zeros_like(sigma)
    for own, label, (vecs, labels) in zip(x, y, near, strict=True):
        gap = vecs - own
        same = labels == label
        step += gap[same].T @ gap[same] - gap[~same].T @ gap[~same]
    size = max(1, len(x) * max(1, len(near[0][0]) if near else 1))
    values, vectors = np.linalg.eigh(sigma - rate * step / size)
    out = (vectors * np.maximum(values, 1e-6)) @ vectors.T
    return out * len(out) / np.trace(out)


def pairwise_kernels(x: np.ndarray, y: np.ndarray, count: int, pairs: int = 4, rate: float = 0.5, seed: int = 0):
    """``count`` kernels of an online learner, starting from plain distance: each step fits a few labelled pairs.

    A pair of one label is pulled below the typical distance, one of two labels
    pushed above it, by the rank-one update that stays positive definite:
    O(d^2) for a pair. ``x``, ``y``: a bounded sample of labelled rows.
    """
    rng, sigma = np.random.default_rng(seed), np.eye(x.shape[1])
    gaps = x[rng.integers(0, len(x), 256)] - x[rng.integers(0, len(x), 256)]
    low, high = np.quantile((gaps**2).sum(axis=1), (0.3, 0.7)) if len(x) else (0.0, 1.0)
    for step in range(count):
        yield sigma
        for _ in range(pairs):
            i, j = rng.integers(0, len(x), 2)
            z = x[i] - x[j]
            s = sigma @ z
            now, goal = float(z @ s), float(low if y[i] == y[j] else high)
            if now <= 1e-12 or (now <= goal) == (y[i] == y[j]):
                continue
            eta = rate / (1 + 0.02 * step) / max(now, goal) ** 2
            reach = eta * goal * now - 1
            fitted = (reach + np.sqrt(reach**2 + 4 * eta * now**2)) / (2 * eta * now)
            gain = eta * (fitted - goal)
            sigma = sigma - gain / (1 + gain * now) * np.outer(s, s)


def kernel_sequence(data: DataFrame, labels: str, d: int, batches: int, size: int, k: int = 10, rate: float = 2.0) -> list[np.ndarray]:
    """Kernels learnt from batches of labelled rows, starting from plain distance. A batch and its neighbours are bounded: size * k rows."""
    kernels = [np.eye(d)]
    order = data.withColumn("h", F.xxhash64("id")).orderBy("h").limit(batches * size).collect()
    for b in range(batches):
        rows = order[b * size : (b + 1) * size]
        if not rows:
            break
        queries = [mahalanobis_query(i, kernels[-1], np.array(r["vec"], float), k) for i, r in enumerate(rows)]
        found = search_exact(data, queries, k).join(data, "id").select("qid", "vec", labels).collect()
        near = []
        for i in range(len(rows)):
            own = [r for r in found if r["qid"] == i]
            near.append((np.array([r["vec"] for r in own], float).reshape(-1, d), np.array([r[labels] for r in own])))
        x = np.array([r["vec"] for r in rows], float)
        kernels.append(learn(kernels[-1], x, np.array([r[labels] for r in rows]), near, rate))
    return kernels


def version_at(queries: DataFrame, versions: DataFrame) -> DataFrame:
    """Each query with the last kernel version at or before its time, per job: as-of by union and a window."""
    from pyspark.sql import Window

    both = queries.select("job", "ts", "qid", F.lit(None).cast("long").alias("version"), F.lit(1).alias("o")).unionByName(versions.select("job", "ts", F.lit(None).cast("long").alias("qid"), F.col("version").cast("long").alias("version"), F.lit(0).alias("o")))
    w = Window.partitionBy("job").orderBy("ts", "o", "version").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("version", F.last("version", ignorenulls=True).over(w)).where("qid IS NOT NULL").drop("o")
