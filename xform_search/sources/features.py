"""Vectors from the given tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def embeddings(spark: SparkSession, sf_dir: str, d: int = 64) -> DataFrame:
    """id, vec (the first d coordinates as doubles), label."""
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return rows.select(F.col("vec_id").alias("id"), F.slice("embedding", 1, d).cast("array<double>").alias("vec"), "label")


_LINE_KEY = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")


def line30(spark: SparkSession, sf_dir: str, with_flag: bool = True) -> DataFrame:
    """id, vec of 30 standardised features of a line, label (returned or not), revenue label.

    The id is a hash of the columns that name a line; order and line number alone don't.
    """
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    one = lambda c, v: (F.col(c) == v).cast("double")
    day = F.datediff("l_shipdate", F.lit("1992-01-01")).cast("double")
    raw = [F.col("l_quantity"), F.col("l_extendedprice"), F.col("l_discount"), F.col("l_tax"), day, F.col("l_extendedprice") * F.col("l_discount")]
    raw += [one("l_returnflag", v) if with_flag else F.lit(0.0) for v in "ANR"] + [one("l_linestatus", v) for v in "FO"]
    raw += [(F.month("l_shipdate") == m).cast("double") for m in range(1, 13)] + [one("l_linenumber", v) for v in range(1, 8)]
    named = rows.select(F.xxhash64(*_LINE_KEY).alias("id"), F.col("l_orderkey").alias("orderkey"), F.col("l_shipdate").alias("ts"), *[c.cast("double").alias(f"f{k}") for k, c in enumerate(raw)], one("l_returnflag", "R").cast("int").alias("label"), (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("revenue"))
    stats = named.agg(*[F.avg(f"f{k}").alias(f"m{k}") for k in range(len(raw))], *[F.stddev_pop(f"f{k}").alias(f"s{k}") for k in range(len(raw))]).first()
    vec = F.array(*[(F.col(f"f{k}") - F.lit(stats[f"m{k}"])) / F.lit(stats[f"s{k}"] or 1.0) for k in range(len(raw))])
    return named.select("id", vec.alias("vec"), "label", "revenue", "orderkey", "ts")


#: Bytes of hashed texts, as doubles, that a task makes at once.
HASHED_BYTES = 8 << 20


#: Words of texts that a task turns into sparse vectors at once.
HASHED_WORDS = 1 << 19
SPARSE = "struct<d: int, i: array<int>, v: array<float>>"


def few_words(batches, limit: int = HASHED_WORDS):
    """Slices of the batches whose texts have about so many words."""
    for batch in batches:
        end = np.asarray(batch.column("slots").offsets)[1:].astype(np.int64)
        start = 0
        while start < batch.num_rows:
            before = end[start - 1] if start else int(batch.column("slots").offsets[0].as_py())
            stop = max(start + 1, int(np.searchsorted(end, before + limit, "right")))
            yield batch.slice(start, stop - start)
            start = stop


def dense(vec, d: int) -> np.ndarray:
    """A vector of a collected row, sparse or not."""
    if hasattr(vec, "i"):
        x = np.zeros(d)
        x[vec.i] = vec.v
        return x
    return np.array(vec, float)


def hashed_text(rows: DataFrame, d: int, digest: str = "xxhash64", sparse: bool = False) -> DataFrame:
    """Signed feature hashing of the words of ``text`` to d numbers, square-root counts: (id, vec) beside the other columns.

    ``sparse``: vec holds the dimension, the places and the values that aren't zero, a text's words instead of d numbers.
    """
    words = F.filter(F.split(F.lower(F.coalesce(F.col("text"), F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")
    number = (lambda w: F.conv(F.substring(F.md5(w), 1, 8), 16, 10).cast("long")) if digest == "md5" else (lambda w: F.pmod(F.xxhash64(w), F.lit(1 << 32)))
    slots = F.transform(words, number)
    other = [c for c in rows.columns if c not in ("text", "vec")]
    # a batch of wide vectors would be hundreds of megabytes
    rows_at_once = max(1, HASHED_BYTES // (8 * d))

    def run(batches):
        for batch in (whole.slice(at, rows_at_once) for whole in batches for at in range(0, whole.num_rows, rows_at_once)):
            column = batch.column("slots")
            offsets, flat = np.asarray(column.offsets), np.asarray(column.flatten())
            offsets = offsets - offsets[0]
            owner = np.repeat(np.arange(len(column)), np.diff(offsets))
            sign = np.where((flat // d) % 2 == 0, 1.0, -1.0)
            x = np.bincount(owner * d + flat % d, weights=sign, minlength=len(column) * d)
            x = np.sign(x) * np.sqrt(np.abs(x))
            vec = pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, d, dtype=np.int32)), pa.array(x.astype(np.float32)))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in other), vec], [*other, "vec"])

    def run_sparse(batches):
        for batch in few_words(batches):
            column = batch.column("slots")
            offsets, flat = np.asarray(column.offsets), np.asarray(column.flatten())
            owner = np.repeat(np.arange(len(column)), np.diff(offsets))
            key, at = np.unique(owner * d + flat % d, return_inverse=True)
            x = np.bincount(at, weights=np.where((flat // d) % 2 == 0, 1.0, -1.0), minlength=len(key))
            key, x = key[x != 0], x[x != 0]
            end = pa.array(np.searchsorted(key, np.arange(len(column) + 1) * d).astype(np.int32))
            value = (np.sign(x) * np.sqrt(np.abs(x))).astype(np.float32)
            parts = [pa.array(np.full(len(column), d, np.int32)), *(pa.ListArray.from_arrays(end, pa.array(c)) for c in ((key % d).astype(np.int32), value))]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in other), pa.StructArray.from_arrays(parts, ["d", "i", "v"])], [*other, "vec"])

    ddl = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in rows.select(*other).schema) + f", vec {SPARSE if sparse else 'array<float>'}"
    return rows.select(*other, slots.alias("slots")).mapInArrow(run_sparse if sparse else run, ddl)


def documents(spark: SparkSession, sf_dir: str, d: int, digest: str = "xxhash64", sparse: bool = False) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return hashed_text(rows.select(F.col("doc_id").alias("id"), "text", "lang", "source"), d, digest, sparse)


def labelled_documents(spark: SparkSession, sf_dir: str, d: int, label: str = "quality") -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select(F.col("doc_id").alias("id"), F.col(label).cast("int").alias("label"))
    return documents(spark, sf_dir, d).join(labels, "id")


def user30(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One vector for each user of the events: count, mean and deviation by type, two-hour bins, total, extremes."""
    rows = spark.read.parquet(f"{sf_dir}/events.parquet")
    kinds = [r[0] for r in rows.select("event_type").distinct().orderBy("event_type").limit(5).collect()]
    of = lambda k: F.when(F.col("event_type") == k, F.col("value"))
    parts = [x for k in kinds for x in (F.count(of(k)), F.avg(of(k)), F.stddev_pop(of(k)))]
    parts += [F.sum((F.floor(F.hour("ts") / 2) == b).cast("int")) for b in range(12)] + [F.count("*"), F.min("value"), F.max("value")]
    named = [F.coalesce(p.cast("double"), F.lit(0.0)).alias(f"f{k}") for k, p in enumerate(parts)]
    return rows.groupBy(F.col("user_id").alias("id")).agg(*named).select("id", F.array(*[f"f{k}" for k in range(len(parts))]).alias("vec"))


def centred(data: DataFrame) -> DataFrame:
    """The vectors minus their mean."""
    mean = [r["m"] for r in data.select(F.posexplode(F.col("vec").cast("array<double>")).alias("i", "v")).groupBy("i").agg(F.avg("v").alias("m")).orderBy("i").collect()]
    if not mean:
        return data
    return data.withColumn("vec", F.zip_with(F.col("vec").cast("array<double>"), F.array(*map(F.lit, mean)), lambda x, m: x - m))


def synthetic(ids: DataFrame, d: int, seed: int = 0) -> DataFrame:
    """Near-normal coordinates for each id, from hashes of (id, coordinate, seed): the same rows on any partitioning."""
    unit = lambda i, s: F.pmod(F.xxhash64(F.col("id"), i, F.lit(seed + s)), F.lit(1 << 30)) / float(1 << 30)
    return ids.withColumn("vec", F.transform(F.sequence(F.lit(1), F.lit(d)), lambda i: (unit(i, 1) + unit(i, 2) + unit(i, 3) + unit(i, 4) - 2.0) * 1.7320508))


def moments(data: DataFrame, d: int) -> tuple[int, np.ndarray, np.ndarray]:
    """Row count, mean and covariance: each task sends its sums, d^2 numbers."""
    from xform_search.functions.linalg import blocks

    def run(batches):
        n, s, g = 0, np.zeros(d), np.zeros((d, d))
        for _, x in blocks(batches, "vec", d):
            n, s, g = n + len(x), s + x.sum(axis=0), g + x.T @ x
        yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([s.tolist()]), pa.array([g.ravel().tolist()])], ["n", "s", "g"])

    parts = data.select(F.col("vec").cast("array<double>").alias("vec")).mapInArrow(run, "n long, s array<double>, g array<double>")
    # sums in pairs of tasks, so that the driver gets one row
    long_ = parts.select("n", F.posexplode(F.concat("s", "g")).alias("i", "v")).groupBy("i").agg(F.sum("v").alias("v"), F.sum("n").alias("n")).orderBy("i").collect()
    if not long_:
        return 0, np.zeros(d), np.zeros((d, d))
    n, flat = long_[0]["n"], np.array([r["v"] for r in long_])
    mean = flat[:d] / max(1, n)
    return n, mean, flat[d:].reshape(d, d) / max(1, n) - np.outer(mean, mean)


def moments_by(data: DataFrame, group: str, d: int) -> dict[int, tuple[int, np.ndarray, np.ndarray]]:
    """The same for each value of an integer column of few values: a task sends d^2 numbers for each."""
    from xform_search.functions.linalg import blocks

    def run(batches):
        held: dict[int, list] = {}
        for part, x in blocks(batches, "vec", d):
            g = part.column("g").to_numpy()
            for k in np.unique(g).tolist():
                own = x[g == k]
                n, s, c = held.get(k, (0, 0.0, 0.0))
                held[k] = (n + len(own), s + own.sum(axis=0), c + own.T @ own)
        for k, (n, s, c) in held.items():
            yield pa.RecordBatch.from_arrays([pa.array([k]), pa.array([np.concatenate(([n], s, c.ravel())).tolist()])], ["g", "v"])

    parts = data.select(F.col(group).cast("long").alias("g"), F.col("vec").cast("array<double>").alias("vec")).where("g IS NOT NULL").mapInArrow(run, "g long, v array<double>")
    out: dict[int, np.ndarray] = {}
    for r in parts.select("g", F.posexplode("v").alias("i", "v")).groupBy("g", "i").agg(F.sum("v").alias("v")).orderBy("g", "i").toLocalIterator():
        out.setdefault(r["g"], []).append(r["v"])
    made = {}
    for k, v in out.items():
        n, mean = int(v[0]), np.array(v[1 : d + 1]) / v[0]
        made[k] = (n, mean, np.array(v[d + 1 :]).reshape(d, d) / v[0] - np.outer(mean, mean))
    return made


__all__ = ["centred", "documents", "embeddings", "hashed_text", "labelled_documents", "line30", "moments", "moments_by", "synthetic", "user30"]
